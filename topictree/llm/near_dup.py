"""Near duplicates by improved consistent weighted sampling over TF-IDF shingles.

A document is the weighted set of its five-word shingles: weight (1 + ln tf) * idf, with
idf = 1 + ``idf_slope`` * ln((N + 1) / df) / ln(N + 1). The slope is small, so that the shingles
which a large group shares don't count for much less than those in which its members differ. Document
frequencies are counted over all documents in a sketch of fixed width; what other shingles add
to a cell is taken off on average. The sketch is what travels to the tasks: 4 bytes a cell,
whatever the corpus. A shingle has the same weight in every document, so the similarity stays a
weighted Jaccard at any load; with the slope, the noise of a cell moves a weight by a few hundredths at most.

Each document gets bands x rows consistent weighted samples; documents that agree in a band
share a bucket and two that reach 0.8 do so in some of the 18 bands of 5 with probability 0.999. Candidates are
verified by the weighted Jaccard similarity of their whole texts.

Copies (equal word sequences) are folded into one representative first. In each bucket the member
that shares most bucket places overall is the pivot and is compared with every other one. What is
then still in different classes is compared in full: every pair of members that share a bucket and
aren't in one class yet, unless a bound excludes it. The bounds are exact: 1 - similarity is a
metric, so the distances of two such members to the pivot differ by at most 1 - ``least``, and their
total weights by a factor of at most ``least``. Buckets are cut into blocks by distance and class,
and each two blocks that may hold a link go to one group of texts, so a text travels once for a
block it meets and not once for a member. Of the buckets that a pair shares the first one compares
it. Classes are the connected components of all the links.

Defined results: a null text counts as empty; equal texts (empty ones too) form a class; texts
under five words have one shingle of all their words; texts of any length are compared whole. Null doc_ids
take no part in classes (each such row is its own, class_id null) and stay. Rows that repeat are copies.
Rows of one doc_id with different texts are different documents, each in the class of its text. Ties go to
the smallest doc_id. Extra columns are ignored, whatever their names. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from topictree.llm import kernel
from topictree.llm.kernel import U64
from topictree.session import written

SHINGLE, WIDTH = 5, 1 << 20
SIGNATURE = "doc_id bigint, th bigint, d1 bigint, d2 bigint, bands array<bigint>"


def shingles(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, kernel.Words]:
    """Row, hash and count of the distinct shingles of each text, by row and hash."""
    w = kernel.words(texts)
    h, at = kernel.grams(w, SHINGLE)
    row = w.row[at]
    n = np.diff(w.first)
    short = np.flatnonzero((n > 0) & (n < SHINGLE))
    if len(short):  # the whole text is the shingle
        d1, _ = sequence_digest(w)
        h, row = np.concatenate((h, kernel.mix(d1[short]))), np.concatenate((row, short))
    order = np.lexsort((h, row))
    h, row = h[order], row[order]
    if not len(h):
        return row, h, np.zeros(0, dtype=np.int64), w
    new = np.flatnonzero(np.concatenate(([True], (h[1:] != h[:-1]) | (row[1:] != row[:-1]))))
    return row[new], h[new], np.diff(np.append(new, len(h))), w


def sequence_digest(w: kernel.Words) -> tuple[np.ndarray, np.ndarray]:
    """128 bits over the word sequence of each row, as two numbers."""
    out = []
    n = np.diff(w.first).astype(U64)
    with np.errstate(over="ignore"):
        for base, salt in ((0xD1342543DE82EF95, 0), (0xAEF17502108EF2D9, 0x5851F42D4C957F2D)):
            sums = np.zeros(len(w.hash) + 1, dtype=U64)
            np.cumsum(kernel.mix(w.hash ^ U64(salt)) * kernel.powers(base, len(w.hash)), out=sums[1:])
            back = kernel.powers(pow(base, -1, 1 << 64), len(w.hash) + 1)
            out.append(kernel.mix((sums[w.first[1:]] - sums[w.first[:-1]]) * back[w.first[:-1]] + n * U64(0x9FB21C651E98DF25)))
    return out[0], out[1]


def _gamma2(n: int) -> np.ndarray:
    """Midpoint quantiles of the Gamma(2, 1) law."""
    x = np.concatenate((np.geomspace(1e-6, 0.1, 20_000), np.linspace(0.1, 40, 400_000)[1:]))
    return np.interp((np.arange(n) + 0.5) / n, 1 - (1 + x) * np.exp(-x), x)


class Sampler:
    """Consistent weighted samples; the variates of a shingle come from bits of its mixed hash."""

    def __init__(self, bands: int, rows: int):
        self.bands, self.rows = bands, rows
        g = _gamma2(1 << 16)
        self.r, self.inv, self.lnc = g.astype(np.float32), (1 / g).astype(np.float32), np.log(g).astype(np.float32)
        self.keys = kernel.mix(np.arange(1, bands * rows + 1, dtype=U64) * U64(0xA0761D6478BD642F)) | U64(1)

    def sample(self, row: np.ndarray, h: np.ndarray, weight: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """For the rows that have shingles: their numbers and a (rows, bands) array of bucket keys."""
        starts = np.flatnonzero(np.concatenate(([True], row[1:] != row[:-1])))
        count = np.diff(np.append(starts, len(row)))
        who, lw = row[starts], np.log(weight).astype(np.float32)
        local = np.repeat(np.arange(len(who)), count)
        keys = np.zeros((len(who), self.bands), dtype=U64)
        low = U64(0xFFFF)
        with np.errstate(over="ignore"):
            for k, key in enumerate(self.keys):
                m = h * key
                m ^= m >> U64(32)
                m *= U64(0x9E6C63D0876A9A47)
                i = (m >> U64(48)).astype(np.int64)
                beta = ((m >> U64(16)) & low).astype(np.float32) * np.float32(1 / 65536)
                t = np.floor(lw * self.inv[i] + beta)
                a = self.lnc[((m >> U64(32)) & low).astype(np.int64)] - self.r[i] * (t - beta + np.float32(1))
                least = np.minimum.reduceat(a, starts)
                at = np.flatnonzero(a == least[local])
                at = at[np.concatenate(([True], np.diff(local[at]) != 0))]
                b = k // self.rows
                keys[:, b] = kernel.mix(keys[:, b] * U64(31) + h[at] + t[at].astype(np.int64).astype(U64) * key)
            keys += kernel.mix(np.arange(self.bands, dtype=U64) + U64(77))
        return who, keys


def cells(h: np.ndarray) -> np.ndarray:
    return (h >> U64(44)).astype(np.int64)


def document_frequencies(docs: DataFrame) -> DataFrame:
    """Cells of the sketch with the number of (document, shingle) pairs that fall in each."""

    def count(batches):
        seen = np.zeros(WIDTH, dtype=np.int64)
        for batch in batches:
            texts = batch["text"].tolist()
            for lo, hi in kernel.slices(texts):
                seen += np.bincount(cells(shingles(texts[lo:hi])[1]), minlength=WIDTH)
        at = np.flatnonzero(seen)
        for lo in range(0, len(at), 100_000):
            yield pd.DataFrame({"cell": at[lo : lo + 100_000].astype(np.int32), "n": seen[at[lo : lo + 100_000]]})

    return docs.select("text").mapInPandas(count, "cell int, n bigint").groupBy("cell").agg(F.sum("n").alias("n"))


def idf_table(docs: DataFrame, slope: float, block: int = 1 << 14) -> np.ndarray:
    """idf of each cell; WIDTH numbers reach the driver, packed in blocks."""
    n_docs = docs.count()

    def pack(rows: pd.DataFrame) -> pd.DataFrame:
        dense = np.zeros(block)
        dense[rows["cell"].to_numpy() % block] = rows["n"].to_numpy()
        return pd.DataFrame({"k": rows["k"].iloc[:1], "loads": [dense.tobytes()]})

    blocks = document_frequencies(docs).withColumn("k", F.expr(f"int(cell / {block})")).groupBy("k").applyInPandas(pack, "k int, loads binary")
    load = np.zeros(WIDTH)
    for r in blocks.collect():
        load[r.k * block : (r.k + 1) * block] = np.frombuffer(r.loads)
    df = np.clip(load - load.sum() / WIDTH, 1, n_docs + 1)
    return (1 + slope * np.log((n_docs + 1) / df) / max(np.log(n_docs + 1), 1)).astype(np.float32)


def weights(h: np.ndarray, count: np.ndarray, idf: np.ndarray) -> np.ndarray:
    return (1 + np.log(count)) * idf[cells(h)]


def signatures(docs: DataFrame, idf, bands: int, rows: int) -> DataFrame:
    def sign(batches):
        sampler = Sampler(bands, rows)
        for batch in batches:
            ids, texts = batch["doc_id"].to_numpy(dtype=np.int64), batch["text"].tolist()
            for lo, hi in kernel.slices(texts):
                row, h, count, w = shingles(texts[lo:hi])
                d1, d2 = sequence_digest(w)
                keys: list = [[]] * (hi - lo)
                if len(h):
                    who, k = sampler.sample(row, h, weights(h, count, idf.value), hi - lo)
                    for r, x in zip(who.tolist(), k.view(np.int64), strict=True):
                        keys[r] = x
                yield pd.DataFrame({"doc_id": ids[lo:hi], "th": batch["th"].iloc[lo:hi].to_numpy(), "d1": d1.view(np.int64), "d2": d2.view(np.int64), "bands": keys})

    return docs.mapInPandas(sign, SIGNATURE)


def similarity(texts_a: list[str], texts_b: list[str], idf: np.ndarray) -> np.ndarray:
    """Weighted Jaccard similarity of each pair of texts."""
    n = len(texts_a)
    row, h, count, _ = shingles([*texts_a, *texts_b])
    w = weights(h, count, idf)
    pair = np.where(row >= n, row - n, row)
    order = np.lexsort((h, pair))
    p, k, x = pair[order], h[order], w[order]
    total = np.bincount(p, x, minlength=n)
    both = np.flatnonzero((p[1:] == p[:-1]) & (k[1:] == k[:-1]))
    shared = np.bincount(p[both], np.minimum(x[both], x[both + 1]), minlength=n)
    return shared / np.maximum(total - shared, 1e-12)


def compared(pairs: DataFrame, texts: DataFrame, idf) -> DataFrame:
    """The pairs (a, b) with the similarity of their whole texts."""
    one = texts.select(F.col("doc_id").alias("a"), F.col("text").alias("ta"))
    two = texts.select(F.col("doc_id").alias("b"), F.col("text").alias("tb"))

    def check(batches):
        for batch in batches:
            ta, tb = batch["ta"].tolist(), batch["tb"].tolist()
            for lo, hi in kernel.slices([x + y for x, y in zip(ta, tb, strict=True)]):
                yield batch.iloc[lo:hi][["a", "b"]].assign(similarity=similarity(ta[lo:hi], tb[lo:hi], idf.value))

    return pairs.join(two, "b").join(one, "a").mapInPandas(check, "a bigint, b bigint, similarity double")


def group_links(group: pd.DataFrame, idf: np.ndarray, least: float) -> pd.DataFrame:
    """Links (a, b) between the labels of a group's documents, enough of them to connect all that are linked.

    A row is a place of a document: its pair of blocks, side (0 or 1), bucket, distance to the
    pivot, label, bands and text. Side 0 is compared with side 1, or within itself if there is none.
    """
    docs, first, doc = np.unique(group["doc"].to_numpy(), return_index=True, return_inverse=True)
    texts, parts = group["text"].iloc[first].tolist(), []
    for lo, hi in kernel.slices(texts):
        row, h, count, _ = shingles(texts[lo:hi])
        parts.append((row + lo, h, weights(h, count, idf)))
    row, h, w = (np.concatenate(x) for x in zip(*parts, strict=True))
    _, code = np.unique(h, return_inverse=True)
    start, total = np.searchsorted(row, np.arange(len(docs) + 1)), np.bincount(row, w, minlength=len(docs))
    bands = np.stack(group["bands"].iloc[first].tolist())
    named, label = np.unique(group["label"].to_numpy()[first], return_inverse=True)
    now = label.copy()  # labels with the links so far
    slack = 1 - least + 1e-9
    dense, links = np.zeros(int(code.max()) + 1), []
    pair, side, bucket, far = (group[c].to_numpy() for c in ("pair", "side", "bucket", "far"))
    order = np.lexsort((side, pair))
    for places in np.split(order, np.flatnonzero(np.diff(pair[order])) + 1):
        left, right = places[side[places] == 0], places[side[places] == 1]
        band = int(np.flatnonzero(bands[doc[places[0]]] == bucket[places[0]])[0])
        within = not len(right)
        for i, x in enumerate(left):
            other = left[i + 1 :] if within else right
            y, me = doc[other], doc[x]
            small, large = np.minimum(total[y], total[me]), np.maximum(total[y], total[me])
            may = (now[y] != now[me]) & (np.abs(far[other] - far[x]) <= slack) & (small >= (least - 1e-9) * large)
            y = y[may]
            if band and len(y):
                y = y[~(bands[y, :band] == bands[me, :band]).any(1)]
            if not len(y):
                continue
            n = start[y + 1] - start[y]
            at = np.cumsum(n) - n
            here = np.arange(n.sum()) - np.repeat(at - start[y], n)
            mine = slice(start[me], start[me + 1])
            dense[code[mine]] = w[mine]
            shared = np.add.reduceat(np.minimum(dense[code[here]], w[here]), at)
            dense[code[mine]] = 0
            for z in y[shared / np.maximum(total[y] + total[me] - shared, 1e-12) >= least]:
                if now[z] != now[me]:
                    links.append((named[label[me]], named[label[z]]))
                    now[now == now[z]] = now[me]
    found = np.array(links, dtype=np.int64).reshape(-1, 2)
    return pd.DataFrame({"a": found.min(1), "b": found.max(1)})


def block_links(places: DataFrame, texts: DataFrame, idf, least: float, block: int, chars: int = 4_000_000) -> DataFrame:
    """Links (a, b) between the classes of ``places`` (bucket, doc, far, label, chars), the pivots left out."""
    width = (1 - least) * 1.001 / 2  # members three bins apart are too far from each other
    open_ = places.groupBy("bucket").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo < hi").select("bucket")
    places = written(places.join(open_, "bucket", "left_semi").withColumn("bin", F.floor(F.col("far") / width).cast("int")), "near-open")
    large = places.groupBy("bucket", "bin", "label").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") * 2 >= block).select("bucket", "bin", "label", F.col("label").alias("owner"))
    places = written(places.join(large, ["bucket", "bin", "label"], "left"), "near-owned")  # a large class has blocks of its own
    tile = F.struct("bin", F.col("owner").isNotNull().alias("own"), F.coalesce("owner", F.lit(0)).alias("owner"))
    placed = places.withColumn("tile", tile)
    tiles = placed.groupBy("bucket", "tile").agg(F.count(F.lit(1)).alias("n"), F.greatest(F.ceil(F.count(F.lit(1)) / block), F.ceil(F.sum("chars") / chars)).alias("parts"))
    tiles = written(tiles, "near-tiles")
    blocks = tiles.select("bucket", "tile", (F.col("n") / F.col("parts")).alias("n"), F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("parts") - 1)).alias("k"))
    one, two = (blocks.select("bucket", *(F.col(c).alias(f"{c}{i}") for c in ("tile", "k", "n"))) for i in "12")
    near = F.abs(F.col("tile1.bin") - F.col("tile2.bin")) <= 2
    same = F.col("tile1.own") & F.col("tile2.own") & (F.col("tile1.owner") == F.col("tile2.owner"))
    pairs = one.join(two, "bucket").where((F.struct("tile1", "k1") <= F.struct("tile2", "k2")) & near & ~same)
    pairs = pairs.withColumn("twin", (F.col("tile1") == F.col("tile2")) & (F.col("k1") == F.col("k2"))).withColumn("pair", F.monotonically_increasing_id())
    pairs = written(pairs, "near-block-pairs")
    rows = pairs.agg(F.sum(F.col("n1") + F.col("n2"))).first()[0] or 0
    pool = F.pmod(F.xxhash64("bucket"), F.lit(int(rows) // (4 * block) + 1))  # small blocks share groups
    task = F.when(F.col("n1") + F.col("n2") < block / 4, -1 - pool).otherwise(F.col("pair"))
    pairs = pairs.withColumn("task", task)
    member = placed.join(tiles.select("bucket", "tile", "parts"), ["bucket", "tile"]).withColumn("k", F.pmod(F.xxhash64("doc"), "parts")).select("bucket", "tile", "k", "doc", "far", "label")
    at = ["bucket", "tile", "k"]
    sides = [
        member.join(p.select("bucket", F.col(f"tile{i + 1}").alias("tile"), F.col(f"k{i + 1}").alias("k"), "task", "pair"), at).select("task", "pair", F.lit(i).alias("side"), "bucket", "doc", "far", "label")
        for i, p in enumerate((pairs, pairs.where("not twin")))
    ]
    rows = sides[0].unionByName(sides[1]).join(texts.select(F.col("doc_id").alias("doc"), "bands", "text"), "doc")
    return rows.groupBy("task").applyInPandas(lambda group: group_links(group, idf.value, least), "a bigint, b bigint")


def components(links: DataFrame, name: str) -> DataFrame:
    """(node, label): the smallest node of each node's component. Labels jump to their label's label each round."""
    both = written(links.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(links.select(F.col("b").alias("u"), F.col("a").alias("v"))), f"{name}-graph")
    label = written(both.groupBy(F.col("u").alias("node")).agg(F.least(F.min("v"), F.col("node")).alias("label")), f"{name}-label")
    while True:
        near = both.join(label.select(F.col("node").alias("v"), "label"), "v").groupBy(F.col("u").alias("node")).agg(F.min("label").alias("near"))
        up = label.select(F.col("node").alias("label"), F.col("label").alias("above"))
        step = label.join(near, "node").join(up, "label", "left").select("node", F.least("label", "near", "above").alias("next"), F.col("label").alias("was"))
        step = written(step, f"{name}-label")
        label = step.select("node", F.col("next").alias("label"))
        if not step.where("next < was").limit(1).count():
            return label


def near_classes(docs: DataFrame, *, least: float = 0.8, bands: int = 18, rows: int = 5, idf_slope: float = 0.25, block: int = 256) -> DataFrame:
    """(doc_id, class_id, class_size, copies, kept, th): the classes of all documents, one row per row of ``docs``.

    ``kept`` marks the rows of the text that stays, the class's smallest doc_id; ``th`` is the text's 64-bit hash.
    """
    spark = docs.sparkSession
    named = docs.where("doc_id is not null").select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).withColumn("th", F.xxhash64("text"))
    idf = spark.sparkContext.broadcast(idf_table(named, idf_slope))
    signed = written(signatures(named, idf, bands, rows), "near-signed")
    copies = signed.groupBy("d1", "d2").agg(F.min(F.struct("doc_id", "th")).alias("rep"), F.count(F.lit(1)).alias("copies"), F.min("bands").alias("bands"))
    copies = written(copies.select("d1", "d2", "copies", "bands", F.col("rep.doc_id").alias("rep"), F.col("rep.th").alias("th"), F.col("rep.doc_id").alias("node")), "near-copies")
    several = copies.groupBy("rep").agg(F.count(F.lit(1)).alias("texts"), F.min("th").alias("first")).where("texts > 1")
    if several.limit(1).count():  # doc_ids with several texts: all but one go under a number of their own
        own = F.when(F.col("texts").isNull() | (F.col("th") == F.col("first")), F.col("rep")).otherwise(F.xxhash64("rep", "th"))
        copies = written(copies.join(several, "rep", "left").withColumn("node", own).drop("texts", "first"), "near-copies")
    members = copies.select(F.col("node").alias("doc"), F.explode("bands").alias("bucket"))
    sizes = written(members.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "near-sizes")
    places = members.join(sizes, "bucket")
    central = places.groupBy("doc").agg(F.sum("n").alias("central"))
    members = written(places.drop("n").join(central, "doc"), "near-members")
    used = copies.select("node", F.col("rep").alias("doc_id"), "th", "bands").join(members.select(F.col("doc").alias("node")).distinct(), "node", "left_semi")
    texts = named.join(used, ["doc_id", "th"]).dropDuplicates(["node"]).select(F.col("node").alias("doc_id"), "text", "bands", F.length("text").alias("chars"))
    texts = written(texts, "near-texts")
    chosen = members.groupBy("bucket").agg(F.max_by("doc", F.struct("central", -F.col("doc"))).alias("pivot"))
    met = members.join(chosen, "bucket").where("doc <> pivot").select("bucket", "doc", F.least("doc", "pivot").alias("a"), F.greatest("doc", "pivot").alias("b"))
    met = written(met, "near-met")
    known = written(compared(met.select("a", "b").distinct(), texts, idf), "near-compared")
    label = texts.select(F.col("doc_id").alias("node"), F.col("doc_id").alias("label"), "chars")

    def joined(links: DataFrame) -> DataFrame:
        merged = components(links, "near").select(F.col("node").alias("label"), F.col("label").alias("new"))
        return written(label.join(merged, "label", "left").select("node", F.coalesce("new", "label").alias("label"), "chars"), "near-class")

    label = joined(known.where(F.col("similarity") >= least).select("a", "b"))
    met = met.join(known, ["a", "b"]).select("bucket", "doc", (1 - F.col("similarity")).alias("far")).join(label.withColumnRenamed("node", "doc"), "doc")
    found = written(block_links(met, texts, idf, least, block), "near-links")
    if found.limit(1).count():
        label = joined(found.distinct())
    of_rep = copies.drop("bands").join(label.drop("chars"), "node", "left").withColumn("label", F.coalesce("label", "node"))
    of_rep = written(of_rep, "near-reps")
    size = of_rep.groupBy("label").agg(F.sum("copies").alias("class_size"), F.min(F.struct("rep", "node")).alias("lead"))
    keyed = of_rep.withColumnRenamed("th", "rep_th").join(size, "label").withColumn("class_id", F.col("lead.rep")).withColumn("leads", F.col("lead.node") == F.col("node"))
    kept = F.col("leads") & (F.col("doc_id") == F.col("rep")) & (F.col("th") == F.col("rep_th"))
    out = signed.drop("bands").join(written(keyed, "near-keyed"), ["d1", "d2"]).select("doc_id", "class_id", "class_size", "copies", kept.alias("kept"), "th")
    none, one = F.lit(None).cast("bigint"), F.lit(1).cast("bigint")
    alone = docs.where("doc_id is null").select(none.alias("doc_id"), none.alias("class_id"), one.alias("class_size"), one.alias("copies"), F.lit(True).alias("kept"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("th"))
    return out.unionByName(alone)


def one_of_each(docs: DataFrame, **how) -> DataFrame:
    """Rows of ``docs`` without those that follow another of their class; of rows that repeat one stays."""
    stays = near_classes(docs, **how).where("kept and doc_id is not null").groupBy(F.col("doc_id").alias("of"), "th").agg(F.count(F.lit(1)).alias("n"))
    stays = written(stays, "near-stays")
    row = F.struct(*[docs[f"`{c}`"].alias(c) for c in docs.columns]).alias("row")
    named = docs.where("doc_id is not null").select(row, F.col("doc_id").cast("bigint").alias("id"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("hash"))
    rows = named.join(stays, (F.col("id") == F.col("of")) & (F.col("hash") == F.col("th")), "left_semi")
    rows = rows.dropDuplicates(["id", "hash"]) if stays.where("n > 1").limit(1).count() else rows
    return rows.select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns]).unionByName(docs.where("doc_id is null"))


def op5_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its class of near duplicates."""
    return near_classes(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("th")
