"""Bags of words and the additive counters of (node, term)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from topictree.functions.columns import ROOT, WORD, ancestors, clipped, parent_of, word_list

FREQUENCY = ["node", "term", "smc", "snc", "sf1", "sf2"]


def tokens(docs: DataFrame, text: str = "text", *, pattern: str = WORD, stop: DataFrame | list[str] | None = None, stemmer=None, ngrams: int = 1) -> DataFrame:
    """doc_id and its terms in order, as an array ``terms``; ``ngrams`` adds sequences joined by spaces.

    ``stop`` is a list of words or a DataFrame with column ``term``, which must be small.
    """
    words = word_list(F.col(text), pattern)
    if stop is not None:
        if isinstance(stop, DataFrame):
            stop = [r[0] for r in stop.select("term").limit(10_001).collect()]
            if len(stop) > 10_000:
                raise ValueError("a stop list of more than 10,000 words; drop them from the bag by an anti join instead")
        banned = F.array(*[F.lit(s) for s in stop]) if stop else F.array().cast("array<string>")
        words = F.filter(words, lambda w: ~F.array_contains(banned, w))
    if stemmer is not None:
        words = F.transform(words, lambda w: stemmer(w))
    out = docs.withColumn("terms", words)
    if ngrams > 1:
        w = F.col("terms")  # a column of its own, so that its expression isn't repeated for each element
        parts = [w]
        for n in range(2, ngrams + 1):
            shifted = [F.slice(w, F.lit(k + 1), F.greatest(F.size(w) - (n - 1), F.lit(0))) for k in range(n)]
            joined = shifted[0]
            for x in shifted[1:]:
                joined = F.zip_with(joined, x, lambda a, b: F.concat_ws(" ", a, b))
            parts.append(joined)
        out = out.withColumn("terms", F.concat(*parts))
    return out


def bag(docs: DataFrame, text: str = "text", *, strategy: str = "shuffle", transform: tuple | None = None, **how) -> DataFrame:
    """doc_id, term, n, len, frac. len counts the terms kept; frac is n / len.

    strategy 'shuffle' groups (document, term) with partial sums; 'inline' counts inside each
    row in Arrow batches, which needs no exchange at all where a document is one row.
    """
    rows = tokens(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text), text, **how).select("doc_id", "terms")
    if strategy == "inline":

        def count(batches):
            for b in batches:
                lists = b.column(1)
                edge = lists.offsets.to_numpy()
                term = lists.flatten().dictionary_encode()
                row = np.repeat(np.arange(len(b)), np.diff(edge))
                key, n = np.unique(row << 32 | term.indices.to_numpy(), return_counts=True)
                at = pa.array(key >> 32)
                yield pa.RecordBatch.from_arrays([b.column(0).take(at), pa.array(np.diff(edge)[key >> 32].astype(np.int64)), term.dictionary.take(pa.array(key & 0xFFFFFFFF)), pa.array(n.astype(np.int64))], ["doc_id", "len", "term", "n"])

        out = rows.where(F.size("terms") > 0).mapInArrow(count, "doc_id bigint, len bigint, term string, n bigint")
    else:
        out = rows.select("doc_id", F.size("terms").cast("bigint").alias("len"), F.explode("terms").alias("term")).groupBy("doc_id", "len", "term").agg(F.count(F.lit(1)).alias("n"))
    n = clipped(F.col("n"), transform)
    return out.select("doc_id", "term", n.alias("n"), "len", (n / F.col("len")).alias("frac"))


def term_dictionary(terms: DataFrame) -> DataFrame:
    """(tid, term): 64-bit hashes; ``collisions`` tells whether any two terms share one."""
    return terms.select(F.xxhash64("term").alias("tid"), "term").dropDuplicates()


def encode(df: DataFrame) -> DataFrame:
    return df.withColumn("tid", F.xxhash64("term")).drop("term")


def decode(df: DataFrame, dictionary: DataFrame) -> DataFrame:
    return df.join(dictionary, "tid").drop("tid")


def collisions(dictionary: DataFrame) -> DataFrame:
    return dictionary.groupBy("tid").agg(F.count_distinct("term").alias("terms")).where("terms > 1")


def memberships(labels: DataFrame) -> DataFrame:
    """(doc_id, node) with all nodes above each label, each once a document."""
    return labels.select("doc_id", F.explode(ancestors(F.col("node"))).alias("node")).distinct()


def _measures(frac: Column, exact: bool) -> list[Column]:
    kind = "decimal(38,18)" if exact else "double"
    return [F.count(F.lit(1)).alias("smc"), F.sum("n").alias("snc"), F.sum(frac.cast(kind)).alias("sf1"), F.sum((frac * frac).cast(kind)).alias("sf2")]


def frequency(bags: DataFrame, labels: DataFrame, *, many: bool = False, exact: bool = False, min_docs: int = 1) -> DataFrame:
    """Counters of every (node, term): documents, occurrences, sums of fractions and their squares.

    Documents are folded at their label first and that much smaller table is carried up the
    tree: the sums are additive. With ``many`` a document may have several labels; it then
    counts once at each common ancestor, so those documents are folded by membership.
    Both sides grow with the corpus, and a bag has many more rows than Spark expects of its
    texts: they are merged, never broadcast through the driver.
    """
    if many:
        out = bags.join(memberships(labels).hint("merge"), "doc_id").groupBy("node", "term").agg(*_measures(F.col("frac"), exact))
    else:
        out = roll_up(bags.join(labels.select("doc_id", "node").hint("merge"), "doc_id").groupBy("node", "term").agg(*_measures(F.col("frac"), exact)))
    out = out.where(F.col("smc") >= min_docs) if min_docs > 1 else out
    return out.select("node", "term", "smc", "snc", F.col("sf1").cast("double").alias("sf1"), F.col("sf2").cast("double").alias("sf2"))


def roll_up(leaf: DataFrame) -> DataFrame:
    return fold(leaf.withColumn("node", F.explode(ancestors(F.col("node")))))


def fold(log: DataFrame) -> DataFrame:
    """Sums a log of counters, signed or not; entries of which nothing is left vanish."""
    return log.groupBy("node", "term").agg(*[F.sum(c).alias(c) for c in ("smc", "snc", "sf1", "sf2")]).where("smc <> 0")


def totals(freq: DataFrame, labels: DataFrame) -> DataFrame:
    """node, docs (empty documents too), tokens, lexicon."""
    docs = memberships(labels).groupBy("node").agg(F.count(F.lit(1)).alias("docs"))
    words = freq.groupBy("node").agg(F.sum("snc").alias("tokens"), F.count(F.lit(1)).alias("lexicon"))
    return docs.join(words, "node", "left").select("node", "docs", F.coalesce("tokens", F.lit(0)).alias("tokens"), F.coalesce("lexicon", F.lit(0)).alias("lexicon"))


def rank_frequency(freq: DataFrame) -> DataFrame:
    """Zipf's law: slope and fit of ln frequency on ln rank over the root's terms, by groups of equal frequency."""
    from pyspark.sql import Window

    same = freq.where(F.col("node") == ROOT).groupBy("snc").agg(F.count(F.lit(1)).alias("terms"))
    upto = Window.orderBy(F.desc("snc")).rowsBetween(Window.unboundedPreceding, 0)  # one row for each distinct frequency
    ranked = same.withColumn("rank", F.sum("terms").over(upto))
    return ranked.agg(F.count(F.lit(1)).alias("points"), F.regr_slope(F.log("snc"), F.log("rank")).alias("slope"), F.regr_r2(F.log("snc"), F.log("rank")).alias("r2"))


def check_limits(freq: DataFrame, labels: DataFrame) -> DataFrame:
    """Nodes, terms and documents against the widths of their ids."""
    n = freq.agg(F.count_distinct("node").alias("nodes"), F.count_distinct("term").alias("terms")).crossJoin(labels.agg(F.count_distinct("doc_id").alias("docs")))  # one row each
    return n.select("*", (F.col("nodes") <= 2**31 - 1).alias("nodes_fit"), (F.col("terms") <= 2**32).alias("terms_fit"), (F.col("docs") <= 2**63 - 1).alias("docs_fit"))


def children(total: DataFrame) -> DataFrame:
    """parent, node, docs, tokens, lexicon of every node below the root."""
    return total.where(F.col("node") != ROOT).withColumn("parent", parent_of(F.col("node")))


def prefix_sums(rows: DataFrame, keys: list[str], order: str, value: str, out: str, *, block: int = 1 << 16) -> DataFrame:
    """Running sums of ``value`` by the whole number ``order`` within ``keys``, over blocks of it: no key is one task."""
    from pyspark.sql import Window

    cut = rows.withColumn("block", F.floor(F.col(order) / block))
    inside = F.sum(value).over(Window.partitionBy(*keys, "block").orderBy(order).rowsBetween(Window.unboundedPreceding, 0))
    sums = cut.groupBy(*keys, "block").agg(F.sum(value).alias("held"))
    before = F.sum("held").over(Window.partitionBy(*(keys or [F.lit(0)])).orderBy("block")) - F.col("held")  # a row for each block
    return cut.withColumn("inside", inside).join(sums.withColumn("before", before).drop("held"), [*keys, "block"]).withColumn(out, F.col("inside") + F.col("before")).drop("block", "inside", "before")
