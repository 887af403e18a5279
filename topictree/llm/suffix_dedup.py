"""Repeated passages by sparse suffix arrays.

Of each document's suffixes (by words) those are retained that begin at a minimiser: the
``KEY``-word sequence with the least hash of ``WINDOW`` consecutive ones. Two documents that share
``min_words`` = KEY + WINDOW - 1 words retain a suffix at the same place of the shared passage.
Suffixes whose first KEY words occur once are left out; the others are sorted by what follows
and compared with the nearest neighbours from other documents, then sorted and compared by what
stands before, so both the longest match to the right and to the left are seen. Each match is
extended left and right; matches of ``min_words`` words or more mark their span in both
documents. Where three or more suffixes share a key, a passage may need the left of one neighbour
and the right of another: there each sequence of ``min_words`` words that has the key as its minimiser
and isn't marked yet is looked up by its hash. So the words marked are those of all sequences
of ``min_words`` words that two documents share, no more and no fewer. Overlapping spans are joined;
``pieces`` keeps the part that each comparison found, with the other document.

Copies are folded first: of equal word sequences one takes part, and each copy of at least
``min_words`` words is a repeat as a whole.

Scale: one pass emits about one small row for 16 words (periodic text of period p one for p words:
a thinned run could miss the place where another document's run begins or ends); counts per key are folded in each task.
Only documents that hold a repeated key are read again. The sorts are range-partitioned, so a
passage that a third of all documents share is spread over tasks; the two rows at each border
between tasks are compared in a further step, two rows a task. No group is gathered anywhere.

Defined results: null or empty texts and texts under ``min_words`` words have no repeats; texts of any
length are read whole. Null doc_ids take no part. Rows that repeat count as one document (one doc_id),
other rows with equal text are copies; rows of one doc_id with different texts are different documents, told
apart by ``digest``. Ties (several partners for a span) go to the smallest doc_id. Repeats within one document
alone aren't reported. Extra columns are ignored, whatever their names. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from topictree.llm import kernel
from topictree.llm.kernel import U64
from topictree.llm.near_dup import sequence_digest
from topictree.session import written

KEY, WINDOW = 20, 31
LEFT, RIGHT = WINDOW - 1, WINDOW - 1  # words kept before the key and after it
SPAN = "doc bigint, lo bigint, hi bigint, other bigint"


def each_minimum(h: np.ndarray, size: int) -> np.ndarray:
    """For each full window the position of its least value (the last one of equals)."""
    n = len(h) - size + 1
    if n <= 0:
        return np.zeros(0, dtype=np.int64)
    best, at = h.copy(), np.arange(len(h))
    reach = 1
    while reach < size:  # minima over reach values become minima over up to twice as many
        step = min(reach, size - reach)
        m = len(best) - step
        right = best[step:] <= best[:m]
        best, at = np.where(right, best[step:], best[:m]), np.where(right, at[step:], at[:m])
        reach += step
    return at[:n]


def window_minima(h: np.ndarray, size: int) -> np.ndarray:
    return np.unique(each_minimum(h, size))


def retained(w: kernel.Words) -> tuple[np.ndarray, np.ndarray]:
    """(key, word) of the suffixes that a batch retains."""
    h, at = kernel.grams(w, KEY)
    if len(h) < WINDOW:
        return h[:0], at[:0]
    row = w.row[at]
    pick = window_minima(h, WINDOW)
    keep = np.zeros(len(h), dtype=bool)
    full = np.flatnonzero(row[: len(h) - WINDOW + 1] == row[WINDOW - 1 :])
    # windows across two documents may add positions, which does no harm, but none may be missed
    keep[pick] = True
    inside = np.zeros(len(h) + 1, dtype=np.int64)
    np.add.at(inside, full, 1)
    np.add.at(inside, full + WINDOW, -1)
    keep &= np.cumsum(inside)[:-1] > 0
    pick = np.flatnonzero(keep)
    return h[pick], at[pick]


def suffixes(docs: DataFrame) -> DataFrame:
    """(key, doc, word): the retained suffixes."""

    def run(batches):
        for batch in batches:
            ids, texts = batch["doc"].to_numpy(dtype=np.int64), batch["text"].tolist()
            for lo, hi in kernel.slices(texts):
                w = kernel.words(texts[lo:hi], lower=False)
                key, at = retained(w)
                if len(key):
                    yield pd.DataFrame({"key": key.view(np.int64), "doc": ids[lo:hi][w.row[at]], "word": (at - w.first[w.row[at]]).astype(np.int32)})

    return docs.mapInPandas(run, "key bigint, doc bigint, word int")


def digests(docs: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            ids, texts = batch["doc"].to_numpy(dtype=np.int64), batch["text"].tolist()
            for lo, hi in kernel.slices(texts):
                w = kernel.words(texts[lo:hi], lower=False)
                d1, d2 = sequence_digest(w)
                yield pd.DataFrame({"doc": ids[lo:hi], "d1": d1.view(np.int64), "d2": d2.view(np.int64), "n_words": np.diff(w.first).astype(np.int64)})

    return docs.mapInPandas(run, "doc bigint, d1 bigint, d2 bigint, n_words bigint")


def with_surroundings(docs: DataFrame) -> DataFrame:
    """(key, doc, word, after, before): what follows each repeated key and what stands before it (nearest first), 4 bytes a word."""

    def run(batches):
        for batch in batches:
            ids, texts, all_keys, all_words = batch["doc"].to_numpy(dtype=np.int64), batch["text"].tolist(), batch["keys"], batch["words"]
            for lo, hi in kernel.slices(texts):
                w = kernel.words(texts[lo:hi], lower=False)
                here = [np.asarray(x, dtype=np.int64) for x in all_words.iloc[lo:hi]]
                row = np.repeat(np.arange(hi - lo), [len(x) for x in here])
                word = np.concatenate(here)
                at = w.first[row] + word
                code = np.concatenate((np.maximum(w.hash >> U64(32), U64(1)).astype(np.uint32), [0]))  # 0 is beyond the text
                end = len(code) - 1
                right = at[:, None] + KEY + np.arange(RIGHT)
                left = at[:, None] - 1 - np.arange(LEFT)
                right = np.where(right < w.first[row + 1][:, None], right, end)
                left = np.where(left >= w.first[row][:, None], left, end)
                yield pd.DataFrame({
                    "key": np.concatenate([np.asarray(x, dtype=np.int64) for x in all_keys.iloc[lo:hi]]), "doc": ids[lo:hi][row], "word": word.astype(np.int32),
                    "after": [x.tobytes() for x in code[right].astype(">u4")], "before": [x.tobytes() for x in code[left].astype(">u4")],
                })

    return docs.mapInPandas(run, "key bigint, doc bigint, word int, after binary, before binary")


def common(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Words that the rows of a and b have in common from their start."""
    same = (a == b) & (a != 0)
    return np.where(same.all(1), same.shape[1], np.argmin(same, 1))


def matches(key, doc, word, after, before, least: int) -> pd.DataFrame:
    """Spans of sorted rows by comparison with the nearest rows of other documents on either side."""
    n = len(key)
    new = np.concatenate(([True], (key[1:] != key[:-1]) | (doc[1:] != doc[:-1])))
    run = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    after_run = np.append(np.flatnonzero(new)[1:], n)[np.cumsum(new) - 1]
    out = []
    for other in (run - 1, after_run):
        p = np.flatnonzero((other >= 0) & (other < n))
        q = other[p]
        p, q = p[key[p] == key[q]], q[key[p] == key[q]]
        if len(p):
            left, right = common(before[p], before[q]), common(after[p], after[q]) + KEY
            ok = left + right >= least
            for x, y in ((p[ok], q[ok]), (q[ok], p[ok])):
                out.append(pd.DataFrame({"doc": doc[x], "lo": word[x] - left[ok], "hi": word[x] + right[ok], "other": doc[y]}))
    return pd.concat(out, ignore_index=True) if out else pd.DataFrame({"doc": doc[:0], "lo": doc[:0], "hi": doc[:0], "other": doc[:0]})


def _opened(batch: pd.DataFrame):
    wide = lambda c, n: np.frombuffer(b"".join(batch[c]), dtype=">u4").reshape(-1, n)
    return batch["key"].to_numpy(), batch["doc"].to_numpy(), batch["word"].to_numpy(dtype=np.int64), wide("after", RIGHT), wide("before", LEFT)


def neighbours(rows: DataFrame, side: str, least: int) -> DataFrame:
    """Spans found in the order of ``side`` (after or before), over all tasks and their borders."""
    ordered = rows.repartitionByRange("key", side, "doc").sortWithinPartitions("key", side, "doc")

    def run(batches):
        held, first, last = None, None, None
        for batch in batches:
            if not len(batch):
                continue
            first = batch.iloc[:1] if first is None else first
            last = batch.iloc[-1:]
            batch = batch if held is None else pd.concat((held, batch), ignore_index=True)
            found = matches(*_opened(batch), least).drop_duplicates()
            if len(found):
                yield found.assign(border=-1, key=0, word=0, after=None, before=None)
            other = batch[batch["doc"] != batch["doc"].iloc[-1]].iloc[-1:]  # the last row and the last one of another document
            held = pd.concat((other, batch.iloc[-1:]), ignore_index=True)
        if first is not None:
            k = 2 * TaskContext.get().partitionId()
            for edge, at in ((first, k), (last, k + 1)):
                yield edge.assign(lo=0, hi=0, other=0, border=at)

    columns = "doc bigint, lo bigint, hi bigint, other bigint, border bigint, key bigint, word int, after binary, before binary"
    names = [c.split()[0] for c in columns.split(", ")]
    found = written(ordered.mapInPandas(lambda it: (x[names] for x in run(it)), columns), f"repeats-{side}")
    edges = found.where("border >= 0").orderBy("border").coalesce(1)  # two rows a task

    def across(batches):
        rows = pd.concat(list(batches), ignore_index=True)
        if len(rows):
            rows = rows.sort_values("border", kind="stable", ignore_index=True)
            yield matches(*_opened(rows), least)

    return found.where("border < 0").select("doc", "lo", "hi", "other").unionByName(edges.mapInPandas(across, SPAN))


def open_windows(docs: DataFrame, least: int) -> DataFrame:
    """(hash, doc, word): sequences of ``least`` words not marked yet whose minimiser is one of ``several`` (its positions)."""

    def run(batches):
        for batch in batches:
            ids, texts, several, marked = batch["doc"].to_numpy(dtype=np.int64), batch["text"].tolist(), batch["several"].tolist(), batch["marked"].tolist()
            for lo, hi in kernel.slices(texts):
                w = kernel.words(texts[lo:hi], lower=False)
                h, at = kernel.grams(w, KEY)
                full, start = kernel.grams(w, least)
                if not len(full):
                    continue
                wanted, done = np.zeros(len(w.hash) + 1, dtype=bool), np.zeros(len(w.hash) + 2, dtype=np.int64)
                for k in range(lo, hi):
                    first = w.first[k - lo]
                    wanted[first + np.asarray(several[k], dtype=np.int64)] = True
                    for a, b in [] if marked[k] is None else [(x["lo"], x["hi"]) for x in marked[k]]:
                        done[first + a] += 1
                        done[max(first + a, first + b - least + 1)] -= 1
                gram = np.searchsorted(at, start)  # the first key of each sequence
                pick = at[each_minimum(h, WINDOW)[gram]]
                keep = wanted[pick] & (np.cumsum(done)[start] == 0)
                start = start[keep]
                row = w.row[start]
                yield pd.DataFrame({"hash": full[keep].view(np.int64), "doc": ids[lo:hi][row], "word": start - w.first[row]})

    return docs.mapInPandas(run, "hash bigint, doc bigint, word bigint")


def joined(spans: DataFrame) -> DataFrame:
    """Overlapping spans of each document as one: doc, lo, hi, other, pieces."""
    before = Window.partitionBy("doc").orderBy("lo", "hi")
    spans = spans.withColumn("new", F.when(F.col("lo") > F.max("hi").over(before.rowsBetween(Window.unboundedPreceding, -1)), 1).otherwise(0))
    piece = spans.withColumn("part", F.sum("new").over(before)).groupBy("doc", "part", "other").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    found = F.struct(F.col("other").alias("other_id"), F.col("lo").alias("start_word"), (F.col("hi") - F.col("lo")).alias("n_words"))
    return piece.groupBy("doc", "part").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.min("other").alias("other"), F.sort_array(F.collect_list(found)).alias("pieces")).drop("part")


def repeats(docs: DataFrame, *, min_words: int = KEY + WINDOW - 1) -> DataFrame:
    """(doc_id, digest, start_word, n_words, other_id, pieces, copy): maximal spans of shared sequences of ``min_words`` words.

    ``pieces``: the parts that comparisons found, each with the other document (other_id, start_word, n_words);
    ``other_id`` is the smallest of them. ``min_words`` must be at least KEY + WINDOW - 1.
    """
    if min_words < KEY + WINDOW - 1:
        raise ValueError(f"min_words is at least {KEY + WINDOW - 1}")
    plain = docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("bigint").alias("doc"), "text")
    named = written(digests(plain), "repeats-digests")
    several = written(named.groupBy("doc").agg(F.min("d1").alias("a"), F.max("d1").alias("b")).where("a < b").select("doc"), "repeats-several")
    if not several.limit(1).count():
        return _repeats(plain, named, min_words)
    key = F.when(F.col("more"), F.xxhash64("doc", "text")).otherwise(F.col("doc"))  # doc_ids with several texts
    keyed = written(plain.join(several.withColumn("more", F.lit(True)), "doc", "left").select(key.alias("key"), "doc", "text"), "repeats-keyed")
    plain = keyed.select(F.col("key").alias("doc"), "text")
    out = written(_repeats(plain, written(digests(plain), "repeats-digests"), min_words).withColumnRenamed("doc_id", "key"), "repeats-found")
    names = keyed.select("key", "doc").distinct()
    of = names.select(F.col("key").alias("other_key"), F.col("doc").alias("other_doc"))
    piece = out.select("key", "start_word", F.explode("pieces").alias("p")).join(of, F.col("p.other_id") == F.col("other_key"))
    piece = piece.groupBy("key", "start_word").agg(F.min("other_doc").alias("other_id"), F.sort_array(F.collect_list(F.struct(F.col("other_doc").alias("other_id"), F.col("p.start_word").alias("start_word"), F.col("p.n_words").alias("n_words")))).alias("pieces"))
    return out.drop("other_id", "pieces").join(names, "key").join(piece, ["key", "start_word"]).select(F.col("doc").alias("doc_id"), "digest", "start_word", "n_words", "other_id", "pieces", "copy")


def _repeats(plain: DataFrame, named: DataFrame, min_words: int) -> DataFrame:
    """``repeats`` where a doc has one text."""
    groups = named.groupBy("d1", "d2").agg(F.min("doc").alias("rep"), F.max("doc").alias("most"), F.count(F.lit(1)).alias("copies"))
    copied = written(groups.where("rep < most"), "repeats-copies")
    found = written(suffixes(plain), "repeats-suffixes")
    keys = written(found.groupBy("key").agg(F.min("doc").alias("a"), F.max("doc").alias("b"), F.count(F.lit(1)).alias("n")).where("a < b").select("key", (F.col("n") > 2).alias("more")), "repeats-keys")
    follows = named.join(copied, ["d1", "d2"]).where("doc <> rep").select("doc").distinct()
    mine = found.join(keys, "key").join(written(follows, "repeats-follow"), "doc", "left_anti")
    mine = written(mine.groupBy("doc").agg(F.collect_list("key").alias("keys"), F.collect_list("word").alias("words"), F.collect_list(F.when(F.col("more"), F.col("word"))).alias("several")), "repeats-mine")
    once = plain.dropDuplicates(["doc"]) if named.groupBy("doc").agg(F.count(F.lit(1)).alias("n")).where("n > 1").limit(1).count() else plain
    rows = written(with_surroundings(once.join(mine.drop("several"), "doc")), "repeats-rows")
    spans = written(neighbours(rows, "after", min_words).unionByName(neighbours(rows, "before", min_words)).distinct(), "repeats-spans")
    marked = joined(spans).groupBy("doc").agg(F.collect_list(F.struct("lo", "hi")).alias("marked"))
    left = mine.where(F.size("several") > 0).select("doc", "several").join(marked, "doc", "left")
    windows = written(open_windows(once.join(left, "doc"), min_words), "repeats-windows")
    shared = windows.groupBy("hash").agg(F.min("doc").alias("a"), F.max("doc").alias("b")).where("a < b")
    more = windows.join(written(shared, "repeats-shared"), "hash").select("doc", F.col("word").alias("lo"), (F.col("word") + min_words).alias("hi"), F.when(F.col("doc") == F.col("a"), F.col("b")).otherwise(F.col("a")).alias("other"))
    spans = joined(spans.unionByName(more))
    digest = named.select("doc", F.col("d1").alias("digest")).distinct()
    spans = spans.join(digest, "doc").select(F.col("doc").alias("doc_id"), "digest", F.col("lo").alias("start_word"), (F.col("hi") - F.col("lo")).alias("n_words"), F.col("other").alias("other_id"), "pieces")
    whole = named.join(copied, ["d1", "d2"]).where(F.col("n_words") >= min_words).distinct()
    other = F.when(F.col("doc") == F.col("rep"), F.col("most")).otherwise(F.col("rep"))
    zero = F.lit(0).cast("bigint")
    whole = whole.select(F.col("doc").alias("doc_id"), F.col("d1").alias("digest"), zero.alias("start_word"), "n_words", other.alias("other_id"), F.array(F.struct(other.alias("other_id"), zero.alias("start_word"), "n_words")).alias("pieces"))
    part = spans.join(written(whole.select("doc_id"), "repeats-whole"), "doc_id", "left_anti")
    return whole.withColumn("copy", F.lit(True)).unionByName(part.withColumn("copy", F.lit(False)))


def without_repeats(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """``docs`` with each span cut out of the texts of all but the smallest doc_id that it names."""
    later = spans.where("other_id < doc_id").groupBy(F.col("doc_id").alias("of")).agg(F.collect_list(F.struct("digest", "start_word", "n_words")).alias("spans"))
    rows = docs.select(F.struct(*[docs[f"`{c}`"].alias(c) for c in docs.columns]).alias("row")).join(later, F.col("row.doc_id") == F.col("of"), "left")

    def cut(texts: pd.Series, spans: pd.Series) -> pd.Series:
        out = []
        for t, s in zip(texts, spans, strict=True):
            if s is None or t is None:
                out.append(t)
                continue
            w = kernel.words([t], lower=False)
            raw, keep, at, mine = w.data.tobytes(), [], 0, int(sequence_digest(w)[0].view(np.int64)[0])
            for x in sorted((x for x in s if x["digest"] == mine), key=lambda x: x["start_word"]):
                a, b = int(w.start[x["start_word"]]), int(w.end[x["start_word"] + x["n_words"] - 1])
                keep.append(raw[at:a])
                at = max(at, b)
            out.append((b"".join(keep) + raw[at:-1]).decode("utf-8", "replace"))
        return pd.Series(out)

    kind = "array<struct<digest:bigint,start_word:bigint,n_words:bigint>>"
    text = F.pandas_udf(cut, "string")("row.text", F.col("spans").cast(kind))
    return rows.select(*[text.alias(c) if c == "text" else F.col(f"row.`{c}`").alias(c) for c in docs.columns])


def op7_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All passages of 50 words or more that documents share."""
    return repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
