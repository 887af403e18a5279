"""Benchmark decontamination by greedy string tiling.

Document and test item are compared as word sequences (ASCII case folded). Seeds are shared
sequences of ``min_match`` words. For each (document, item) with enough seeds, the longest match
of unmarked words is marked again and again, longest first, as a tile on both sides; matches are
extended on prefix hashes (running Karp-Rabin values, so any length is compared in constant
time). The share of the item's words under tiles is its coverage. Because tiles may stand in
any order, a passage whose sentences were rearranged is covered as well as one in order.

Scale: the test items are a stated query set. They are read in blocks of at most
``block_words`` words; a block's index (about 40 bytes a word) is what travels to the tasks, so its
size is bounded whatever the benchmark's size. Documents stay where they are scanned: no shuffle
of texts, and ``decontaminate`` filters in the scan. With more than one block, only findings are
grouped by document.

Seeds that many items share (a question's stem) don't lead to items by themselves: where an item's
common seeds couldn't cover ``threshold`` of it, a document has to hold one of its other seeds first.
Each distinct seed of a document is looked up once, and the words of an item that its seeds reach bound
its coverage from above; only pairs that pass the bound are tiled. Equal items are folded into one.

Defined results: a null or empty text has no findings. An item of fewer than ``min_match`` words is
matched whole, an empty one never; null item_ids take no part. Documents without doc_id have no row in
``contaminated``; ``decontaminate`` judges every row by its own text, whatever its doc_id. Ties go to the
smallest item_id. Extra columns of the inputs are ignored, whatever their names. Empty tables give an empty
result (no items: all documents). Repeated rows give repeated rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topictree.llm import kernel
from topictree.llm.kernel import U64

SCHEMA = "doc_id bigint, item_id bigint, coverage double, n_tiles int, longest int, spans array<struct<start:int,length:int>>"


COMMON = 64  # a seed in more items than these doesn't lead to an item that it can't decide


class ItemIndex:
    """Sorted seed hashes of a block of items, equal items folded; 64-bit word hashes of each item."""

    def __init__(self, ids: list[int], texts: list[str], min_match: int, threshold: float):
        w = kernel.words(texts)
        every = [w.hash[w.first[k] : w.first[k + 1]] for k in range(len(ids))]
        same: dict[bytes, int] = {}
        self.ids: list[list[int]] = []
        self.items: list[np.ndarray] = []
        first = []  # text number of each distinct item
        for k, x in enumerate(every):
            at = same.setdefault(x.tobytes(), len(self.items))
            if at == len(self.items):
                self.items.append(x)
                self.ids.append([])
                first.append(k)
            self.ids[at].append(ids[k])
        item_of = np.full(len(ids), -1)
        item_of[first] = np.arange(len(first))
        self.words = np.array([len(x) for x in self.items], dtype=np.int64)
        self.by_length = []
        for n in sorted({min(min_match, len(x)) for x in self.items if len(x)}):
            h, at = kernel.grams(w, n)
            item, pos = item_of[w.row[at]], at - w.first[w.row[at]]
            keep = (item >= 0) & (np.minimum(min_match, self.words[item]) == n)
            h, item, pos = h[keep], item[keep], pos[keep]
            order = np.lexsort((pos, item, h))
            h, item, pos = h[order], item[order], pos[order]
            new = np.append(True, (h[1:] != h[:-1]) | (item[1:] != item[:-1])) if len(h) else np.zeros(0, dtype=bool)
            seed = np.cumsum(np.append(True, h[1:] != h[:-1])) - 1 if len(h) else np.zeros(0, dtype=np.int64)
            common = np.bincount(seed[new], minlength=1)[seed] > COMMON if len(h) else new
            reach = covered(item[common], pos[common], n, len(self.items))
            led = common & (reach < threshold * self.words)[item] if len(h) else common
            self.by_length.append((n, (h[~led], item[~led], pos[~led]), self.sorted_by_item(h[led], item[led], pos[led]), self.sorted_by_item(h, item, pos)))

    def sorted_by_item(self, h: np.ndarray, item: np.ndarray, pos: np.ndarray):
        """Hash and position of each item's seeds, and where each item's begin."""
        order = np.lexsort((h, item))
        return h[order], pos[order], np.searchsorted(item[order], np.arange(len(self.items) + 1))


def covered(group: np.ndarray, pos: np.ndarray, n: int, groups: int) -> np.ndarray:
    """Words of each group that lie under any of its spans of n words."""
    key = np.unique(group.astype(np.int64) << 32 | pos)
    g, p = key >> 32, key & 0xFFFFFFFF
    step = np.full(len(key), n)
    same = g[1:] == g[:-1]
    step[:-1][same] = np.minimum(n, np.diff(p)[same])
    return np.bincount(g, step, minlength=groups)


def expanded(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All numbers of the ranges lo..hi, and the range of each."""
    count = hi - lo
    of = np.repeat(np.arange(len(lo)), count)
    return np.arange(len(of)) + np.repeat(lo - np.cumsum(count) + count, count), of


def tiles(doc: np.ndarray, item: np.ndarray, at: np.ndarray, pos: np.ndarray, seed_len: int) -> list[tuple[int, int, int]]:
    """Greedy tiling: (document word, item word, length), longest first, non-overlapping.

    (at, pos) are all document and item positions whose next ``seed_len`` words are equal.
    """
    order = np.lexsort((at, at - pos))
    at, pos = at[order], pos[order]
    cut = np.flatnonzero(np.append(True, (np.diff(at) != 1) | (np.diff(pos) != 1)))
    length = np.diff(np.append(cut, len(at))) + seed_len - 1
    heap = [(-n, i, j) for n, i, j in zip(length.tolist(), at[cut].tolist(), pos[cut].tolist(), strict=True) if np.array_equal(doc[i : i + n], item[j : j + n])]
    heapq.heapify(heap)
    doc_free, item_free, out = np.ones(len(doc), dtype=bool), np.ones(len(item), dtype=bool), []
    while heap:
        length, i, j = heapq.heappop(heap)
        length = -length
        free = doc_free[i : i + length] & item_free[j : j + length]
        if free.all():
            out.append((i, j, length))
            doc_free[i : i + length] = False
            item_free[j : j + length] = False
            continue
        edge = np.flatnonzero(np.diff(np.concatenate(([False], free, [False])).astype(np.int8)))
        for a, b in zip(edge[0::2].tolist(), edge[1::2].tolist(), strict=True):  # what is left of it competes again
            if b - a >= seed_len:
                heapq.heappush(heap, (-(b - a), i + a, j + a))
    return out


def reached(row: np.ndarray, h: np.ndarray, index: ItemIndex, part: tuple, threshold: float) -> np.ndarray:
    """(row, item) pairs, as row << 32 | item, whose seeds reach ``threshold`` of the item; h: distinct seeds of each row."""
    n, (keys, items, places), (led_h, led_pos, led_at), _ = part
    entry, of = expanded(np.searchsorted(keys, h, "left"), np.searchsorted(keys, h, "right"))
    pair, pos = row[of].astype(np.int64) << 32 | items[entry], places[entry]
    if len(led_h) and len(pair):  # the common seeds of the items that another one led to
        found = np.unique(pair)
        item = found & 0xFFFFFFFF
        entry, of = expanded(led_at[item], led_at[item + 1])
        with np.errstate(over="ignore"):
            sign = lambda r, x: x ^ kernel.mix(r.astype(U64) + U64(1))
            have = np.sort(sign(row, h))
            want = sign(found[of] >> 32, led_h[entry])
        k = np.minimum(np.searchsorted(have, want), len(have) - 1)
        hit = have[k] == want
        pair, pos = np.concatenate((pair, found[of[hit]])), np.concatenate((pos, led_pos[entry[hit]]))
    found, of = np.unique(pair, return_inverse=True)
    return found[covered(of, pos, n, len(found)) >= threshold * index.words[found & 0xFFFFFFFF]]


def findings(ids: list[int], texts: list[str], index: ItemIndex, threshold: float) -> list[tuple]:
    """Rows of SCHEMA for all (document, item) whose coverage reaches the threshold."""
    out = []
    w = kernel.words(texts)
    for part in index.by_length:
        n = part[0]
        h, at = kernel.grams(w, n)
        row = w.row[at]
        order = np.lexsort((h, row))
        once = order[np.append(True, (np.diff(h[order]) != 0) | (np.diff(row[order]) != 0))] if len(order) else order
        item_h, item_pos, edge = part[3]
        for p in reached(row[once], h[once], index, part, threshold).tolist():
            r, k = p >> 32, p & 0xFFFFFFFF
            lo, hi = np.searchsorted(row, (r, r + 1))  # rows rise along the batch
            mine = slice(edge[k], edge[k + 1])
            entry, of = expanded(np.searchsorted(item_h[mine], h[lo:hi], "left"), np.searchsorted(item_h[mine], h[lo:hi], "right"))
            theirs, first = index.items[k], w.first[r]
            found = tiles(w.hash[first : w.first[r + 1]], theirs, at[lo:hi][of] - first, item_pos[mine][entry], n)
            coverage = sum(x[2] for x in found) / len(theirs)
            if coverage >= threshold:
                spans = [{"start": int(i), "length": int(x)} for i, _, x in sorted(found)]
                out += [(int(ids[r]), int(i), float(coverage), len(found), max(x[2] for x in found), spans) for i in index.ids[k]]
    return out


def is_contaminated(texts: list[str], index: ItemIndex, threshold: float) -> np.ndarray:
    out = np.zeros(len(texts), dtype=bool)
    out[[r[0] for r in findings(list(range(len(texts))), texts, index, threshold)]] = True
    return out


def item_blocks(items: DataFrame, block_words: int) -> Iterator[tuple[list[int], list[str]]]:
    """The query set in blocks of bounded size; one partition at a time reaches the driver."""
    ids, texts, size = [], [], 0
    for r in items.select(F.col("item_id").cast("bigint").alias("i"), F.coalesce("text", F.lit("")).alias("t")).where("i is not null").toLocalIterator():
        n = len(r.t) // 4 + 1
        if ids and size + n > block_words:
            yield ids, texts
            ids, texts, size = [], [], 0
        ids.append(r.i)
        texts.append(r.t)
        size += n
    if ids:
        yield ids, texts


def contaminated(docs: DataFrame, items: DataFrame, *, min_match: int = 4, threshold: float = 0.5, block_words: int = 2_000_000) -> DataFrame:
    """All (document, item) pairs whose tiles cover at least ``threshold`` of the item's words."""
    spark = docs.sparkSession
    plain = docs.where("doc_id is not null").select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    out = spark.createDataFrame([], SCHEMA)
    for ids, texts in item_blocks(items, block_words):
        index = spark.sparkContext.broadcast(ItemIndex(ids, texts, min_match, threshold))  # at most ``block_words`` words

        def scan(batches, index=index):
            for batch in batches:
                all_ids, all_texts = batch["doc_id"].tolist(), batch["text"].tolist()
                for lo, hi in kernel.slices(all_texts):
                    found = findings(all_ids[lo:hi], all_texts[lo:hi], index.value, threshold)
                    if found:
                        yield pd.DataFrame(found, columns=["doc_id", "item_id", "coverage", "n_tiles", "longest", "spans"])

        out = out.unionByName(plain.mapInPandas(scan, SCHEMA))
    return out


def decontaminate(docs: DataFrame, items: DataFrame, *, min_match: int = 4, threshold: float = 0.5, block_words: int = 2_000_000) -> DataFrame:
    """``docs`` without the rows whose text is contaminated, filtered where they are scanned."""
    for ids, texts in item_blocks(items, block_words):
        index = docs.sparkSession.sparkContext.broadcast(ItemIndex(ids, texts, min_match, threshold))  # at most ``block_words`` words

        def clean(texts: pd.Series, index=index) -> pd.Series:
            t = texts.fillna("").tolist()
            return pd.Series(~np.concatenate([is_contaminated(t[lo:hi], index.value, threshold) for lo, hi in kernel.slices(t)] or [np.zeros(0, dtype=bool)]))

        docs = docs.where(F.pandas_udf(lambda t, clean=clean: clean(t), "boolean")("text"))
    return docs


def op10_benchmark_decontamination(spark, sf_dir: str) -> DataFrame:
    """All contaminated documents with the item that is covered most, over whole tables."""
    found = contaminated(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    best = F.max_by(F.struct("item_id", "coverage", "n_tiles", "longest", "spans"), F.struct("coverage", -F.col("item_id")))
    return found.groupBy("doc_id").agg(best.alias("b"), F.count_distinct("item_id").alias("n_items"), F.sort_array(F.collect_set("item_id")).alias("items")).select("doc_id", "b.*", "n_items", "items")
