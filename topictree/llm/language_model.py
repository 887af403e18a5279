"""Language-model scores by a hierarchical Pitman-Yor process over words.

Restaurants: one per context, whose parent is the restaurant of the context's class, whose parent
is the root. A context is the previous word (64-bit hash, folded into ``BUCKETS`` restaurants of its
class); its class is that of the word's last byte, or the text's start. The root's base gives each
training word and the unknown word the same share. Seating is sampled by Gibbs: a sweep takes the
customers of each (context, word) out and seats them again one after another, given all others; tables
are the parent's customers. A seating is drawn from one new table to the next: as long as no table opens the
chance of a new one falls like a Polya urn's, so the gap is geometric with a Beta probability. That
is the restaurant's own law at any count, at a cost by table and not by customer. Discounts come from
the numbers of once and twice seen entries, strengths are drawn from auxiliary variables; both
anew after each sweep. Predictive probabilities are averaged over the sweeps after burn-in, each under the totals of
its own state, so each state's probabilities sum to one.

Distribution. All that is known of one word is decided by its own counts and by the restaurants' totals, so
words are dealt by hash to shards of about ``shard_tokens`` tokens; a shard with a hot word is dealt on by
slices of documents into pieces, so no piece is larger, whatever a word's share. A survey counts tokens by context and by
``RANGES`` hash ranges. One shuffle brings the slices' blocks (the distinct words of a slice once, four
bytes a token) to their piece, which is written as one row: its words, (word, context) training counts and places.
From then on every job is a scan of those rows: ``burn`` + ``keep`` jobs of a sweep each, which return the restaurants'
totals for the next one, and the scoring, which goes through the same states again (seeded by shard) and
sends sums by document back to their slice. Totals are those of the sweep before, as usual for distributed sampling.
Blocks: at most one for each distinct word of a slice, however many shards there are. What reaches the driver and
what is broadcast is fixed: 65,536 contexts, 64 classes and 65,536 ranges.

Defined results: a null or empty text is one token, the end. Null doc_ids are scored but neither
train nor are held out. Rows that repeat count each. Texts of any length are scored whole. Ties don't arise. Without
training tokens every token is unknown: scores 0. Extra columns are ignored, whatever their names. An empty
table gives an empty result. Sampling is seeded, so results repeat for the same splits.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topictree.llm import kernel
from topictree.llm.kernel import U64
from topictree.session import shared_path, written

CLASSES, BUCKETS, RANGES, BLOCK = 64, 1 << 10, 1 << 16, 1 << 12
CONTEXTS = CLASSES * BUCKETS
TRAIN = 1 << 15  # beside a document's number within its slice
END = U64(0xE1D0E1D0E1D0E1D1)  # the hash of the closing token


def _class_table() -> np.ndarray:
    """Class of a word by its last byte: 1-26 letters, 27 digits, 28-47 signs, 48-63 other scripts; 0 is a text's start."""
    t = np.zeros(256, dtype=np.uint16)
    signs = "!*#%&$|.,;:?\"')-_/=@"
    for b in range(256):
        c = chr(b).lower()
        if "a" <= c <= "z" and b < 128:
            t[b] = 1 + ord(c) - 97
        elif c.isdigit() and b < 128:
            t[b] = 27
        elif b >= 128:
            t[b] = 48 + b % 16
        else:
            t[b] = 28 + (signs.index(c) if c in signs else b % 20)
    return t


CLASS_OF = _class_table()


def tokens(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash, document and context of all tokens, document by document."""
    w = kernel.words(texts)
    n, docs = len(w.hash), len(texts)
    ends = w.first[1:] + np.arange(docs)  # the closing token stands after its document's words
    at = np.arange(n) + w.row
    h, doc, context = np.empty(n + docs, dtype=U64), np.empty(n + docs, dtype=np.int64), np.zeros(n + docs, dtype=np.uint16)
    h[at], h[ends], doc[at], doc[ends] = w.hash, END, w.row, np.arange(docs)
    if n:
        context[at + 1] = CLASS_OF[w.data[w.end - 1]] * BUCKETS + (w.hash & U64(BUCKETS - 1)).astype(np.uint16)
    return h, doc, context


def gathered(batches, budget: int) -> Iterator[pd.DataFrame]:
    """Rows of a task in runs of about ``budget`` characters, across its batches."""
    held, size, rows = [], 0, 0
    for batch in batches:
        length = batch["text"].str.len().to_numpy() + 1
        lo = 0
        while lo < len(batch):
            upto = np.cumsum(length[lo:])
            n = min(int(np.searchsorted(upto, budget - size)) + 1, len(upto), TRAIN - 1 - rows)
            held.append(batch.iloc[lo : lo + n])
            size, rows, lo = size + int(upto[n - 1]), rows + n, lo + n
            if size >= budget or rows == TRAIN - 1:
                yield pd.concat(held, ignore_index=True)
                held, size, rows = [], 0, 0
    if held:
        yield pd.concat(held, ignore_index=True)


def totalled(rows: DataFrame, part: Callable[[Iterator[pd.DataFrame]], np.ndarray], n: int) -> np.ndarray:
    """The sum over tasks of a vector of n numbers, added up in two steps."""

    def run(batches):
        v = part(batches)
        for k in range(0, n, BLOCK):
            if v[k : k + BLOCK].any():
                yield pd.DataFrame({"k": [k], "g": [TaskContext.get().partitionId() % 64], "v": [v[k : k + BLOCK].tobytes()]})

    def add(group: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros(len(group["v"].iloc[0]) // 8)
        for raw in group["v"]:
            total += np.frombuffer(raw)
        return group.iloc[:1].assign(v=[total.tobytes()])

    kind, out = "k int, g int, v binary", np.zeros(n)
    sums = rows.mapInPandas(run, kind).groupBy("k", "g").applyInPandas(add, kind).groupBy("k").applyInPandas(add, kind)
    for r in sums.collect():  # n numbers
        v = np.frombuffer(r.v)
        out[r.k : r.k + len(v)] = v
    return out


def seat(c: np.ndarray, mass: np.ndarray, d: float, rng) -> np.ndarray:
    """Tables after seating c customers of one word each in an empty part of a restaurant.

    mass: what a new table weighs, (strength + discount x tables) x the parent's probability.
    """
    t = (c > 0).astype(np.float64)
    at = np.flatnonzero(c > 1)
    i, m, k = np.ones(len(at)), np.maximum(mass[at], 1e-300), np.ones(len(at))
    while len(at) > 8:
        gap = rng.geometric(np.clip(rng.beta(m, i - d * k), 1e-12, 1))
        i = i + gap
        opened = i <= c[at]
        t[at[opened]] += 1
        go = i < c[at]
        at, i, m, k = at[go], i[go], m[go], k[go] + 1  # every one that goes on has opened a table
    for e, seated, weight, tables in zip(at.tolist(), i.tolist(), m.tolist(), k.tolist(), strict=True):  # the few longest, one by one
        while (seated := seated + rng.geometric(min(max(rng.beta(weight, seated - d * tables), 1e-12), 1))) <= c[e]:
            tables += 1
        t[e] = tables
    return t


def digamma(x):
    out = np.zeros_like(x)
    for _ in range(6):
        out -= 1 / x
        x = x + 1
    return out + np.log(x) - 1 / (2 * x) - 1 / (12 * x**2) + 1 / (120 * x**4)


def drawn_strength(a: float, d: float, customers: np.ndarray, tables: np.ndarray, rng) -> float:
    """A restaurant level's strength given its discount and seating, under a Gamma(1, 1) prior."""
    on = customers > 1
    if not on.any():
        return 1.0
    c, t = customers[on], np.maximum(tables[on], 1)
    logs = np.log(np.maximum(rng.beta(a + 1, c - 1), 1e-300)).sum()
    heads = (a / d * (digamma(a / d + t) - digamma(np.full_like(t, a / d + 1)))).sum()
    return float(np.clip(rng.gamma(1 + max(heads, 0)) / (1 - logs), 1e-2, 1e4))


@dataclass
class Totals:
    """Of the context, class and root restaurants: customers and tables, discounts and strengths."""

    customers: tuple[np.ndarray, np.ndarray, np.ndarray]
    tables: tuple[np.ndarray, np.ndarray, np.ndarray]
    discount: tuple[float, float, float]
    strength: tuple[float, float, float]
    words: float

    @classmethod
    def of(cls, sums: np.ndarray, by_context: np.ndarray, before: Totals | None, seed: int) -> Totals:
        t0, c1, t1, (c2, t2, words) = np.split(sums[:SUMS], [CONTEXTS, CONTEXTS + CLASSES, CONTEXTS + 2 * CLASSES, CONTEXTS + 2 * CLASSES + 3])[:4]
        n = sums[SUMS - 6 : SUMS]
        customers, tables = (by_context, c1, np.array([c2])), (t0, t1, np.array([t2]))
        discount = tuple(float(np.clip(a / (a + 2 * b), 0.1, 0.95)) if a + b else 0.5 for a, b in zip(n[0::2], n[1::2], strict=True))
        rng, old = np.random.default_rng(seed), before.strength if before else (1.0, 1.0, 1.0)
        return cls(customers, tables, discount, tuple(drawn_strength(a, d, c, t, rng) for a, d, c, t in zip(old, discount, customers, tables, strict=True)), float(words))

    def fresh(self, level: int) -> np.ndarray:
        """What a new table weighs in each restaurant of a level, before the parent's probability."""
        return self.strength[level] + self.discount[level] * self.tables[level]

    def whole(self, level: int) -> np.ndarray:
        return self.strength[level] + self.customers[level]

    def base(self) -> float:
        """The root's probability of a word without customers."""
        return float(self.fresh(2)[0] / self.whole(2)[0] / (self.words + 1))


SUMS = CONTEXTS + 2 * CLASSES + 3 + 6


class Seating:
    """The training counts of a shard's words, sorted by word and context, and their seating."""

    def __init__(self, word: np.ndarray, context: np.ndarray, c: np.ndarray, n_words: int):
        self.word, self.context, self.c, self.n_words = word, context.astype(np.int64), c.astype(np.float64), n_words
        self.key = word << 16 | self.context
        group = self.key >> 10
        self.start = np.flatnonzero(np.append(True, group[1:] != group[:-1])) if len(c) else np.zeros(0, dtype=np.int64)
        self.of = np.repeat(np.arange(len(self.start)), np.diff(np.append(self.start, len(c))))
        self.group = group[self.start]
        self.g_word, self.g_class = self.group >> 6, self.group & 63
        self.many = np.flatnonzero(c > 1)
        self.t = np.minimum(self.c, 1)
        self.up()
        self.t1 = np.minimum(self.c1, 1)
        self.up()
        self.t2 = np.minimum(self.c2, 1)

    def up(self) -> None:
        self.c1 = np.add.reduceat(self.t, self.start) if len(self.c) else np.zeros(0)
        if hasattr(self, "t1"):
            self.c2 = np.bincount(self.g_word, self.t1, minlength=self.n_words)

    def sweep(self, totals: Totals, rng) -> Seating:
        """Seats all customers once more, level by level; each entry's own tables are taken out of its parents first."""
        d0, d1, d2 = totals.discount
        new0, new1, new2 = totals.fresh(0), totals.fresh(1), totals.base() * totals.whole(2)[0]
        all1, all2 = totals.whole(1), totals.whole(2)[0]
        e = self.many
        g, w = self.of[e], self.word[e]
        c1 = self.c1[g] - self.t[e]
        t1 = np.minimum(self.t1[g], c1)
        c2 = self.c2[w] - (self.t1[g] - t1)
        t2 = np.minimum(self.t2[w], c2)
        k = self.g_class[g]
        p = (np.maximum(c1 - d1 * t1, 0) + new1[k] * (np.maximum(c2 - d2 * t2, 0) + new2) / all2) / all1[k]
        self.t[e] = seat(self.c[e], new0[self.context[e]] * p, d0, rng)
        self.up()
        c2 = self.c2[self.g_word] - self.t1
        t2 = np.minimum(self.t2[self.g_word], c2)
        self.t1 = seat(self.c1, new1[self.g_class] * (np.maximum(c2 - d2 * t2, 0) + new2) / all2, d1, rng)
        self.up()
        self.t2 = seat(self.c2, np.full(self.n_words, new2), d2, rng)
        return self

    def sums(self) -> np.ndarray:
        """What ``Totals`` needs of this shard."""
        by = lambda at, v, n: np.bincount(at, v, minlength=n)
        once = [float((x == k).sum()) for x in (self.c, self.c1, self.c2) for k in (1, 2)]
        return np.concatenate((by(self.context, self.t, CONTEXTS), by(self.g_class, self.c1, CLASSES), by(self.g_class, self.t1, CLASSES), [self.c2.sum(), self.t2.sum(), float((self.c2 > 0).sum())], once))

    def located(self, word: np.ndarray, context: np.ndarray) -> tuple:
        """Entry and class entry of each (word, context), and which of them exist; word -1 is unknown."""
        key = word << 16 | context

        def find(keys, wanted):
            k = np.minimum(np.searchsorted(keys, wanted), max(len(keys) - 1, 0))
            return (k, keys[k] == wanted) if len(keys) else (k, np.zeros(len(wanted), dtype=bool))

        return word, context, *find(self.key, key), *find(self.group, key >> 10)

    def probability(self, totals: Totals, at: tuple) -> np.ndarray:
        """Predictive probabilities of ``located`` tokens under this state and its own totals."""
        word, context, entry, is_entry, group, is_group = at
        d0, d1, d2 = totals.discount
        root = np.append((np.maximum(self.c2 - d2 * self.t2, 0) / totals.whole(2)[0]) + totals.base(), totals.base())  # the last one: unknown
        have = lambda c, t, d, k, ok: np.where(ok, np.maximum(c - d * t, 0)[k], 0.0) if len(c) else 0.0
        k = context >> 10
        p = (have(self.c1, self.t1, d1, group, is_group) + totals.fresh(1)[k] * root[word]) / totals.whole(1)[k]
        return (have(self.c, self.t, d0, entry, is_entry) + totals.fresh(0)[context] * p) / totals.whole(0)[context]


INDEX = "shard int, piece int, slice bigint, words binary, entries binary, contexts binary, counts binary, slices binary, number binary, times binary, doc binary, context binary"
OWN = "slice bigint, ids binary, void binary, held binary, n binary"
PARTIAL = "slice bigint, model binary, plain binary, known binary, ids binary, void binary, held binary, n binary"


def merged(words: list[np.ndarray], entries: list[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The distinct training words of several parts and their counts by (word, context).

    entries: for each part the word's number in it, context and count.
    """
    every, at = np.unique(np.concatenate(words), return_inverse=True)
    base = np.cumsum([0, *map(len, words)])
    key = np.concatenate([at[base[k] + e[0]] << 16 | e[1].astype(np.int64) for k, e in enumerate(entries)])
    order = np.argsort(key, kind="stable")
    key, c = key[order], np.concatenate([e[2] for e in entries])[order]
    new = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, dtype=np.int64)
    c = np.add.reduceat(c, new).astype(np.int64) if len(key) else np.zeros(0, dtype=np.int64)
    used, word = np.unique(key[new] >> 16, return_inverse=True)
    return every[used], word, key[new] & 0xFFFF, c


def packed_entries(words, word, context, c) -> dict:
    return {"words": words.tobytes(), "entries": np.bincount(word, minlength=len(words)).astype(np.uint32).tobytes(), "contexts": context.astype(np.uint16).tobytes(), "counts": c.astype(np.uint32).tobytes()}


def opened_entries(row) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    words, n = np.frombuffer(row.words, U64), np.frombuffer(row.entries, np.uint32)
    return words, np.repeat(np.arange(len(words)), n), np.frombuffer(row.contexts, np.uint16).astype(np.int64), np.frombuffer(row.counts, np.uint32)


class ScoredCorpus:
    """A fitted model over one documents table and its scores."""

    def __init__(self, docs: DataFrame, *, slice_chars: int = 6_000_000, shard_tokens: int = 1_500_000, burn: int = 1, keep: int = 3):
        self.spark, self.burn, self.keep, self.slice_chars, self.shard_tokens = docs.sparkSession, burn, keep, slice_chars, shard_tokens
        self.docs = kernel.plain_rows(docs, "doc_id", "text", F.coalesce(kernel.in_fold(5, 1), F.lit(False)).alias("held"))
        self.survey()
        self.deal()
        self.fit()

    def survey(self) -> None:
        """Training tokens by context, all tokens by hash range; shards are runs of ranges, a hot one has several pieces."""
        budget = self.slice_chars

        def look(batches):
            v = np.zeros(CONTEXTS + RANGES)
            for rows in gathered(batches, budget):
                h, doc, context = tokens(rows["text"].tolist())
                train = ~(rows["held"] | rows["void"]).to_numpy(dtype=bool)
                v[:CONTEXTS] += np.bincount(context[train[doc]], minlength=CONTEXTS)
                v[CONTEXTS:] += np.bincount((h >> U64(48)).astype(np.int64), minlength=RANGES)
            return v

        got = totalled(self.docs, look, CONTEXTS + RANGES)
        self.by_context, ranges = got[:CONTEXTS], got[CONTEXTS:]
        self.train_tokens = int(self.by_context.sum())
        shard, load, pieces = np.zeros(RANGES, dtype=np.int32), 0.0, [1]
        for k, n in enumerate(ranges.tolist()):
            if load and load + n > self.shard_tokens:
                pieces.append(1)
                load = 0.0
            shard[k] = len(pieces) - 1
            load += n
            pieces[-1] = max(pieces[-1], -int(-n // self.shard_tokens))
        self.shard_of, self.pieces = shard, np.array(pieces, dtype=np.int32)

    def deal(self) -> None:
        """Brings each slice's blocks to their pieces and writes one row for each piece, and one for each slice."""
        shard_of, pieces, budget = self.shard_of, self.pieces, self.slice_chars
        kind = "shard int, piece int, slice bigint, words binary, times binary, doc binary, context binary"

        def cut(batches):
            number = TaskContext.get().partitionId() << 24
            for rows in gathered(batches, budget):
                h, doc, context = tokens(rows["text"].tolist())
                train = ~(rows["held"] | rows["void"]).to_numpy(dtype=bool)
                n = np.bincount(doc, minlength=len(rows))
                turn = zlib.crc32(str(number).encode())
                out = [(-1, turn % RANGES, number, rows["doc_id"].to_numpy(dtype=np.int64).tobytes(), np.packbits(rows["void"].to_numpy(dtype=bool)).tobytes(), np.packbits(rows["held"].to_numpy(dtype=bool)).tobytes(), n.astype(np.int64).tobytes())]
                doc = (doc + np.where(train[doc], TRAIN, 0)).astype(np.uint16)
                order = np.argsort(h, kind="stable")
                h, doc, context = h[order], doc[order], context[order]
                new = np.append(np.flatnonzero(np.append(True, h[1:] != h[:-1])), len(h))
                word, times = h[new[:-1]], np.diff(new).astype(np.uint32)
                shard = shard_of[(word >> U64(48)).astype(np.int64)]
                edge = np.append(np.flatnonzero(np.append(True, shard[1:] != shard[:-1])), len(word))
                for a, b in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
                    x, y, s = new[a], new[b], int(shard[a])
                    out.append((s, turn % int(pieces[s]), number, word[a:b].tobytes(), times[a:b].tobytes(), doc[x:y].tobytes(), context[x:y].tobytes()))
                yield pd.DataFrame(out, columns=[c.split()[0] for c in kind.split(", ")])
                number += 1

        def index(group: pd.DataFrame) -> pd.DataFrame:
            shard, piece = int(group["shard"].iloc[0]), int(group["piece"].iloc[0])
            if shard < 0:  # the slices' own rows
                own = {"words": group["words"], "entries": group["times"], "contexts": group["doc"], "counts": group["context"]}
                return pd.DataFrame({"shard": -1, "piece": piece, "slice": group["slice"], **own, **dict.fromkeys(("slices", "number", "times", "doc", "context"))})
            words, parts, numbers = [np.frombuffer(x, U64) for x in group["words"]], [], []
            every = np.unique(np.concatenate(words))
            for w, r in zip(words, group.itertuples(), strict=True):
                at, times = np.searchsorted(every, w), np.frombuffer(r.times, np.uint32)
                numbers.append(at.astype(np.uint32).tobytes())
                train = np.frombuffer(r.doc, np.uint16) >= TRAIN
                key = np.repeat(at, times)[train] << 16 | np.frombuffer(r.context, np.uint16)[train].astype(np.int64)
                key, c = np.unique(key, return_counts=True)
                parts.append((key, c))
            key, c = (np.concatenate(x) for x in zip(*parts, strict=True))
            own = merged([every], [(key >> 16, key & 0xFFFF, c)])
            size = np.array([[s, len(w), len(d) // 2] for s, w, d in zip(group["slice"], words, group["doc"], strict=True)], dtype=np.int64)
            join = lambda c: b"".join(group[c])
            return pd.DataFrame({"shard": [shard], "piece": [piece], "slice": [None], **{k: [v] for k, v in packed_entries(*own).items()}, "slices": [size.tobytes()], "number": [np.append(every.view(np.uint32), np.frombuffer(b"".join(numbers), np.uint32)).tobytes()], "times": [join("times")], "doc": [join("doc")], "context": [join("context")]})

        names = [c.split()[0] for c in INDEX.split(", ")]
        path = shared_path(self.spark, "lm-index")
        self.docs.mapInPandas(cut, kind).groupBy("shard", "piece").applyInPandas(lambda g: index(g)[names], INDEX).write.option("compression", "zstd").parquet(path)
        self.index = self.spark.read.schema(INDEX).parquet(path)
        hot = np.flatnonzero(self.pieces > 1).tolist()
        self.is_hot = F.col("shard").isin(hot) if hot else F.lit(False)

        def together(group: pd.DataFrame) -> pd.DataFrame:
            parts = [opened_entries(r) for r in group.itertuples()]
            own = merged([p[0] for p in parts], [p[1:] for p in parts])
            return pd.DataFrame({"shard": group["shard"].iloc[:1], **{k: [v] for k, v in packed_entries(*own).items()}})

        table = ["shard", "words", "entries", "contexts", "counts"]
        whole = self.index.where("shard >= 0").select(table)
        self.entries = whole.where(~self.is_hot)
        if hot:
            kinds = "shard int, words binary, entries binary, contexts binary, counts binary"
            self.hot = written(whole.where(self.is_hot).groupBy("shard").applyInPandas(together, kinds), "lm-hot")
            self.entries = self.entries.unionByName(self.hot)

    def fit(self) -> None:
        """A job for each sweep: all shards go through the states so far and one further, and sum it up."""
        self.states: list[Totals] = []
        by_context = self.by_context
        for number in range(self.burn + self.keep + 1):
            past = self.spark.sparkContext.broadcast(self.states)

            def sums(batches, past=past):
                v = np.zeros(SUMS)
                for batch in batches:
                    for r in batch.itertuples():
                        v += seated(r, past.value).sums()
                return v

            got = totalled(self.entries, sums, SUMS)
            self.states.append(Totals.of(got, by_context, self.states[-1] if self.states else None, number))
        self.vocabulary = int(self.states[-1].words)

    def scores(self) -> DataFrame:
        """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every document."""
        n_train, keep, burn = self.train_tokens, self.keep, self.burn
        below = n_train + 0.5 * (self.vocabulary + 1)
        states = self.spark.sparkContext.broadcast(self.states)

        def piece_scores(batches):
            held: dict[int, list[np.ndarray]] = {}
            size = 0
            for batch in batches:
                for r in batch.itertuples():
                    for s, got in scored_piece(r, states.value, burn, below):
                        if s in held:
                            held[s] = [a + b if len(a) == len(b) else longer(a, b) for a, b in zip(held[s], got, strict=True)]
                        else:
                            held[s] = got
                            size += len(got[0])
                    if size > 2_000_000:
                        yield partial(held)
                        held, size = {}, 0
            if held:
                yield partial(held)

        def slice_scores(group: pd.DataFrame) -> pd.DataFrame:
            own = group[group["ids"].notna()].iloc[0]
            ids, n_tokens = np.frombuffer(own["ids"], np.int64), np.frombuffer(own["n"], np.int64)
            n = len(ids)
            bits = lambda c: np.unpackbits(np.frombuffer(own[c], np.uint8), count=n).astype(bool)
            sums = [np.zeros(n) for _ in range(3)]
            for r in group[group["ids"].isna()].itertuples():
                for total, raw in zip(sums, (r.model, r.plain, r.known), strict=True):
                    v = np.frombuffer(raw)
                    total[: len(v)] += v
            model, plain, known = sums
            return pd.DataFrame({"doc_id": ids, "void": bits("void"), "held_out": bits("held"), "n_tokens": n_tokens, "n_known": known.round().astype(np.int64), "train_tokens": n_train, "base_score": plain, "score": model})

        columns = ["shard", "piece", "words", "entries", "contexts", "counts", "slices", "number", "times", "doc", "context"]
        rows = self.index.where((F.col("shard") >= 0) & ~self.is_hot).select(columns)
        if (self.pieces > 1).any():
            places = self.index.where(self.is_hot).drop("words", "entries", "contexts", "counts")
            several = self.spark.createDataFrame([(int(k), int(self.pieces[k])) for k in np.flatnonzero(self.pieces > 1)], "shard int, n int")  # at most RANGES rows
            table = self.hot.join(F.broadcast(several), "shard").withColumn("piece", F.explode(F.sequence(F.lit(0), F.col("n") - 1))).drop("n")
            rows = rows.unionByName(places.join(table, ["shard", "piece"]).select(columns))
        own = self.index.where("shard = -1").select("slice", *[F.lit(None).cast("binary").alias(c) for c in ("model", "plain", "known")], F.col("words").alias("ids"), F.col("entries").alias("void"), F.col("contexts").alias("held"), F.col("counts").alias("n"))
        light = rows.mapInPandas(piece_scores, PARTIAL)
        schema = "doc_id bigint, void boolean, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double"
        return kernel.with_nulls(light.unionByName(own).groupBy("slice").applyInPandas(slice_scores, schema), "doc_id")


def seated(row, past: list[Totals]) -> Seating:
    """The seating of a row's entries after as many sweeps as there are totals."""
    words, word, context, c = opened_entries(row)
    s = Seating(word, context, c, len(words))
    for k, totals in enumerate(past):
        s.sweep(totals, np.random.default_rng([int(row.shard), k]))
    return s


def longer(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    a, b = (a, b) if len(a) > len(b) else (b, a)
    out = a.copy()
    out[: len(b)] += b
    return out


def partial(held: dict[int, list[np.ndarray]]) -> pd.DataFrame:
    rows = [(s, *(x.tobytes() for x in v), None, None, None, None) for s, v in held.items()]
    return pd.DataFrame(rows, columns=[c.split()[0] for c in PARTIAL.split(", ")])


def scored_piece(row, states: list[Totals], burn: int, below: float) -> Iterator[tuple[int, list[np.ndarray]]]:
    """For each slice of a piece the sums by document: model, base, known tokens."""
    words, word, context, c = opened_entries(row)
    seats = Seating(word, context, c, len(words))
    slices = np.frombuffer(row.slices, np.int64).reshape(-1, 3)
    raw = np.frombuffer(row.number, np.uint32)
    held = len(raw) - int(slices[:, 1].sum())  # the piece's own distinct words stand first, two numbers each
    own = raw[:held].view(U64)
    if len(words):
        at = np.minimum(np.searchsorted(words, own), len(words) - 1)
        at = np.where(words[at] == own, at, -1)
    else:
        at = np.full(len(own), -1)
    w = np.repeat(at[raw[held:]], np.frombuffer(row.times, np.uint32))
    key, of = np.unique(w << 16 | np.frombuffer(row.context, np.uint16), return_inverse=True)
    place = seats.located(key >> 16, key & 0xFFFF)
    p, n = np.zeros(len(key)), 0
    for k, totals in enumerate(states[:-1]):
        seats.sweep(totals, np.random.default_rng([int(row.shard), k]))
        if k >= burn:
            p += seats.probability(states[k + 1], place)
            n += 1
    model = np.log10(p / n)[of]
    of_word = np.append(np.bincount(word, c, minlength=len(words)), 0)
    plain, known = np.log10((of_word + 0.5) / below)[w], (w >= 0).astype(np.float64)
    doc = np.frombuffer(row.doc, np.uint16) & (TRAIN - 1)
    lo = 0
    for s, _, m in slices.tolist():
        d = doc[lo : lo + m]
        size = int(d.max()) + 1
        yield s, [np.bincount(d, x[lo : lo + m], minlength=size) for x in (model, plain, known)]
        lo += m


def op2_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of all documents and their perplexity per token, learned from four fifths of them."""
    out = ScoredCorpus(spark.read.parquet(f"{sf_dir}/documents.parquet")).scores()
    return out.withColumn("perplexity", F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")))
