"""Document quality by attention-based multiple-instance learning.

A document is a bag of passages: its lines, cut further every ``PASSAGE`` words. Each passage is
encoded by statistics of its characters and words, by its words themselves (their shares in ``WORD_CELLS``
cells of their hashes) and a learned layer; learned gated attention
(tanh times sigmoid) weighs the passages, and the weighted sum of their codes gives the
document's score. Only documents carry labels; what each passage contributes is learned.

Fitting uses at most ``sample`` labelled documents, those with the smallest hash of doc_id, and
runs on the driver over their passage statistics. Scoring covers all passages of all documents
where they are scanned: no shuffle of texts.

Defined results: a null or empty text is a bag of one empty passage. Rows without label or
doc_id take no part in fitting but are scored; several labels of one document count as their
mean. Without any labels all scores are 0.5. Ties: a score of exactly ``cut`` is predicted 1; labelled
documents with one hash are taken in the order of doc_id. Texts of any length are scored whole. Extra columns
are ignored, whatever their names; null doc_ids stay null; rows that repeat give repeated rows; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topictree.llm import kernel

PASSAGE = 64
SIGNS = "!*#%&$|.,;:?\"'()-_/=@"
WORD_CELLS = 128
CELL_SCALE = 4.0  # many weak features: each begins at a quarter of a statistic's scale
N_STATISTICS = 5 + len(SIGNS) + 7
N_FEATURES = N_STATISTICS + WORD_CELLS


def _class_table() -> np.ndarray:
    t = np.zeros((256, 5 + len(SIGNS)), dtype=np.float32)
    t[65:91, 0] = t[97:123, 1] = t[48:58, 2] = t[128:, 3] = t[0xC3, 4] = 1
    for k, c in enumerate(SIGNS):
        t[ord(c), 5 + k] = 1
    return t


CLASSES = _class_table()


def passages(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Statistics of each passage, and the row to which it belongs; every row has at least one."""
    w = kernel.words(texts)
    n = len(w.hash)
    if not n:
        return np.zeros((len(texts), N_FEATURES), dtype=np.float32), np.arange(len(texts))
    breaks = np.concatenate(([0], np.cumsum(w.data == 10)))[w.start]
    line = np.concatenate(([True], (breaks[1:] != breaks[:-1]) | (w.row[1:] != w.row[:-1])))
    line_at = np.flatnonzero(line)
    within = np.arange(n) - np.repeat(line_at, np.diff(np.append(line_at, n)))
    first = np.flatnonzero(within % PASSAGE == 0)
    count = np.diff(np.append(first, n)).astype(np.float32)
    size = (w.end[np.append(first[1:], n) - 1] - w.start[first]).astype(np.float32)
    x = np.empty((len(first), N_FEATURES), dtype=np.float32)
    for k in range(CLASSES.shape[1]):
        sums = np.concatenate(([0], np.cumsum(CLASSES[w.data, k], dtype=np.float64)))
        x[:, k] = (sums[w.end[np.append(first[1:], n) - 1]] - sums[w.start[first]]) / size
    k = CLASSES.shape[1]
    passage = np.repeat(np.arange(len(first)), count.astype(np.int64))
    order = np.lexsort((w.hash, passage))
    p, h = passage[order], w.hash[order]
    new = np.concatenate(([True], (p[1:] != p[:-1]) | (h[1:] != h[:-1])))
    x[:, k] = np.bincount(p[new], minlength=len(first)) / count  # share of distinct words
    runs = np.flatnonzero(new)
    most = np.zeros(len(first))
    np.maximum.at(most, p[runs], np.diff(np.append(runs, n)))
    x[:, k + 1] = most / count
    same = np.concatenate(([False], (w.hash[1:] == w.hash[:-1]) & (passage[1:] == passage[:-1])))
    x[:, k + 2] = np.bincount(passage[same], minlength=len(first)) / count
    length = (w.end - w.start).astype(np.float32)
    mean = np.bincount(passage, length, minlength=len(first)) / count
    x[:, k + 3] = mean / 8
    x[:, k + 4] = np.sqrt(np.maximum(np.bincount(passage, length**2, minlength=len(first)) / count - mean**2, 0)) / 8
    last = w.data[w.end - 1]
    odd = ~((last >= 128) | ((last >= 65) & (last <= 90)) | ((last >= 97) & (last <= 122)) | (last == 46) | (last == 44))
    x[:, k + 5] = np.bincount(passage[odd], minlength=len(first)) / count
    x[:, k + 6] = np.log1p(count) / 4
    cell = (w.hash >> kernel.U64(57)).astype(np.int64)  # 128 of them
    x[:, N_STATISTICS:] = np.bincount(passage * WORD_CELLS + cell, minlength=len(first) * WORD_CELLS).reshape(-1, WORD_CELLS) / count[:, None]
    row = w.row[first]
    empty = np.setdiff1d(np.arange(len(texts)), row)
    if len(empty):
        x, row = np.concatenate((x, np.zeros((len(empty), N_FEATURES), dtype=np.float32))), np.concatenate((row, empty))
        order = np.argsort(row, kind="stable")
        x, row = x[order], row[order]
    return x, row


def _sigmoid(x):
    return 0.5 * (1 + np.tanh(0.5 * x))


class AttentionBags:
    """Passage layer, gated attention and document score, fitted by Adam on the log loss."""

    def __init__(self, hidden: int = 24, gates: int = 16, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.mean, self.sd = np.zeros(N_FEATURES), np.ones(N_FEATURES)
        g = lambda *s: rng.normal(0, 1 / np.sqrt(s[0]), s)
        self.p = {"W": g(N_FEATURES, hidden), "b": np.zeros(hidden), "V": g(hidden, gates), "U": g(hidden, gates), "w": g(gates, 1)[:, 0], "v": g(hidden, 1)[:, 0], "c": np.zeros(1)}

    def forward(self, x: np.ndarray, row: np.ndarray):
        """x: passages ordered by row; rows 0..max all occur."""
        p = self.p
        z = np.clip((x - self.mean) / self.sd, -8, 8)
        h = np.tanh(z @ p["W"] + p["b"])
        t, s = np.tanh(h @ p["V"]), _sigmoid(h @ p["U"])
        e = (t * s) @ p["w"]
        first = np.flatnonzero(np.concatenate(([True], row[1:] != row[:-1])))
        e = np.exp(e - np.maximum.reduceat(e, first)[row])
        a = e / np.add.reduceat(e, first)[row]
        bag = np.add.reduceat(a[:, None] * h, first)
        return z, h, t, s, a, first, bag, _sigmoid(bag @ p["v"] + p["c"])

    def gradient(self, x: np.ndarray, row: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        """Of the mean log loss by each parameter."""
        p = self.p
        z, h, t, s, a, first, bag, out = self.forward(x, row)
        d = (out - y) / len(y)
        db = d[:, None] * p["v"]
        grad = {"v": bag.T @ d, "c": d.sum(keepdims=True)}
        dh = a[:, None] * db[row]
        da = (h * db[row]).sum(1)
        de = a * (da - np.add.reduceat(a * da, first)[row])
        grad["w"] = (t * s).T @ de
        dts = de[:, None] * p["w"]
        dt, ds = dts * s * (1 - t**2), dts * t * s * (1 - s)
        grad["V"], grad["U"] = h.T @ dt, h.T @ ds
        dh += dt @ p["V"].T + ds @ p["U"].T
        dz = dh * (1 - h**2)
        grad["W"], grad["b"] = z.T @ dz, dz.sum(0)
        return grad

    def fit(self, x: np.ndarray, row: np.ndarray, y: np.ndarray, steps: int = 400, rate: float = 0.02, decay: float = 1e-4, bags: int = 256, seed: int = 5):
        """Rows are numbered from 0 and ordered; each step takes ``bags`` of them."""
        self.mean, self.sd = x.mean(0), x.std(0) + 1e-3
        self.sd[N_STATISTICS:] *= CELL_SCALE
        p, m, v = self.p, {}, {}
        all_x, all_row, all_y, rng = x, row, y, np.random.default_rng(seed)
        edge = np.searchsorted(all_row, np.arange(len(all_y) + 1))
        for k in range(1, steps + 1):
            some = rng.choice(len(all_y), min(bags, len(all_y)), replace=False)
            size = edge[some + 1] - edge[some]
            row = np.repeat(np.arange(len(some)), size)
            x, y = all_x[np.arange(len(row)) + np.repeat(edge[some] - np.cumsum(size) + size, size)], all_y[some]
            for n, g in self.gradient(x, row, y).items():
                g = g + decay * p[n]
                m[n] = 0.9 * m.get(n, 0) + 0.1 * g
                v[n] = 0.999 * v.get(n, 0) + 0.001 * g * g
                p[n] = p[n] - rate * min(1, 4 * (1 - k / steps) + 0.05) * (m[n] / (1 - 0.9**k)) / (np.sqrt(v[n] / (1 - 0.999**k)) + 1e-8)
        return self

    def score(self, texts: list[str]) -> np.ndarray:
        x, row = passages(texts)
        return self.forward(x, row)[-1]

    def attention(self, texts: list[str]) -> list[np.ndarray]:
        """The weights of each text's passages."""
        x, row = passages(texts)
        _, _, _, _, a, first, *_ = self.forward(x, row)
        return np.split(a, first[1:])


def labelled_sample(docs: DataFrame, labels: DataFrame, column: str, sample: int) -> DataFrame:
    """(doc_id, text, y) of at most ``sample`` labelled documents, by the smallest hash of doc_id."""
    y = labels.where(f"doc_id is not null and {column} is not null").groupBy("doc_id").agg(F.avg(F.col(column).cast("double")).alias("y"))
    some = y.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(some), "doc_id")  # at most ``sample`` rows of two numbers


def fitted(docs: DataFrame, labels: DataFrame, *, column: str = "quality", sample: int = 3000) -> AttentionBags | None:
    """A model from the rows of ``labels``; None without any."""

    def statistics(batches):
        for batch in batches:
            texts = batch["text"].tolist()
            for lo, hi in kernel.slices(texts):
                x, row = passages(texts[lo:hi])
                bags = [b.tobytes() for b in np.split(x, np.searchsorted(row, np.arange(1, hi - lo)))]
                yield pd.DataFrame({"doc_id": batch["doc_id"].iloc[lo:hi], "y": batch["y"].iloc[lo:hi], "x": bags})

    got = labelled_sample(docs, labels, column, sample).mapInPandas(statistics, "doc_id bigint, y double, x binary").toPandas()
    if not len(got):
        return None
    got = got.sort_values("doc_id", kind="stable")
    bags = [np.frombuffer(b, dtype=np.float32).reshape(-1, N_FEATURES) for b in got["x"]]
    row = np.repeat(np.arange(len(bags)), [len(b) for b in bags])
    return AttentionBags().fit(np.concatenate(bags).astype(np.float64), row, got["y"].to_numpy())


def scored(docs: DataFrame, model: AttentionBags | None, *, folds: int = 5, held: int = 0, cut: float = 0.3) -> DataFrame:
    """doc_id, held_out, score and predicted of every document."""

    def run(batches):
        for batch in batches:
            texts = batch["text"].tolist()
            s = np.concatenate([model.score(texts[lo:hi]) if model else np.full(hi - lo, 0.5) for lo, hi in kernel.slices(texts)] or [np.zeros(0)])
            yield pd.DataFrame({"doc_id": batch["doc_id"], "void": batch["void"], "held_out": batch["held_out"], "score": s, "predicted": (s >= cut).astype(np.int32)})

    rows = kernel.plain_rows(docs, "doc_id", "text", F.coalesce(kernel.in_fold(folds, held), F.lit(False)).alias("held_out"))
    return kernel.with_nulls(rows.mapInPandas(run, "doc_id bigint, void boolean, held_out boolean, score double, predicted int"), "doc_id")


def quality_model(spark: SparkSession, docs: DataFrame, sf_dir: str) -> AttentionBags | None:
    return fitted(docs, spark.read.parquet(f"{sf_dir}/labels.parquet").where(~kernel.in_fold(5, 0)))


def accepted(docs: DataFrame, model: AttentionBags | None, *, cut: float = 0.3) -> DataFrame:
    """The rows of ``docs`` that the model doesn't reject, scored where they are scanned."""
    if model is None:
        return docs

    def good(texts: pd.Series) -> pd.Series:
        t = texts.fillna("").tolist()
        return pd.Series(np.concatenate([model.score(t[lo:hi]) for lo, hi in kernel.slices(t)] or [np.zeros(0)]) >= cut)

    return docs.where(F.pandas_udf(good, "boolean")("text"))


def op9_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality scores of all documents, learned from four fifths of the labels."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return scored(docs, quality_model(spark, docs, sf_dir))
