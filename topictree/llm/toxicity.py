"""Toxic spans by a linear-chain conditional random field, and document scores from its marginals.

States are clean and toxic. A token's potential is the sum of hashed weights of its word (ASCII
case folded, outer signs trimmed) and its beginnings and endings, so inflected or disguised forms
of known words are recognised; transitions tie neighbours together. A line of any length is one
chain. Forward-backward runs over all lines of a batch at once, one array step per position; long
lines are worked on in segments of ``SEGMENT`` words, past which messages are carried exactly.

Labelled tokens come from labelled documents: in a clean document every token is clean; in a
toxic one those tokens are toxic whose word or affix is significantly tied to toxic documents
(log-likelihood ratio over distinct texts), at least the strongest one. Training and relabelling
with the marginals alternate ``rounds`` times. Document scores are a logistic function of the
marginals' maximum, noisy-or and number, fitted on the same documents.

Fitting uses at most ``sample`` labelled documents on the driver, those with the smallest hash of
doc_id. Scoring covers whole texts where they are scanned: no shuffle.

Defined results: null or empty texts have no tokens and get the score of a text without toxic
tokens. Rows without label or doc_id take no part in fitting but are scored; several labels of
one document count as their mean, a half as toxic. Without any label (or with none of one kind) all
scores are next to 0 (or 1). Ties: a score of exactly ``cut`` is predicted 1; labelled documents with
one hash are taken in the order of doc_id. Extra columns are ignored, whatever their names; null
doc_ids stay null; rows that repeat give repeated rows; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topictree.llm import kernel
from topictree.llm.kernel import U64
from topictree.llm.quality import labelled_sample

SEGMENT, BITS = 64, 18
AFFIXES = ((0, 3), (0, 4), (0, 5), (1, 3), (1, 4), (1, 5))  # side, bytes
_SIGN = np.zeros(256, dtype=bool)
_SIGN[[c for c in range(33, 128) if not chr(c).isalnum()]] = True


class Tokens:
    """Feature numbers of a batch's tokens and the sequences that they form."""

    def __init__(self, texts: list[str]):
        self.w = w = kernel.words(texts)
        n = len(w.hash)
        lo, hi = w.start.copy(), w.end.copy()
        for _ in range(4):
            if n:
                hi -= _SIGN[w.data[hi - 1]] & (hi > lo + 1)
                lo += _SIGN[w.data[lo]] & (hi > lo + 1)
        self.lo, self.hi, self.row = lo, hi, w.row
        shift = U64(64 - BITS)
        cols = [w.part(lo, hi) >> shift] if n else [w.hash]
        for k, (side, size) in enumerate(AFFIXES):
            a, b = (lo, np.minimum(hi, lo + size)) if side == 0 else (np.maximum(lo, hi - size), hi)
            with np.errstate(over="ignore"):
                cols.append(kernel.mix(w.part(a, b) + U64(0x632BE59BD9B4E019) * U64(k + 1)) >> shift if n else w.hash)
        self.f = np.stack(cols, 1).astype(np.int32) if n else np.zeros((0, 1 + len(AFFIXES)), dtype=np.int32)
        breaks = np.concatenate(([0], np.cumsum(w.data == 10)))[w.start] if n else np.zeros(0)
        line = np.concatenate(([True], (breaks[1:] != breaks[:-1]) | (w.row[1:] != w.row[:-1]))) if n else np.zeros(0, dtype=bool)
        at = np.flatnonzero(line)
        place = np.arange(n) - np.repeat(at, np.diff(np.append(at, n)))
        self.line = np.cumsum(line) - 1
        self.place = place % SEGMENT  # within a segment of the line; segments only share the work out
        self.segment = np.cumsum(self.place == 0) - 1
        self.head = place[self.place == 0] == 0  # of each segment: whether its line begins there


class ChainField:
    """Two-state chain: emission weights of toxic against clean, transition and start weights."""

    def __init__(self):
        self.e = np.zeros(1 << BITS)
        self.bias = -3.0
        self.trans = np.array([[0.0, 0.0], [0.0, 0.0]])
        self.agg = np.array([-4.0, 0.0, 0.0, 0.0])

    def odds(self, t: Tokens) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of each token the emission weight and the log odds of toxic by what stands before (and it) and by what follows.

        With two states a message is one number, and a token maps the odds before it to those after it as
        a matrix of 2 x 2 does a ratio. The product over a segment carries messages past it, so all
        segments go at once and a line of any length is one chain.
        """
        n = len(t.f)
        x = np.clip(sum(self.e[t.f[:, c]] for c in range(t.f.shape[1])) + self.bias, -40, 40)
        parts, longest = t.segment[-1] + 1, int(t.place.max()) + 1
        size = np.bincount(t.segment, minlength=parts)
        order = np.argsort(-size, kind="stable")  # so those that are still running stand first
        rank = np.empty(parts, dtype=np.int64)
        rank[order] = np.arange(parts)
        where = (t.place, rank[t.segment])
        grid = np.zeros((longest, parts), dtype=np.float32)
        grid[where] = x
        running = np.searchsorted(-size[order], -np.arange(longest), side="left")
        (aa, ab), (ba, bb) = np.exp(np.clip(self.trans, -30, 30)).astype(np.float32)
        into, out = np.full(parts, -np.inf), np.zeros(parts)  # log odds before a segment's first token and after its last one
        nxt = np.flatnonzero(~t.head)
        if len(nxt):
            many = np.zeros(parts, dtype=bool)
            many[nxt], many[nxt - 1] = True, True
            whole = np.zeros((parts, 2, 2))
            whole[:, 0, 0] = whole[:, 1, 1] = 1
            for k in range(longest):
                own = order[: running[k]]
                own = own[many[own]]
                u, v = whole[own, 0], whole[own, 1]
                up = np.exp(grid[k, rank[own]].astype(np.float64))[:, None]
                u, v = up * (bb * u + ab * v), ba * u + aa * v
                most = np.maximum(u.max(1), v.max(1))[:, None]
                whole[own, 0], whole[own, 1] = u / most, v / most
            which = np.arange(parts) - np.maximum.accumulate(np.where(t.head, np.arange(parts), 0))
            first = np.flatnonzero(t.head & many)
            whole[first, :, 0] = 0  # a line's first token has nothing before it: the odds after it are its own
            start = np.exp(grid[0, rank[first]].astype(np.float64))
            step = np.stack((start, np.ones(len(first))), 1)
            for k in range(1, longest):
                own = size[first] > k
                up = np.exp(grid[k, rank[first[own]]].astype(np.float64))
                a, b = step[own].T
                a, b = up * (bb * a + ab * b), ba * a + aa * b
                step[own] = np.stack((a, b), 1) / np.maximum(a, b)[:, None]
            whole[first, :, 1] = step
            after = np.zeros((parts, 2))
            after[first] = step
            by_turn = np.argsort(which, kind="stable")
            edge = np.searchsorted(which[by_turn], np.arange(which.max() + 2))
            for k in range(1, int(which.max()) + 1):
                own = by_turn[edge[k] : edge[k + 1]]
                before = after[own - 1]
                into[own] = np.log(np.maximum(before[:, 0], 1e-300)) - np.log(np.maximum(before[:, 1], 1e-300))
                got = (whole[own] @ before[:, :, None])[:, :, 0]
                after[own] = got / got.max(1, keepdims=True)
            behind = np.ones((parts, 2))
            for k in range(int(which.max()), 0, -1):
                own = by_turn[edge[k] : edge[k + 1]]
                got = (whole[own].transpose(0, 2, 1) @ behind[own][:, :, None])[:, :, 0]
                behind[own - 1] = got / got.max(1, keepdims=True)
            out = np.log(np.maximum(behind[:, 0], 1e-300)) - np.log(np.maximum(behind[:, 1], 1e-300))
        f, b = np.zeros((longest, parts), dtype=np.float32), np.zeros((longest, parts), dtype=np.float32)
        f[0] = grid[0]
        has = np.isfinite(into[order])
        q = 1 / (1 + np.exp(-np.clip(into[order][has], -60, 60)))
        f[0, has] += np.log((ab + (bb - ab) * q) / (aa + (ba - aa) * q))
        for k in range(1, longest):
            m = running[k]
            q = 1 / (1 + np.exp(-np.clip(f[k - 1, :m], -60, 60)))
            f[k, :m] = grid[k, :m] + np.log((ab + (bb - ab) * q) / (aa + (ba - aa) * q))
        b[size[order] - 1, np.arange(parts)] = out[order]
        for k in range(longest - 2, -1, -1):
            m = running[k + 1]
            q = 1 / (1 + np.exp(-np.clip(grid[k + 1, :m] + b[k + 1, :m], -60, 60)))
            b[k, :m] = np.log((ba + (bb - ba) * q) / (aa + (ab - aa) * q))
        return x, f[where], b[where]

    def marginals(self, t: Tokens, pairs: bool = False):
        """Probability of toxic for each token; with ``pairs`` the expected transitions too."""
        if not len(t.f):
            return (np.zeros(0), np.zeros((2, 2))) if pairs else np.zeros(0)
        x, f, b = self.odds(t)
        p = 1 / (1 + np.exp(-(f + b).astype(np.float64)))
        if not pairs:
            return p
        inner = t.line[1:] == t.line[:-1]
        before, here = f[:-1][inner].astype(np.float64), (x[1:] + b[1:])[inner]
        (aa, ab), (ba, bb) = self.trans
        w = np.stack((np.full(len(before), aa), ab + here, before + ba, before + bb + here))
        w = np.exp(w - w.max(0))
        return p, (w / w.sum(0)).sum(1).reshape(2, 2)

    def fit(self, t: Tokens, y: np.ndarray, epochs: int, rate: float = 0.3, decay: float = 2e-4):
        """Adagrad on the conditional log likelihood of the labels y, all sequences at once."""
        ge, gb, gt = np.full(1 << BITS, 1e-2), 1.0, np.ones((2, 2))
        seen = np.zeros((2, 2))
        inner = t.line[1:] == t.line[:-1]
        np.add.at(seen, (y[:-1][inner], y[1:][inner]), 1)
        for _ in range(epochs):
            p, counts = self.marginals(t, True)
            d = y - p
            g = sum(np.bincount(t.f[:, c], d, minlength=1 << BITS) for c in range(t.f.shape[1])) - decay * len(y) * 0.01 * self.e
            ge += g * g
            self.e += rate * g / np.sqrt(ge)
            db = d.sum()
            gb += db * db
            self.bias += rate * db / np.sqrt(gb)
            dt = seen - counts - 0.1 * self.trans
            gt += dt * dt
            self.trans += rate * dt / np.sqrt(gt)
        return self

    def aggregate(self, p: np.ndarray, row: np.ndarray, n: int) -> np.ndarray:
        most, none, many = np.zeros(n), np.zeros(n), np.zeros(n)
        if len(p):
            np.maximum.at(most, row, p)
            none = np.bincount(row, -np.log1p(-np.minimum(p, 0.999)), minlength=n)
            many = np.bincount(row, p > 0.5, minlength=n)
        return np.stack([np.ones(n), most, 1 - np.exp(-none), np.log1p(many)], 1)

    def score(self, texts: list[str]) -> tuple[np.ndarray, list[list[dict]]]:
        """Document scores, and toxic spans as character offsets with their mean marginal."""
        t = Tokens(texts)
        p = self.marginals(t)
        s = 1 / (1 + np.exp(-self.aggregate(p, t.row, len(texts)) @ self.agg))
        spans: list[list[dict]] = [[] for _ in texts]
        hot = np.flatnonzero(p > 0.5)
        for run in np.split(hot, np.flatnonzero((np.diff(hot) != 1) | (np.diff(t.line[hot]) != 0)) + 1) if len(hot) else []:
            r = t.row[run[0]]
            a, b = t.lo[run[0]], t.hi[run[-1]]
            before = t.w.data[t.w.base[r] : a].tobytes().decode("utf-8", "ignore")
            start = len(before)
            spans[r].append({"start": start, "end": start + len(t.w.data[a:b].tobytes().decode("utf-8", "ignore")), "marginal": float(p[run].mean())})
        return s, spans


def likelihood_ratio(n1: np.ndarray, n0: np.ndarray, d1: int, d0: int) -> np.ndarray:
    """Twice the log likelihood ratio of a feature's share in toxic documents; 0 where it isn't larger."""
    q = d1 / (d1 + d0)
    n = n1 + n0
    with np.errstate(divide="ignore", invalid="ignore"):
        g = 2 * (np.where(n1 > 0, n1 * np.log(n1 / (n * q)), 0) + np.where(n0 > 0, n0 * np.log(n0 / (n * (1 - q))), 0))
    return np.where(n1 > n * q, g, 0)


def fit_from_texts(texts: list[str], y: np.ndarray, *, rounds: int = 2, epochs: int = 20, strict: float = 16.0) -> ChainField:
    """A field from texts with document labels (1 toxic)."""
    first = {}
    for k, x in enumerate(texts):
        first.setdefault((x, y[k]), k)
    keep = sorted(first.values())
    texts, y = [texts[k] for k in keep], (np.asarray(y)[keep] >= 0.5).astype(np.int64)
    field = ChainField()
    if not len(y) or y.min() == y.max():
        field.agg[0] = 20.0 if len(y) and y.max() == 1 else -20.0
        return field
    t = Tokens(texts)
    d1, d0 = int(y.sum()), int((1 - y).sum())
    evidence = np.zeros(len(t.f))
    for c in range(t.f.shape[1]):
        pair = np.unique(t.row.astype(np.int64) << BITS | t.f[:, c])
        of, doc = pair & ((1 << BITS) - 1), pair >> BITS
        n1 = np.bincount(of[y[doc] == 1], minlength=1 << BITS)
        n0 = np.bincount(of[y[doc] == 0], minlength=1 << BITS)
        g = likelihood_ratio(n1, n0, d1, d0)
        g[n1 < 0.5 * (n1 + n0)] = 0
        evidence = np.maximum(evidence, g[t.f[:, c]])
    toxic = y[t.row] == 1

    def labelled(strength: np.ndarray, least: float) -> np.ndarray:
        best = np.zeros(len(y))
        np.maximum.at(best, t.row, strength)
        return (toxic & (strength > 0) & ((strength >= least) | (strength >= best[t.row]) & (best[t.row] < least))).astype(np.int64)

    z = labelled(evidence, strict)
    for _ in range(rounds):
        field = ChainField().fit(t, z, epochs)
        z = labelled(field.marginals(t), 0.5)
    field.fit(t, z, epochs)
    x = field.aggregate(field.marginals(t), t.row, len(y))
    a = np.zeros(4)
    for _ in range(30):  # Newton steps on the penalised logistic loss
        s = 1 / (1 + np.exp(-x @ a))
        h = (x * (s * (1 - s))[:, None]).T @ x + 0.5 * np.eye(4)
        a -= np.linalg.solve(h, x.T @ (s - y) + 0.5 * a)
    field.agg = a
    return field


def fitted(docs: DataFrame, labels: DataFrame, *, column: str = "toxic", sample: int = 1500, **how) -> ChainField:
    got = labelled_sample(docs, labels, column, sample).toPandas().sort_values("doc_id", kind="stable")
    return fit_from_texts(got["text"].tolist(), got["y"].to_numpy(), **how)


def scored(docs: DataFrame, field: ChainField, *, folds: int = 4, held: int = 2, cut: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted and toxic spans of every document."""
    schema = "doc_id bigint, void boolean, held_out boolean, score double, predicted int, spans array<struct<start:bigint,end:bigint,marginal:double>>"
    small = docs.sparkSession.sparkContext.broadcast(field)  # 2**18 weights

    def run(batches):
        for batch in batches:
            texts = batch["text"].tolist()
            for lo, hi in kernel.slices(texts, 1_000_000):
                s, spans = small.value.score(texts[lo:hi])
                yield batch.iloc[lo:hi][["doc_id", "void", "held_out"]].assign(score=s, predicted=(s >= cut).astype(np.int32), spans=spans)

    rows = kernel.plain_rows(docs, "doc_id", "text", F.coalesce(kernel.in_fold(folds, held), F.lit(False)).alias("held_out"))
    return kernel.with_nulls(rows.mapInPandas(run, schema), "doc_id")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of all documents, learned from three quarters of the labels."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return scored(docs, fitted(docs, spark.read.parquet(f"{sf_dir}/labels.parquet").where(~kernel.in_fold(4, 2))))
