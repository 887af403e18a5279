"""Array kernels over batches of texts: words and their 64-bit hashes without a Python loop.

Words are maximal runs of bytes other than ``[\\x20\\x09-\\x0D]`` in UTF-8. A
word's hash is a polynomial in its bytes, taken from one running sum over the
batch and brought to its own origin by a power of the inverse multiplier.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

U64 = np.uint64
_P = 0x9E3779B97F4A7C17
_P_INV = pow(_P, -1, 1 << 64)
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads 64-bit values over all bits (a bijection)."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


_CODE = mix(np.arange(1, 257, dtype=U64) * U64(0x2545F4914F6CDD1D))
_CODE_LOWER = _CODE.copy()
_CODE_LOWER[65:91] = _CODE[97:123]
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, kept between calls."""
    got = _powers.get(base)
    if got is None or len(got) < n:
        size = max(n, 2 * len(got) if got is not None else 1 << 16)
        with np.errstate(over="ignore"):
            got = np.full(size, base & (2**64 - 1), dtype=U64)
            got[0] = 1
            got = np.cumprod(got, dtype=U64)
        _powers[base] = got
    return got[:n]


@dataclass(slots=True)
class Words:
    """Words of a batch: byte spans into ``data``, hashes, and the row of each."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    row: np.ndarray
    hash: np.ndarray
    sums: np.ndarray
    first: np.ndarray  # of row r: words first[r] to first[r + 1]
    base: np.ndarray  # byte at which row r starts

    def part(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Hash of the bytes lo..hi, equal for equal bytes wherever they stand."""
        with np.errstate(over="ignore"):
            return mix((self.sums[hi] - self.sums[lo]) * powers(_P_INV, len(self.sums))[lo])

    def text(self, k: int) -> str:
        return self.data[self.start[k] : self.end[k]].tobytes().decode("utf-8", "replace")


def words(texts: Sequence[str], lower: bool = True) -> Words:
    """Words of all texts; ``lower`` folds A-Z (other letters stay as they are)."""
    raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    bounds = np.cumsum([len(x) + 1 for x in raw], dtype=np.int64) if raw else np.zeros(0, dtype=np.int64)
    data = np.frombuffer(b"\n".join(raw) + b"\n", dtype=np.uint8) if raw else np.zeros(0, dtype=np.uint8)
    gap = _SPACE[data]
    edge = np.flatnonzero(np.diff(gap, prepend=True, append=True)) if len(data) else np.zeros(0, dtype=np.int64)
    start, end = edge[0::2], edge[1::2]
    n = min(len(start), len(end))
    start, end = start[:n], end[:n]
    with np.errstate(over="ignore"):
        sums = np.zeros(len(data) + 1, dtype=U64)
        np.cumsum((_CODE_LOWER if lower else _CODE)[data] * powers(_P, len(data)), out=sums[1:])
    row = np.searchsorted(bounds, start, side="right")
    first = np.searchsorted(row, np.arange(len(raw) + 1))
    out = Words(data, start, end, row, np.zeros(0, dtype=U64), sums, first, bounds - [len(x) + 1 for x in raw] if raw else bounds)
    out.hash = out.part(start, end)
    return out


def grams(w: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all k-word sequences within a row, and the word at which each begins."""
    n = len(w.hash) - k + 1
    if n <= 0:
        return np.zeros(0, dtype=U64), np.zeros(0, dtype=np.int64)
    with np.errstate(over="ignore"):
        h = np.zeros(n, dtype=U64)
        for j in range(k):
            h = (h + w.hash[j : j + n]) * U64(0xD6E8FEB86659FD93 + 2 * j)
            h ^= h >> U64(29)
    at = np.flatnonzero(w.row[:n] == w.row[k - 1 : k - 1 + n])
    return mix(h[at]), at


def slices(texts: Sequence[str], budget: int = 2_000_000) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``budget`` characters; a longer text is a range of its own."""
    lo = size = 0
    for k, t in enumerate(texts):
        n = len(t) if t else 0
        if size and size + n > budget:
            yield lo, k
            lo, size = k, 0
        size += n
    if lo < len(texts):
        yield lo, len(texts)


def in_fold(folds: int, held: int, key: str = "doc_id") -> Column:
    """Whether crc32 of the decimal identifier leaves ``held``; null without identifier."""
    return F.crc32(F.col(key).cast("bigint").cast("string")) % folds == held


def plain_rows(rows: DataFrame, key: str, text: str, *more: Column | str) -> DataFrame:
    """``key`` (0 where it is null, which ``void`` tells), ``text`` (null as empty) and ``more``.

    A null among 64-bit integers would turn a pandas column into floats, which don't hold them all.
    """
    return rows.select(F.coalesce(F.col(key).cast("bigint"), F.lit(0).cast("bigint")).alias(key), F.isnull(F.col(key)).alias("void"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias(text), *more)


def with_nulls(rows: DataFrame, key: str) -> DataFrame:
    """Puts back the null identifiers that ``plain_rows`` marked."""
    return rows.select(*[F.when(~F.col("void"), F.col(key)).alias(key) if c == key else F.col(c) for c in rows.columns if c != "void"])
