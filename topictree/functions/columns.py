"""Column functions: topic paths, splits, tokens, log sums."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

ROOT = "/"
WORD = r"\p{L}+"


def parent_of(node: Column) -> Column:
    """``/a/b`` to ``/a``, ``/a`` to ``/``, the root to null."""
    cut = F.regexp_replace(node, "/[^/]*$", "")
    return F.when(node == ROOT, None).when(cut == "", ROOT).otherwise(cut)


def ancestors(node: Column) -> Column:
    """The node and all nodes above it, root first."""
    parts = F.split(F.regexp_replace(node, "^/", ""), "/")
    below = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.concat(F.lit("/"), F.array_join(F.slice(parts, F.lit(1), i), "/")))
    return F.when(node == ROOT, F.array(F.lit(ROOT))).otherwise(F.concat(F.array(F.lit(ROOT)), below))


def depth_of(node: Column) -> Column:
    return F.when(node == ROOT, 0).otherwise(F.size(F.split(node, "/")) - 1)


def fold_of(key: Column, n: int) -> Column:
    """0..n-1 by the first seven hex digits of the key's md5; the same in any SQL engine."""
    return F.conv(F.substring(F.md5(key.cast("string")), 1, 7), 16, 10).cast("bigint") % n


def log_sum_exp(values: Column) -> Column:
    """ln of the sum of exponentials of an array: the largest taken out, the rest added in rising order."""
    top = F.array_max(values)
    return top + F.log(F.aggregate(F.array_sort(F.transform(values, lambda x: F.exp(x - top))), F.lit(0.0), lambda a, x: a + x))


def word_list(text: Column, pattern: str = WORD) -> Column:
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(pattern), F.lit(0))


#: Endings that ``stemmed`` takes off, longest first.
ENDINGS = ("ations", "ingly", "ation", "ness", "ings", "edly", "ing", "ies", "ed", "es", "ly", "s")


def stemmed(term: Column, endings: tuple[str, ...] = ENDINGS, least: int = 3) -> Column:
    """The term without one of ``endings``, where ``least`` letters remain."""
    return F.regexp_replace(term, rf"^(.{{{least},}}?)(?:{'|'.join(endings)})$", "$1")


def clipped(n: Column, transform: tuple | None) -> Column:
    """Counts as they are, clipped at a cap, or by powers of two: models between counts and presence."""
    if transform is None:
        return n
    if transform[0] == "clip":
        return F.least(n, F.lit(transform[1]))
    if transform[0] == "log2":
        return (F.floor(F.log2(n)) + 1).cast("bigint")
    raise ValueError(f"unknown count transform {transform}")


def poisson_logpmf(x: Column, rate: Column) -> Column:
    """ln of the Poisson probability; Stirling's series (to 1e-8) beyond 8, a table below."""
    small = F.array(*[F.lit(v) for v in (0.0, 0.0, 0.6931471805599453, 1.791759469228055, 3.1780538303479458, 4.787491742782046, 6.579251212010101, 8.525161361065415, 10.60460290274525)])  # fixed values: ln 0! to ln 8!
    y = x.cast("double")
    series = y * F.log(y) - y + 0.5 * F.log(2 * 3.141592653589793 * y) + 1 / (12 * y) - 1 / (360 * F.pow(y, 3)) + 1 / (1260 * F.pow(y, 5))
    return x * F.log(rate) - rate - F.when(x <= 8, F.try_element_at(small, (x + 1).cast("int"))).otherwise(series)
