"""Functions that built-in columns don't have: normal tail, log factorial, table functions, an interactive classifier."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


@F.pandas_udf("double")
def normal_upper_tail(z: pd.Series) -> pd.Series:
    """Probability that a standard normal value exceeds z."""
    return z.map(lambda x: 0.5 * math.erfc(x / math.sqrt(2)))


@F.pandas_udf("double")
def log_factorial(n: pd.Series) -> pd.Series:
    return n.map(lambda x: math.lgamma(x + 1))


@F.pandas_udf("double")
def binomial_upper_tail(hits: pd.Series, trials: pd.Series, p: pd.Series) -> pd.Series:
    """Exact probability of at least ``hits`` of ``trials`` at rate p."""

    def one(k: int, n: int, q: float) -> float:
        if k <= 0:
            return 1.0
        if q <= 0:
            return 0.0
        if q >= 1:
            return 1.0
        return min(1.0, sum(math.exp(math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(q) + (n - i) * math.log1p(-q)) for i in range(int(k), int(n) + 1)))

    return pd.Series([one(k, n, q) for k, n, q in zip(hits, trials, p, strict=True)])


def topic_of(model, *, max_cells: int = 2_000_000):
    """A column function from texts to their best leaf under a count model: classification on demand.

    The whole model travels to the tasks, so its stored cells are counted first; larger ones are
    for ``router.classify``.
    """
    cells = model.records.agg(F.sum(F.size("kids"))).first()[0] or 0
    if model.kind != "count" or cells > max_cells:
        raise ValueError(f"topic_of takes count models of at most {max_cells} cells")
    kids: dict[str, list] = {}
    for r in model.kids.collect():
        kids.setdefault(r.parent, []).append((r.node, r.lnprior, r.lnmass, max(r.alpha, 1e-300)))
    listed: dict[str, list] = {}
    for r in model.records.collect():  # at most ``max_cells`` cells
        listed.setdefault(r.term, []).append((r.parent, {k.child: k.snc for k in r.kids}))
    held = model.kids.sparkSession.sparkContext.broadcast((kids, listed))

    def one(text: str | None) -> str:
        import collections

        import regex

        kids, listed = held.value
        seen: dict[str, int] = collections.Counter()
        add: dict[str, float] = collections.defaultdict(float)
        for term, n in collections.Counter(regex.findall(r"\p{L}+", (text or "").lower())).items():
            for parent, cells in listed.get(term, ()):
                seen[parent] += n
                for child, snc in cells.items():
                    alpha = kids[parent][0][3]
                    add[child] += n * math.log((alpha + snc) / alpha)
        best, open_ = (-math.inf, ""), [("/", 0.0)]
        while open_:
            node, logp = open_.pop()
            if node not in kids:
                best = min(best, (round(logp, 9), node), key=lambda x: (-x[0], x[1]))
                continue
            s = [(c, prior - seen[node] * (mass - math.log(alpha)) + add[c]) for c, prior, mass, alpha in kids[node]]
            top = max(x for _, x in s)
            z = top + math.log(sum(sorted(math.exp(x - top) for _, x in s)))
            open_ += [(c, logp + x - z) for c, x in s]
        return best[1]

    return F.pandas_udf(lambda texts: texts.map(one), "string")


class ExplodePath:
    """Table function: (node, depth) for a topic path and all above it."""

    def eval(self, path: str):
        yield "/", 0
        parts = [p for p in (path or "").split("/") if p]
        for k in range(len(parts)):
            yield "/" + "/".join(parts[: k + 1]), k + 1


class TokensOf:
    """Table function: (term, n) of a text."""

    def eval(self, text: str):
        import collections

        import regex

        yield from collections.Counter(regex.findall(r"\p{L}+", (text or "").lower())).items()


def register(spark: SparkSession) -> None:
    """Makes the functions available to SQL."""
    spark.udf.register("normal_upper_tail", normal_upper_tail)
    spark.udf.register("log_factorial", log_factorial)
    spark.udf.register("binomial_upper_tail", binomial_upper_tail)
    spark.udtf.register("explode_path", F.udtf(ExplodePath, returnType="node string, depth int"))
    spark.udtf.register("tokens_of", F.udtf(TokensOf, returnType="term string, n int"))
