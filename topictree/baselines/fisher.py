"""Two-class linear discriminant over dense vectors, and its one-coordinate form."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def moments(df: DataFrame, vec: str, label: str) -> dict:
    """label to (count, sum, sum of outer products); each task sends one matrix a label."""

    def part(batches):
        acc: dict = {}
        for b in batches:
            x = np.stack(b[vec].to_numpy()).astype(np.float64)
            for k in np.unique(b[label]):
                own = x[b[label].to_numpy() == k]
                n, s, q = acc.get(k, (0, 0.0, 0.0))
                acc[k] = (n + len(own), s + own.sum(0), q + own.T @ own)
        for k, (n, s, q) in acc.items():
            yield pd.DataFrame({"label": [int(k)], "n": [n], "s": [s.tobytes()], "q": [q.tobytes()]})

    out: dict = {}
    for r in df.select(vec, label).where(f"{vec} is not null and {label} is not null").mapInPandas(part, "label int, n bigint, s binary, q binary").toLocalIterator():
        s = np.frombuffer(r.s)
        n0, s0, q0 = out.get(r.label, (0, 0.0, 0.0))
        out[r.label] = (n0 + r.n, s0 + s, q0 + np.frombuffer(r.q).reshape(len(s), len(s)))
    return out


def fisher_direction(df: DataFrame, vec: str, label: str, a: int, b: int, ridge: float = 1e-6) -> tuple[np.ndarray, float]:
    """(direction, threshold) between labels a and b: the inverse mean covariance times the difference of means."""
    m = moments(df.where(F.col(label).isin(a, b)), vec, label)
    (na, sa, qa), (nb, sb, qb) = m[a], m[b]
    ma, mb = sa / na, sb / nb
    cov = 0.5 * (qa / na - np.outer(ma, ma) + qb / nb - np.outer(mb, mb))
    alpha = np.linalg.solve(cov + ridge * np.trace(cov) / len(cov) * np.eye(len(cov)), ma - mb)
    return alpha, float(alpha @ (ma + mb) / 2)


def project(df: DataFrame, vec: str, alpha: np.ndarray):
    """The projection as a column over the vector: no Python in the tasks."""
    weights = F.array(*[F.lit(float(x)) for x in alpha])
    return df.withColumn("projection", F.aggregate(F.zip_with(F.col(vec).cast("array<double>"), weights, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x))


def axis_index(df: DataFrame, vec: str, label: str, a: int, b: int) -> DataFrame:
    """(axis, merit): difference of means over mean variance for each coordinate alone."""
    each = df.where(F.col(label).isin(a, b)).select(F.col(label).alias("label"), F.posexplode(F.col(vec).cast("array<double>")).alias("axis", "x")).groupBy("axis", "label").agg(F.avg("x").alias("m"), F.var_pop("x").alias("v"))
    return each.groupBy("axis").agg(((F.max("m") - F.min("m")) / (0.5 * F.sum("v"))).alias("merit"))
