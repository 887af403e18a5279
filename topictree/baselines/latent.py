"""Latent dimensions of the term-document matrix, and a Gaussian for each class in them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def sketched(bags: DataFrame, width: int) -> DataFrame:
    """(doc_id, x): each document's fractions under a sparse random sign projection by hash: one pass, no singular vectors."""
    h = F.xxhash64("term")
    cell, sign = F.pmod(h, F.lit(width)).cast("int"), F.when(F.pmod(F.shiftright(h, 40), F.lit(2)) == 0, 1.0).otherwise(-1.0)
    cells = bags.select("doc_id", cell.alias("c"), (sign * F.col("frac")).alias("v")).groupBy("doc_id", "c").agg(F.sum("v").alias("v"))
    return cells.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("c", "v"))).alias("x"))


def _dense(cells: pd.Series, width: int) -> np.ndarray:
    out = np.zeros((len(cells), width))
    for k, x in enumerate(cells):
        for c in x:
            out[k, c["c"]] = c["v"]
    return out


def directions(sketch: DataFrame, width: int, r: int) -> np.ndarray:
    """The r leading right singular vectors: width squared numbers a task, summed, solved on the driver."""

    def gram(batches):
        total = np.zeros((width, width))
        for b in batches:
            x = _dense(b["x"], width)
            total += x.T @ x
        yield pd.DataFrame({"row": range(width), "v": list(total)})

    rows = sketch.select("x").mapInPandas(gram, "row int, v array<double>").select("row", F.posexplode("v").alias("c", "v")).groupBy("row", "c").agg(F.sum("v").alias("v"))
    got = rows.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("c", "v"))).alias("x")).orderBy("row").toPandas()
    values, vectors = np.linalg.eigh(_dense(got["x"], width))
    return vectors[:, np.argsort(-values)[:r]]


def latent_gaussian(bags: DataFrame, labels: DataFrame, test: DataFrame, *, r: int = 16, width: int = 256) -> DataFrame:
    """(doc_id, leaf): the class of largest prior times diagonal Gaussian in the latent space, found without labels."""
    every = sketched(bags.select("doc_id", "term", "frac").unionByName(test.select("doc_id", "term", "frac")), width)
    v = directions(every, width, r)

    def project(batches):
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "z": list(_dense(b["x"], width) @ v)})

    points = every.mapInPandas(project, "doc_id bigint, z array<double>").select("doc_id", F.posexplode("z").alias("d", "z"))
    return gaussian_leaf(points, labels, test)


def gaussian_leaf(points: DataFrame, labels: DataFrame, test: DataFrame) -> DataFrame:
    """(doc_id, leaf) from coordinates (doc_id, d, z): diagonal Gaussians of the labelled documents, with their prior."""
    fit = points.join(labels.select("doc_id", "node"), "doc_id").groupBy("node", "d").agg(F.avg("z").alias("m"), F.greatest(F.var_pop("z"), F.lit(1e-8)).alias("s"), F.count(F.lit(1)).alias("docs"))
    at = points.join(test.select("doc_id").distinct(), "doc_id", "left_semi").join(F.broadcast(fit), "d")  # classes x r rows
    ll = at.groupBy("doc_id", "node").agg((F.sum(-0.5 * (F.log("s") + F.pow(F.col("z") - F.col("m"), 2) / F.col("s"))) + F.log(F.first("docs"))).alias("ll"))
    w = Window.partitionBy("doc_id").orderBy(F.desc("ll"), "node")
    return ll.withColumn("rank", F.row_number().over(w)).where("rank = 1").select("doc_id", F.col("node").alias("leaf"))


def right_vectors(rows: DataFrame, y: DataFrame) -> DataFrame:
    """(term, v): the matrix's transpose times a dense factor (doc_id, z) of few columns."""
    cells = rows.join(y, "doc_id").select("term", F.posexplode(F.transform("z", lambda x: x * F.col("frac"))).alias("d", "x"))
    return cells.groupBy("term", "d").agg(F.sum("x").alias("x")).groupBy("term").agg(F.sort_array(F.collect_list(F.struct("d", "x"))).alias("p")).select("term", F.transform("p", lambda q: q["x"]).alias("v"))


def left_vectors(rows: DataFrame, v: DataFrame) -> DataFrame:
    """(doc_id, z): the matrix times a factor of its terms."""
    cells = rows.join(v, "term").select("doc_id", F.posexplode(F.transform("v", lambda x: x * F.col("frac"))).alias("d", "x"))
    return cells.groupBy("doc_id", "d").agg(F.sum("x").alias("x")).groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("d", "x"))).alias("p")).select("doc_id", F.transform("p", lambda q: q["x"]).alias("z"))


def orthonormal(rows: DataFrame, column: str, width: int) -> tuple[DataFrame, np.ndarray]:
    """The factor with orthonormal columns, and the triangle taken out (width squared numbers on the driver)."""
    gram = np.zeros((width, width))
    cells = rows.select(F.posexplode(column).alias("i", "x"), F.col(column).alias("all")).select("i", F.posexplode("all").alias("j", "y"), "x").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("g"))
    for r in cells.collect():
        gram[r.i, r.j] = r.g
    up = np.linalg.cholesky(gram + 1e-12 * max(np.trace(gram), 1e-12) * np.eye(width)).T
    inverse = F.array(*[F.array(*[F.lit(float(x)) for x in row]) for row in np.linalg.inv(up).T])
    turned = F.transform(inverse, lambda row: F.aggregate(F.zip_with(row, F.col(column), lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x))
    return rows.withColumn(column, turned), up


def truncated_svd(bags: DataFrame, *, r: int = 12, extra: int = 4, passes: int = 2) -> tuple[DataFrame, np.ndarray]:
    """((doc_id, z): documents in the r leading left singular directions, scaled; the singular values).

    Randomised: a random factor of r + ``extra`` columns by hash goes through the matrix and its transpose
    ``passes`` times, made orthonormal on the way; the small remaining problem is solved on the driver.
    """
    from topictree.session import written

    rows, width = written(bags.select("doc_id", "term", "frac"), "svd-rows"), r + extra
    noise = F.array(*[F.when(F.pmod(F.xxhash64("term", F.lit(k)), F.lit(2)) == 0, 1.0).otherwise(-1.0) for k in range(width)])
    v = rows.select("term").distinct().withColumn("v", noise)
    for _ in range(passes):
        z, _ = orthonormal(written(left_vectors(rows, v), "svd-left"), "z", width)
        v, up = orthonormal(written(right_vectors(rows, z), "svd-right"), "v", width)
        v = written(v, "svd-terms")
    u, values, _ = np.linalg.svd(up.T)  # the matrix is about z times up-transposed times v-transposed
    turn = F.array(*[F.array(*[F.lit(float(x)) for x in col]) for col in (u * values)[:, :r].T])
    z = written(z.select("doc_id", F.transform(turn, lambda c: F.aggregate(F.zip_with(c, F.col("z"), lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)).alias("z")), "svd-documents")
    return z, values[:r]


def svd_gaussian(bags: DataFrame, labels: DataFrame, test: DataFrame, *, r: int = 12) -> DataFrame:
    """(doc_id, leaf): like ``latent_gaussian``, in the directions of a truncated singular value decomposition."""
    every = bags.select("doc_id", "term", "frac").unionByName(test.select("doc_id", "term", "frac"))
    points = truncated_svd(every, r=r)[0].select("doc_id", F.posexplode("z").alias("d", "z"))
    return gaussian_leaf(points, labels, test)
