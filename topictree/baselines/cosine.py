"""Weighted-cosine classification on one level."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def cosine_scores(train: DataFrame, labels: DataFrame, test: DataFrame, *, tf: str = "paper", idf: bool = True, weight_query: bool = False) -> DataFrame:
    """(doc_id, node, score): cosine of each test bag with each class vector.

    A training document's weight of a term is (1 + n / n_max) times (1 + log2(m / m_t)), m classes
    of which m_t have the term; class vectors are sums. tf 'raw' takes counts, ``idf`` False
    leaves the second factor out, ``weight_query`` weighs the test documents as well.
    Class vectors are joined by term; documents and classes meet only in common terms.
    """
    rows = train.join(labels.select("doc_id", "node"), "doc_id")
    classes = labels.agg(F.count_distinct("node").alias("m"))
    spread = rows.groupBy("term").agg(F.count_distinct("node").alias("mt")).crossJoin(F.broadcast(classes)).select("term", (1 + F.log2(F.col("m") / F.col("mt"))).alias("idf"))  # one row of classes

    def weighed(bags: DataFrame, on: bool) -> DataFrame:
        if not on:
            return bags.withColumn("w", F.col("n").cast("double"))
        most = F.max("n").over(Window.partitionBy("doc_id"))
        local = bags.withColumn("w", 1 + F.col("n") / most if tf == "paper" else F.col("n").cast("double"))
        return local.join(spread, "term").withColumn("w", F.col("w") * F.col("idf")) if idf else local

    vectors = weighed(rows, True).groupBy("node", "term").agg(F.sum("w").alias("v"))
    length = vectors.groupBy("node").agg(F.sqrt(F.sum(F.col("v") * F.col("v"))).alias("len_c"))
    query = weighed(test.select("doc_id", "term", "n"), weight_query)
    own = query.groupBy("doc_id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("len_d"))
    dot = query.select("doc_id", "term", "w").join(vectors, "term").groupBy("doc_id", "node").agg(F.sum(F.col("w") * F.col("v")).alias("dot"))
    return dot.join(F.broadcast(length), "node").join(own, "doc_id").select("doc_id", "node", (F.col("dot") / (F.col("len_c") * F.col("len_d"))).alias("score"))


def cosine_classify(train: DataFrame, labels: DataFrame, test: DataFrame, docs: DataFrame, **how) -> DataFrame:
    """(doc_id, leaf): the class of largest cosine, ties by name; documents without common terms have none."""
    s = cosine_scores(train, labels, test, **how).withColumn("score", F.round("score", 9))
    w = Window.partitionBy("doc_id").orderBy(F.desc("score"), "node")
    top = s.withColumn("rank", F.row_number().over(w)).where("rank = 1").select("doc_id", F.col("node").alias("leaf"))
    return docs.select("doc_id").join(top, "doc_id", "left")
