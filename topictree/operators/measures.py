"""Accuracy and cost measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topictree.functions.columns import ancestors


def confusion(judged: DataFrame) -> DataFrame:
    """(truth, judged, docs, row_pct) from rows with truth and judged."""
    n = judged.groupBy("truth", "judged").agg(F.count(F.lit(1)).alias("docs"))
    return n.withColumn("row_pct", 100 * F.col("docs") / F.sum("docs").over(Window.partitionBy("truth")))


def micro_recall(judged: DataFrame) -> DataFrame:
    return judged.agg(F.avg((F.col("truth") == F.col("judged")).cast("double")).alias("value"), F.count(F.lit(1)).alias("n")).select(F.lit("micro_recall").alias("name"), "value", "n")


def macro_recall(matrix: DataFrame) -> DataFrame:
    """Mean of the diagonal percentages of a confusion table."""
    own = matrix.groupBy("truth").agg(F.coalesce(F.sum(F.when(F.col("truth") == F.col("judged"), F.col("row_pct"))), F.lit(0.0)).alias("p"))
    return own.agg(F.avg("p").alias("value"), F.count(F.lit(1)).alias("n")).select(F.lit("macro_recall_pct").alias("name"), "value", "n")


def precision_recall(ranked: DataFrame, truth: DataFrame, ks: list[int]) -> DataFrame:
    """(k, returned, hits, true_labels, precision, recall) when the first k classes of each document are returned.

    ranked: doc_id, node, rank; truth: doc_id, node. Sums over documents come before the ratios.
    """
    all_true = truth.agg(F.count(F.lit(1)).alias("true_labels"))
    marked = ranked.join(truth.withColumn("hit", F.lit(1)), ["doc_id", "node"], "left").groupBy("rank").agg(F.count(F.lit(1)).alias("returned"), F.sum(F.coalesce("hit", F.lit(0))).alias("hits"))
    k = F.broadcast(ranked.sparkSession.createDataFrame([(x,) for x in ks], "k int"))
    out = marked.join(k, F.col("rank") <= F.col("k")).groupBy("k").agg(F.sum("returned").alias("returned"), F.sum("hits").alias("hits")).crossJoin(F.broadcast(all_true))  # one row
    return out.withColumn("precision", F.col("hits") / F.col("returned")).withColumn("recall", F.col("hits") / F.col("true_labels"))


def threshold_curve(scored: DataFrame, truth: DataFrame, thresholds: list[float]) -> DataFrame:
    """(threshold, returned, hits, true_labels, precision, recall) when all classes of at least a probability are returned."""
    all_true = truth.agg(F.count(F.lit(1)).alias("true_labels"))
    rows = scored.select("doc_id", "node", F.round(F.exp("logp"), 9).alias("p")).join(truth.withColumn("hit", F.lit(1)), ["doc_id", "node"], "left")
    at = rows.withColumn("threshold", F.explode(F.filter(F.array(*[F.lit(float(x)) for x in thresholds]), lambda x: x <= F.col("p"))))
    out = at.groupBy("threshold").agg(F.count(F.lit(1)).alias("returned"), F.sum(F.coalesce("hit", F.lit(0))).alias("hits")).crossJoin(F.broadcast(all_true))  # one row
    return out.withColumn("precision", F.col("hits") / F.col("returned")).withColumn("recall", F.col("hits") / F.col("true_labels"))


def signature_quality(sigs: DataFrame, planted: list[str], docs: DataFrame) -> DataFrame:
    """(node, docs, hit, share): documents of each node whose signature (doc_id, term) holds a planted word."""
    hit = sigs.where(F.col("term").isin(planted)).select("doc_id").distinct().withColumn("hit", F.lit(1))
    n = docs.join(hit, "doc_id", "left").groupBy("node").agg(F.count(F.lit(1)).alias("docs"), F.count("hit").alias("hit"))
    return n.withColumn("share", F.col("hit") / F.col("docs"))


def break_even(curve: DataFrame, key: str = "k") -> DataFrame:
    """Where precision and recall cross along the curve, by linear interpolation between neighbours."""
    w = Window.orderBy(key)  # one row a cutoff
    gap = F.col("precision") - F.col("recall")
    rows = curve.withColumn("gap", gap).withColumn("gap0", F.lag("gap").over(w)).withColumn("p0", F.lag("precision").over(w)).withColumn("r0", F.lag("recall").over(w))
    t = F.when(F.col("gap0") == F.col("gap"), 0.0).otherwise(F.col("gap0") / (F.col("gap0") - F.col("gap")))
    cross = rows.where((F.col("gap0") >= 0) & (F.col("gap") <= 0)).withColumn("value", F.col("p0") + t * (F.col("precision") - F.col("p0"))).orderBy(key).limit(1)
    return cross.select(F.lit("break_even").alias("name"), "value")


def level_errors(judged: DataFrame) -> DataFrame:
    """(depth, docs): documents whose judged path first leaves the true one at this depth."""
    a, b = F.col("truth"), F.col("judged")
    off = F.size(F.array_intersect(ancestors(a), ancestors(b)))
    return judged.where(a != b).groupBy(off.alias("depth")).agg(F.count(F.lit(1)).alias("docs"))


def bias_variance(runs: list[DataFrame], truth: DataFrame) -> DataFrame:
    """Error of the majority vote over resampled trainings, and mean disagreement with it."""
    votes = None
    for r in runs:
        r = r.select("doc_id", F.col("leaf"))
        votes = r if votes is None else votes.unionByName(r)
    count = votes.groupBy("doc_id", "leaf").agg(F.count(F.lit(1)).alias("v"))
    total = count.groupBy("doc_id").agg(F.max_by(F.struct("leaf", "v"), F.struct("v", "leaf")).alias("m"), F.sum("v").alias("all"))
    rows = total.join(truth, "doc_id")
    return rows.agg(F.avg((F.col("m.leaf") != F.col("truth")).cast("double")).alias("bias"), F.avg(1 - F.col("m.v") / F.col("all")).alias("variance"), F.count(F.lit(1)).alias("n"))


def timed(df: DataFrame) -> float:
    """Seconds to compute every row and column of df."""
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def probes(bags: DataFrame, records: DataFrame, layout: str = "grouped") -> DataFrame:
    """(probes, found): look-ups that a document's terms need at all nodes, and how many find a record.

    grouped: one for each (document, parent, term); per_child: one for each child as well.
    """
    family = records.select("parent", F.explode("kids").alias("x")).groupBy("parent").agg(F.count_distinct("x.child").alias("kids"))
    per = family.agg(F.sum("kids").alias("k"), F.count(F.lit(1)).alias("p"))
    found = bags.select("term").join(records.select("term", F.size("kids").alias("here")), "term").agg(F.sum("here").alias("cells"), F.count(F.lit(1)).alias("records"))
    n = bags.agg(F.count(F.lit(1)).alias("n"))
    one = n.crossJoin(F.broadcast(per)).crossJoin(F.broadcast(found))  # one row each
    return one.select((F.col("n") * F.col("p" if layout == "grouped" else "k")).alias("probes"), F.col("records" if layout == "grouped" else "cells").alias("found"))
