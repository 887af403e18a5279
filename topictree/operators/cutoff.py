"""How many terms to keep at each internal node: held-out errors for every prefix length at once."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topictree.functions.columns import ROOT, ancestors, parent_of
from topictree.operators.router import Model, edges, node_models
from topictree.operators.stats import children

EPS = 1e-9


def on_path(labels: DataFrame) -> DataFrame:
    """(doc_id, parent, truth): the right child at each internal node of a document's path."""
    return labels.select("doc_id", F.explode(ancestors(F.col("node"))).alias("truth")).where(F.col("truth") != ROOT).withColumn("parent", parent_of(F.col("truth")))


def cutoff_curve(bags: DataFrame, labels: DataFrame, scores: DataFrame, freq: DataFrame, total: DataFrame, *, lexicon: str = "class") -> DataFrame:
    """(parent, k, errors, held_out) at every k where the number of errors changes, k = 0 included.

    Each held-out document walks its own terms in rank order, all children at a time as arrays;
    the changes of its decision are +1 or -1 at a rank. These are summed by rank first, so the
    running sum has at most one row a rank. Exact for the count model; for models whose constants
    move with k use ``cutoff_grid``.
    """
    kids = children(total).where("docs > 0").withColumn("lnprior", F.log(F.col("docs") / F.sum("docs").over(Window.partitionBy("parent"))))
    if lexicon == "parent":
        kids = kids.join(F.broadcast(total.select(F.col("node").alias("parent"), F.col("lexicon").alias("size"))), "parent")
    else:
        kids = kids.withColumn("size", F.col("lexicon"))
    family = F.broadcast(kids.groupBy("parent").agg(F.sort_array(F.collect_list(F.struct("node", "lnprior", F.log(F.greatest(F.col("tokens") + F.col("size"), F.lit(1))).alias("mass")))).alias("family")))
    docs = on_path(labels)
    cells = freq.where(F.col("node") != ROOT).withColumn("parent", parent_of(F.col("node"))).groupBy("parent", "term").agg(F.map_from_entries(F.collect_list(F.struct("node", F.log(1 + F.col("snc")).alias("v")))).alias("listed"))
    terms = scores.select("parent", "term", "rank").join(cells, ["parent", "term"])
    walk = bags.select("doc_id", "term", "n").join(docs, "doc_id").join(terms, ["parent", "term"]).join(family, "parent")
    walk = walk.select("doc_id", "parent", "truth", "rank", F.posexplode("family").alias("c", "kid"), "n", "listed").select("doc_id", "parent", "truth", "rank", F.col("kid.node").alias("node"), F.col("kid.lnprior").alias("lnprior"), (F.col("n") * (F.coalesce(F.try_element_at("listed", F.col("kid.node")), F.lit(0.0)) - F.col("kid.mass"))).alias("step"))
    upto = Window.partitionBy("doc_id", "parent", "node").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    at = walk.withColumn("s", F.col("lnprior") + F.sum("step").over(upto)).groupBy("doc_id", "parent", "rank").agg(F.max(F.when(F.col("node") == F.col("truth"), F.col("s"))).alias("own"), F.max(F.when(F.col("node") != F.col("truth"), F.col("s"))).alias("other"))
    start = docs.join(family, "parent").select("doc_id", "parent", F.lit(0).cast("bigint").alias("rank"), F.array_max(F.transform(F.filter("family", lambda x: x["node"] == F.col("truth")), lambda x: x["lnprior"])).alias("own"), F.array_max(F.transform(F.filter("family", lambda x: x["node"] != F.col("truth")), lambda x: x["lnprior"])).alias("other"))
    wrong = F.when(F.col("own").isNull() | (F.col("other") > F.col("own") + EPS * F.abs("own")), 1).otherwise(0)
    state = at.unionByName(start).withColumn("wrong", wrong)
    was = F.lag("wrong", 1, 0).over(Window.partitionBy("doc_id", "parent").orderBy("rank"))
    delta = state.withColumn("delta", F.col("wrong") - was).where((F.col("delta") != 0) | (F.col("rank") == 0)).groupBy("parent", F.col("rank").alias("k")).agg(F.sum("delta").alias("delta"), F.sum(F.when(F.col("rank") == 0, 1).otherwise(0)).alias("docs"))
    run = Window.partitionBy("parent").orderBy("k").rowsBetween(Window.unboundedPreceding, 0)
    return delta.where("delta <> 0 or k = 0").select("parent", "k", F.sum("delta").over(run).alias("errors"), F.sum("docs").over(run).alias("held_out"))


def best_cutoff(curve: DataFrame, *, rule: str = "error", freq_cells: DataFrame | None = None, penalty: float = 0.0) -> DataFrame:
    """(parent, k_star, errors): least errors, ties to the smallest k.

    rule 'mdl' adds ``penalty`` for each kept term; 'one_se' takes the smallest k within one
    standard error of the least.
    """
    cost = F.col("errors") + penalty * F.col("k") if rule == "mdl" else F.col("errors").cast("double")
    rows = curve.withColumn("cost", cost)
    if rule == "one_se":
        least = rows.groupBy("parent").agg(F.min("cost").alias("least"))
        rows = rows.join(F.broadcast(least), "parent").where(F.col("cost") <= F.col("least") + F.sqrt(F.col("least") * (1 - F.col("least") / F.col("held_out")))).withColumn("cost", F.lit(0.0))
    return rows.groupBy("parent").agg(F.min_by(F.struct("k", "errors"), F.struct("cost", "k")).alias("b")).select("parent", F.col("b.k").alias("k_star"), F.col("b.errors").alias("errors"))


def mean_curve(curves: list[DataFrame], grid: list[int]) -> DataFrame:
    """Cross-validation: (parent, k, errors, held_out) summed over folds at the prefix lengths of ``grid``."""
    out = None
    spark = curves[0].sparkSession
    ks = F.broadcast(spark.createDataFrame([(k,) for k in grid], "k bigint"))
    for curve in curves:
        at = curve.select("parent", F.col("k").alias("at"), "errors", "held_out").join(ks, F.col("at") <= F.col("k"))
        one = at.groupBy("parent", "k").agg(F.max_by("errors", "at").alias("errors"), F.max("held_out").alias("held_out"))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("parent", "k").agg(F.sum("errors").alias("errors"), F.sum("held_out").alias("held_out"))


def errors_at(bags: DataFrame, labels: DataFrame, model: Model) -> DataFrame:
    """(parent, errors, held_out) of one model on the documents' own paths; ties are no errors."""
    path = on_path(labels)
    e = edges(bags, labels.select("doc_id"), model, at=path.select("doc_id", "parent"))
    rows = path.join(e, ["doc_id", "parent"], "left").groupBy("doc_id", "parent").agg(F.max(F.when(F.col("child") == F.col("truth"), F.col("logp"))).alias("own"), F.max(F.when(F.col("child") != F.col("truth"), F.col("logp"))).alias("other"))
    wrong = F.when(F.col("own").isNull() | (F.col("other") > F.col("own") + EPS * F.greatest(F.abs("own"), F.lit(1.0))), 1).otherwise(0)
    return rows.groupBy("parent").agg(F.sum(wrong).alias("errors"), F.count(F.lit(1)).alias("held_out"))


def cutoff_grid(bags: DataFrame, labels: DataFrame, scores: DataFrame, freq: DataFrame, total: DataFrame, ks: list[int], **model) -> DataFrame:
    """The curve at the given k by building and running the model for each: the naive search, for any model."""
    out = None
    for k in ks:
        m = node_models(freq, total, scores.where(F.col("rank") <= k), **model)
        one = errors_at(bags, labels, m).select("parent", F.lit(k).cast("bigint").alias("k"), "errors", "held_out")
        out = one if out is None else out.unionByName(one)
    return out
