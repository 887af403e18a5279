"""Scores of terms at internal nodes: between-child over within-child scatter, and other criteria.

With K children, means m and (docs, sf2) of a child, the sum over child pairs of squared
differences of means is K * sum m^2 - (sum m)^2, and a child that lacks the term adds nothing to
either sum. So one aggregation over the existing counters suffices; pairs of children and absent
children never become rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topictree.functions.columns import ROOT, fold_of, parent_of
from topictree.operators.stats import children

METHODS = ("scatter", "axis", "mi", "chi2", "freq", "random")


def scored_terms(freq: DataFrame, total: DataFrame, method: str = "scatter", *, min_docs: int = 1, on_zero_within: str = "drop") -> DataFrame:
    """(parent, term, fi). ``total`` has one row a node and is broadcast: nodes fit in memory."""
    kids = children(total)
    family = kids.groupBy("parent").agg(F.count(F.lit(1)).alias("kids"), F.sum("docs").alias("all_docs"))
    rows = freq.where(F.col("node") != ROOT).withColumn("parent", parent_of(F.col("node"))).join(F.broadcast(kids.join(F.broadcast(family), "parent").select("node", "docs", "kids", "all_docs")), "node")
    mean, square = F.col("sf1") / F.col("docs"), F.col("sf2") / F.col("docs")
    key = ["parent", "term"]
    if method == "scatter":
        s = rows.groupBy(*key).agg(F.first("kids").alias("kids"), F.sum(mean * mean).alias("m2"), F.sum(mean).alias("m1"), F.sum(F.greatest(F.lit(0.0), square - mean * mean)).alias("within"), F.sum(square).alias("scale"), F.sum("smc").alias("m"))
        between = F.col("kids") * F.col("m2") - F.col("m1") * F.col("m1")
        zero = F.col("within") <= 1e-12 * F.col("scale")
        fi = F.when(~zero, between / F.col("within")).otherwise(F.lit(0.0) if on_zero_within == "drop" else F.when(between > 0, F.lit(float("inf"))).otherwise(0.0))
    elif method == "axis":  # two children: difference of means over the mean variance
        s = rows.groupBy(*key).agg(F.max("kids").alias("kids"), F.count(F.lit(1)).alias("here"), F.max(mean).alias("hi"), F.min(mean).alias("lo"), F.sum(F.greatest(F.lit(0.0), square - mean * mean)).alias("within"), F.sum(square).alias("scale"), F.sum("smc").alias("m"))
        gap = F.col("hi") - F.when(F.col("here") < F.col("kids"), 0.0).otherwise(F.col("lo"))
        fi = F.when(F.col("within") > 1e-12 * F.col("scale"), gap / (0.5 * F.col("within"))).otherwise(0.0)
    elif method in ("mi", "chi2"):
        n, a, d = F.col("all_docs"), F.col("smc"), F.col("docs")
        s = rows.withColumn("m", F.sum("smc").over(Window.partitionBy(*key)))
        if method == "mi":
            x = lambda joint, p, q: F.when(joint > 0, joint / n * F.log(F.try_divide(joint * n, p * q))).otherwise(0.0)
            s = s.withColumn("v", x(a, F.col("m"), d) + x(d - a, n - F.col("m"), d))
            s = s.groupBy(*key).agg(F.sum("v").alias("v"), F.sum("docs").alias("seen"), F.first("all_docs").alias("all_docs"), F.first("m").alias("m"))
            left = n - F.col("seen")  # documents of children without the term
            fi = F.col("v") + F.when(left > 0, left / n * F.log(F.try_divide(n, n - F.col("m")))).otherwise(0.0)
        else:
            e = F.col("m") * d / n
            rest = (n - F.col("m")) * d / n
            s = s.withColumn("v", F.pow(a - e, 2) / e + F.when(rest > 0, F.try_divide(F.pow(d - a - rest, F.lit(2)), rest)).otherwise(0.0))
            s = s.groupBy(*key).agg(F.sum("v").alias("v"), F.sum("docs").alias("seen"), F.first("all_docs").alias("all_docs"), F.first("m").alias("m"))
            left = n - F.col("seen")
            fi = F.col("v") + F.when((left > 0) & (n > F.col("m")), F.col("m") * left / n + F.try_divide(F.pow(F.col("m") * left / n, F.lit(2)), (n - F.col("m")) * left / n)).otherwise(0.0)
    elif method == "freq":
        s = rows.groupBy(*key).agg(F.sum("snc").alias("v"), F.sum("smc").alias("m"))
        fi = F.col("v").cast("double")
    elif method == "random":
        s = rows.groupBy(*key).agg(F.sum("smc").alias("m"))
        fi = F.pmod(F.xxhash64(*key), F.lit(1_000_003)).cast("double")
    else:
        raise ValueError(f"method is one of {METHODS}")
    s = s.where(F.col("m") >= min_docs) if min_docs > 1 else s
    return s.select("parent", "term", F.round(fi, 9).alias("fi"))


def ranked(scores: DataFrame, *, parts: int | None = None) -> DataFrame:
    """Adds ``rank`` within each parent by score, then term.

    With ``parts``, ranks come from a range partitioning and offsets of its parts, so that a root
    with a whole lexicon isn't one task.
    """
    if parts is None:
        return scores.withColumn("rank", F.row_number().over(Window.partitionBy("parent").orderBy(F.desc("fi"), "term")).cast("bigint"))
    from topictree.session import written

    dealt = written(scores.repartitionByRange(parts, "parent", F.desc("fi"), "term").withColumn("part", F.spark_partition_id()), "ranked")
    own = dealt.withColumn("r", F.row_number().over(Window.partitionBy("parent", "part").orderBy(F.desc("fi"), "term")))
    size = dealt.groupBy("parent", "part").agg(F.count(F.lit(1)).alias("n"))
    before = size.withColumn("before", F.sum("n").over(Window.partitionBy("parent").orderBy("part")) - F.col("n")).drop("n")
    return own.join(before, ["parent", "part"]).select("parent", "term", "fi", (F.col("r") + F.col("before")).cast("bigint").alias("rank"))


RANK_ROWS = 1_000_000  # scored terms that one task ranks


def rank_parts(total: DataFrame, rows: int = RANK_ROWS) -> int | None:
    """How many parts ``ranked`` needs for the terms of all parents; None where one window task a parent is enough."""
    n = total.agg(F.max("lexicon")).first()[0] or 0
    return None if n <= rows else 2 * -(-n // rows)


def discriminants(freq: DataFrame, total: DataFrame, method: str = "scatter", *, parts: int | None = None, **how) -> DataFrame:
    """parent, term, fi, rank."""
    return ranked(scored_terms(freq, total, method, **how), parts=parts)


def take_features(scores: DataFrame, k) -> DataFrame:
    """The first k terms of each parent; k: a number, None for all, or a DataFrame (parent, k_star)."""
    if k is None:
        return scores
    if isinstance(k, int):
        return scores.where(F.col("rank") <= k)
    return scores.join(F.broadcast(k.select("parent", "k_star")), "parent").where(F.col("rank") <= F.col("k_star")).drop("k_star")  # one row a parent


def noise_terms(scores: DataFrame, k) -> DataFrame:
    """The terms that a cutoff leaves out: stop words by context."""
    kept = take_features(scores, k).select("parent", "term")
    return scores.join(kept, ["parent", "term"], "left_anti")


def dealt_labels(labels: DataFrame, run: int) -> DataFrame:
    """The documents with labels drawn anew, by hash, from the shares of the classes: no order over all documents."""
    n = labels.groupBy("node").agg(F.count(F.lit(1)).alias("n"))  # one row a class
    shares = n.agg(F.sort_array(F.collect_list(F.struct("node", "n"))).alias("all"), F.sum("n").alias("docs"))
    upto = F.transform("all", lambda x, i: F.struct(x["node"].alias("node"), F.aggregate(F.slice("all", 1, i + 1), F.lit(0).cast("bigint"), lambda a, y: a + y["n"]).alias("upto")))
    shares = shares.select(upto.alias("upto"), "docs")
    place = fold_of(F.concat(F.lit(f"{run}-"), F.col("doc_id").cast("string")), 1 << 28) * F.col("docs")
    first = F.filter("upto", lambda x: x["upto"] * (1 << 28) > F.col("place"))
    return labels.select("doc_id").crossJoin(F.broadcast(shares)).withColumn("place", place).select("doc_id", F.element_at(first, 1)["node"].alias("node"))  # one row


def permutation_floor(bags: DataFrame, labels: DataFrame, n: int = 3) -> DataFrame:
    """The largest score at the root under the true labels (run 0) and under labels dealt anew by hash."""
    from topictree.operators.stats import frequency, totals

    out = None
    for k in range(n + 1):
        mixed = dealt_labels(labels, k) if k else labels
        f = frequency(bags, mixed)
        top = scored_terms(f, totals(f, mixed), min_docs=5).where(F.col("parent") == ROOT).agg(F.max("fi").alias("top")).select(F.lit(k).alias("run"), "top")
        out = top if out is None else out.unionByName(top)
    return out
