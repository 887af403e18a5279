"""Keyword search, topic-restricted search, topic paths as answers, filtering and recommendation by topic."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topictree.functions.columns import ROOT, ancestors


def search(bags: DataFrame, plus: list[str], minus: list[str] = (), *, labels: DataFrame | None = None, within: str | None = None) -> DataFrame:
    """(doc_id, hits, score): documents with all ``plus`` and none of the ``minus`` terms; ``within`` a topic's subtree."""
    plus = sorted(set(plus))
    rows = bags.where(F.col("term").isin(plus)).groupBy("doc_id").agg(F.count(F.lit(1)).alias("found"), F.sum("n").alias("hits"), F.sum("frac").alias("score")).where(F.col("found") == len(plus))
    if minus:
        rows = rows.join(bags.where(F.col("term").isin(list(minus))).select("doc_id"), "doc_id", "left_anti")
    if within is not None and within != ROOT:
        rows = rows.join(labels.where((F.col("node") == within) | F.col("node").startswith(within + "/")).select("doc_id"), "doc_id", "left_semi")
    return rows.select("doc_id", "hits", "score")


def topic_paths(bags: DataFrame, labels: DataFrame, query: list[str] | None = None, *, prefix: str | None = None, sample: float = 1.0) -> DataFrame:
    """(node, docs, hits, share): topics of the documents with a query term, before any search.

    ``prefix`` answers while a word is typed. ``sample`` keeps that share of documents, by
    hash: a hint on screen is the feature, results of a search are not sampled.
    """
    match = F.col("term").isin(query) if query is not None else F.col("term").startswith(prefix)
    rows = bags if sample >= 1 else bags.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < int(sample * 1_000_000))
    hit = rows.where(match).groupBy("doc_id").agg(F.sum("n").alias("n"))
    at = labels.select("doc_id", F.explode(ancestors(F.col("node"))).alias("node")).distinct()
    all_docs = at.groupBy("node").agg(F.count(F.lit(1)).alias("all"))
    return hit.join(at, "doc_id").groupBy("node").agg(F.count(F.lit(1)).alias("docs"), F.sum("n").alias("hits")).join(F.broadcast(all_docs), "node").select("node", "docs", "hits", (F.col("docs") / F.col("all")).alias("share"))


def bin_results(found: DataFrame, routed: DataFrame) -> DataFrame:
    """A foreign result list in the tree's view: (node, docs) for every node with results."""
    return found.join(routed, "doc_id").select(F.explode(ancestors(F.col("leaf"))).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("docs"))


def profiles(history: DataFrame, routed: DataFrame, *, min_weight: float = 0.0) -> DataFrame:
    """(user_id, node, weight): share of a user's documents under each topic; history: user_id, doc_id."""
    rows = history.select("user_id", "doc_id").distinct().join(routed.select("doc_id", "leaf").hint("merge"), "doc_id")
    size = rows.groupBy("user_id").agg(F.count(F.lit(1)).alias("size"))
    up = rows.select("user_id", F.explode(ancestors(F.col("leaf"))).alias("node")).where(F.col("node") != ROOT).groupBy("user_id", "node").agg(F.count(F.lit(1)).alias("n"))
    return up.join(size.hint("merge"), "user_id").select("user_id", "node", (F.col("n") / F.col("size")).alias("weight")).where(F.col("weight") >= min_weight)


def notify(routed: DataFrame, wanted: DataFrame) -> DataFrame:
    """(doc_id, user_id, node): users whose profile holds a document's topic or one above it; the deepest match.

    Documents of the same topics tell the same users the same, so the deepest match is found once
    for each set of topics that occurs and each user. A row of the answer is then made where it is
    returned: lists of about 1,024 of a set's users, deepest matches first, go to every part of its
    documents, and pairs are neither shuffled nor grouped.
    """
    parts = int(routed.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    docs = routed.where(F.col("leaf").isNotNull()).groupBy("doc_id").agg(F.array_sort(F.collect_set("leaf")).alias("topics"))
    above = docs.select("topics").distinct().withColumn("leaf", F.explode("topics")).select("topics", F.explode(ancestors(F.col("leaf"))).alias("node")).distinct()
    match = above.join(wanted.select("user_id", "node"), "node").groupBy("topics", "user_id").agg(F.max_by("node", F.struct(F.length("node"), "node")).alias("node"))
    lists = match.groupBy("topics").agg(F.ceil(F.count(F.lit(1)) / 1024).alias("lists"))
    told = match.join(lists, "topics").groupBy("topics", F.pmod(F.xxhash64("user_id"), F.col("lists")).alias("list")).agg(F.array_sort(F.collect_list(F.struct((-F.length("node")).alias("above"), "node", "user_id"))).alias("users"))
    dealt = told.select("topics", "users", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part")).repartition(parts, "topics", "part")
    asked = docs.withColumn("part", F.pmod(F.xxhash64("doc_id"), F.lit(parts)).cast("int")).repartition(parts, "topics", "part")
    return asked.join(dealt.hint("merge"), ["topics", "part"]).select("doc_id", F.explode("users").alias("u")).select("doc_id", "u.user_id", "u.node")


def recommend(profile: DataFrame, n: int = 3) -> DataFrame:
    """(user_id, node, score, pos): topics of users with alike profiles that the user hasn't.

    Users meet through topic sums, not pairwise: a topic's neighbourhood is the topic-by-topic
    cosine of profiles, a table of nodes squared, and a user's score is the weighted sum over
    the user's own topics.
    """
    norm = profile.groupBy("node").agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("norm"))
    a, b = profile.select("user_id", F.col("node").alias("a"), F.col("weight").alias("wa")), profile.select("user_id", F.col("node").alias("b"), F.col("weight").alias("wb"))
    dot = a.join(b, "user_id").where("a <> b").groupBy("a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("dot"))
    near = dot.join(norm.select(F.col("node").alias("a"), F.col("norm").alias("na")), "a").join(norm.select(F.col("node").alias("b"), F.col("norm").alias("nb")), "b").select("a", "b", (F.col("dot") / (F.col("na") * F.col("nb"))).alias("cosine"))
    score = profile.select("user_id", F.col("node").alias("a"), "weight").join(near, "a").groupBy("user_id", F.col("b").alias("node")).agg(F.round(F.sum(F.col("weight") * F.col("cosine")), 9).alias("score"))
    new = score.join(profile.select("user_id", "node"), ["user_id", "node"], "left_anti")
    return new.withColumn("pos", F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc("score"), "node")).cast("bigint")).where(F.col("pos") <= n)
