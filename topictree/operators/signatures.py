"""Signature terms of documents and sets against a node, term associations, digests and contrasts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topictree.functions.columns import ROOT, ancestors
from topictree.operators.discriminants import discriminants
from topictree.operators.stats import frequency, totals


def _presence(freq: DataFrame, total: DataFrame, node: str | None) -> DataFrame:
    rows = freq if node is None else freq.where(F.col("node") == node)
    return rows.join(F.broadcast(total.select("node", "docs")), "node").select("node", "term", "smc", "snc", "sf1", "sf2", "docs", ((1 + F.col("smc")) / (2 + F.col("docs"))).alias("theta"))


def signature(bags: DataFrame, freq: DataFrame, total: DataFrame, node: str = ROOT, n: int = 10, *, how: str = "presence", drop: DataFrame | None = None) -> DataFrame:
    """(doc_id, node, pos, term, theta): the n terms of each document that are rarest under the node.

    how 'deviation': by how many standard deviations the term's fraction exceeds the topic's,
    so repetition counts. ``drop`` (term): words to leave out, such as the node's noise words.
    """
    model = _presence(freq, total, node)
    rows = bags.join(model, "term")
    rows = rows.join(drop.select("term").distinct(), "term", "left_anti") if drop is not None else rows
    if how == "deviation":
        mean = F.col("sf1") / F.col("docs")
        sd = F.sqrt(F.greatest(F.col("sf2") / F.col("docs") - mean * mean, F.lit(0.0)))
        rows = rows.where(sd > 1e-9).withColumn("value", F.round((F.col("frac") - mean) / sd, 9))
        order = [F.desc("value"), F.asc("term")]
    else:
        rows = rows.withColumn("value", F.round("theta", 9))
        order = [F.asc("value"), F.asc("term")]
    w = Window.partitionBy("doc_id").orderBy(*order)
    return rows.withColumn("pos", F.row_number().over(w).cast("bigint")).where(F.col("pos") <= n).select("doc_id", F.lit(node).alias("node"), "pos", "term", F.col("value").alias("theta"))


def path_signatures(bags: DataFrame, labels: DataFrame, freq: DataFrame, total: DataFrame, n: int = 5) -> DataFrame:
    """Signatures of each document against every node of its path."""
    at = labels.select("doc_id", F.explode(ancestors(F.col("node"))).alias("node"))
    rows = bags.join(at, "doc_id").join(_presence(freq, total, None), ["node", "term"]).withColumn("theta", F.round("theta", 9))
    w = Window.partitionBy("doc_id", "node").orderBy("theta", "term")
    return rows.withColumn("pos", F.row_number().over(w).cast("bigint")).where(F.col("pos") <= n).select("doc_id", "node", "pos", "term", "theta")


def signature_set(bags: DataFrame, sets: DataFrame, freq: DataFrame, total: DataFrame, node: str = ROOT, n: int = 10, *, pvalue: str | None = None) -> DataFrame:
    """(set_id, node, pos, term, phi, theta, z) for sets (doc_id, set_id) of documents; most surprising first."""
    size = sets.groupBy("set_id").agg(F.count(F.lit(1)).alias("size"))
    hits = bags.join(sets, "doc_id").groupBy("set_id", "term").agg(F.count(F.lit(1)).alias("hits"))
    rows = hits.join(size, "set_id").join(_presence(freq, total, node).select("term", "theta"), "term").withColumn("phi", F.col("hits") / F.col("size"))
    rows = rows.withColumn("z", F.round((F.col("theta") - F.col("phi")) * F.sqrt("size") / F.sqrt(F.col("theta") * (1 - F.col("theta"))), 9))
    w = Window.partitionBy("set_id").orderBy("z", "term")
    out = rows.withColumn("pos", F.row_number().over(w).cast("bigint")).where(F.col("pos") <= n)
    cols = ["set_id", F.lit(node).alias("node"), "pos", "term", "phi", "theta", "z"]
    if pvalue == "normal":
        from topictree.functions.udfs import normal_upper_tail

        cols.append(normal_upper_tail(-F.col("z")).alias("p"))
    elif pvalue == "exact":
        from topictree.functions.udfs import binomial_upper_tail

        cols.append(binomial_upper_tail("hits", "size", "theta").alias("p"))
    return out.select(*cols)


def signature_index(sigs: DataFrame, path: str) -> None:
    """An inverted index from signature terms, one folder a node."""
    sigs.withColumn("folder", F.regexp_replace("node", "/", "+")).repartition("folder", "term").sortWithinPartitions("term").write.mode("overwrite").partitionBy("folder").parquet(path)


def associations(bags: DataFrame, terms: DataFrame, labels: DataFrame, node: str, *, min_support: int = 3) -> DataFrame:
    """(node, a, b, docs_ab, lift, z): pairs of ``terms`` that occur together more than independence says.

    Pairs are formed within a document among the given terms only (features or signature
    terms), so a document gives as many rows as it holds pairs of those.
    """
    inside = labels.select("doc_id", F.explode(ancestors(F.col("node"))).alias("node")).where(F.col("node") == node).select("doc_id").distinct()
    rows = bags.select("doc_id", "term").join(terms.select("term").distinct(), "term", "left_semi").join(inside, "doc_id", "left_semi")
    each = rows.groupBy("doc_id").agg(F.sort_array(F.collect_set("term")).alias("ts"))
    pairs = each.select(F.posexplode("ts").alias("i", "a"), "ts").select("a", F.explode(F.slice("ts", F.col("i") + 2, F.size("ts"))).alias("b")).groupBy("a", "b").agg(F.count(F.lit(1)).alias("docs_ab")).where(F.col("docs_ab") >= min_support)
    one = rows.groupBy("term").agg(F.count_distinct("doc_id").alias("m"))
    n = inside.agg(F.count(F.lit(1)).alias("n"))
    out = pairs.join(one.select(F.col("term").alias("a"), F.col("m").alias("ma")), "a").join(one.select(F.col("term").alias("b"), F.col("m").alias("mb")), "b").crossJoin(F.broadcast(n))  # one row
    p = F.col("ma") * F.col("mb") / (F.col("n") * F.col("n"))
    return out.select(F.lit(node).alias("node"), "a", "b", "docs_ab", (F.col("docs_ab") / (F.col("n") * p)).alias("lift"), F.when(p < 1, (F.col("docs_ab") - F.col("n") * p) / F.sqrt(F.col("n") * p * (1 - p))).otherwise(0.0).alias("z"))


def digest(bags: DataFrame, sets: DataFrame, n: int = 10, *, min_docs: int = 2) -> DataFrame:
    """(set_id, pos, term, fi): the terms that tell sets (doc_id, set_id) apart, each given to the set where it is most frequent."""
    labels = sets.select("doc_id", F.concat(F.lit("/"), F.col("set_id").cast("string")).alias("node"))
    f = frequency(bags, labels)
    t = totals(f, labels)
    scores = discriminants(f, t, min_docs=min_docs).where("fi > 0")
    mean = f.where(F.col("node") != ROOT).join(F.broadcast(t.select("node", "docs")), "node").select("node", "term", F.round(F.col("sf1") / F.col("docs"), 12).alias("mean"))
    home = mean.groupBy("term").agg(F.max_by("node", F.struct("mean", "node")).alias("node"))
    w = Window.partitionBy("node").orderBy("rank")
    return scores.join(home, "term").withColumn("pos", F.row_number().over(w).cast("bigint")).where(F.col("pos") <= n).select(F.regexp_replace("node", "^/", "").alias("set_id"), "pos", "term", "fi")


def contrast(bags: DataFrame, a: DataFrame, b: DataFrame, n: int = 10, **how) -> DataFrame:
    """Digests of two document sets against each other: a topic in two periods, two owners, two sources."""
    return digest(bags, a.select("doc_id", F.lit("a").alias("set_id")).unionByName(b.select("doc_id", F.lit("b").alias("set_id"))), n, **how)


def lead_snippet(docs: DataFrame, words: int = 20) -> DataFrame:
    """The first words of each document: a summary that looks at no context."""
    return docs.select("doc_id", F.array_join(F.slice(F.split(F.trim(F.regexp_replace("text", r"[\x20\x09-\x0D]+", " ")), " "), 1, words), " ").alias("snippet"))


def dense_sentence(docs: DataFrame, query: list[str]) -> DataFrame:
    """The sentence of each document with the largest share of query words."""
    asked = F.array(*[F.lit(q.lower()) for q in query])
    s = docs.select("doc_id", F.posexplode(F.split("text", r"(?<=[.!?])[\x20\x09-\x0D]+")).alias("at", "sentence")).withColumn("words", F.regexp_extract_all(F.lower("sentence"), F.lit(r"\p{L}+"), F.lit(0)))
    share = F.round(F.size(F.filter("words", lambda w: F.array_contains(asked, w))) / F.greatest(F.size("words"), F.lit(1)), 9)
    return s.withColumn("share", share).groupBy("doc_id").agg(F.max_by(F.struct("sentence", "share"), F.struct("share", -F.col("at"))).alias("b")).select("doc_id", "b.*")
