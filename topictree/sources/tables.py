"""Sources and sinks: the given tables, other formats, and labelled corpora made from the tables."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from topictree.functions.columns import fold_of


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, path: str, kind: str = "parquet", **options) -> DataFrame:
    """Parquet, JSON lines, CSV, or a folder of text files (one document a file: doc_id by path, text)."""
    if kind == "text":
        return spark.read.option("wholetext", True).text(path).select(F.xxhash64(F.input_file_name()).alias("doc_id"), F.col("value").alias("text"))
    return spark.read.options(**options).format(kind).load(path)


def spread(df: DataFrame) -> DataFrame:
    """A scan of fewer tasks than cores is dealt out; a large one stays where it is.

    Rows that a shuffle has dealt out already are left alone: to count their tasks would run that shuffle.
    """
    if re.search(r"(?<!Broadcast)Exchange", df._jdf.queryExecution().executedPlan().toString()):
        return df
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def corpus(docs: DataFrame, node: Column, *extra: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, text, node and part (0 train, 1 choose, 2 test) of labelled documents."""
    return spread(docs.select(F.col(key).alias("doc_id"), F.col(text).alias("text"), node.alias("node"), *extra)).withColumn("part", fold_of(F.col("doc_id"), 3))


def _labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels")
    return table(spark, sf_dir, "documents").join(labels, "doc_id")


def tone_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All labelled documents under language / civil or toxic."""
    return corpus(_labelled(spark, sf_dir), F.concat(F.lit("/"), "lang", F.when(F.col("toxic") == 1, "/toxic").otherwise("/civil")))


def quality_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus(_labelled(spark, sf_dir), F.concat(F.lit("/"), "lang", F.when(F.col("quality") == 1, "/good").otherwise("/junk")))


def deep_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three levels: tone, quality, language; the first level is the hard one."""
    return corpus(_labelled(spark, sf_dir), F.concat(F.when(F.col("toxic") == 1, "/toxic").otherwise("/civil"), F.when(F.col("quality") == 1, "/good").otherwise("/junk"), F.lit("/"), "lang"))


def source_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents under language / source: no signal below the language."""
    return corpus(table(spark, sf_dir, "documents"), F.concat(F.lit("/"), "lang", F.lit("/"), "source"))


def role_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns of conversations under their role."""
    turns = table(spark, sf_dir, "conversations").withColumn("doc_id", F.col("conv_id") * 10_000 + F.col("turn"))
    return corpus(turns, F.concat(F.lit("/"), "role"))


def _untagged(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").withColumn("text", F.regexp_replace(F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " "), r"(?s)<[^>]*>", " "))


def page_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages without tags under the language that their markup states."""
    return corpus(_untagged(spark, sf_dir), F.concat(F.lit("/"), F.regexp_extract("html", r'<html lang="(\w+)"', 1)), key="page_id")


def order_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as bags of their parts' words under region / nation of the customer."""
    t = lambda n: table(spark, sf_dir, n)
    words = t("lineitem").join(t("part").select("p_partkey", "p_name").hint("merge"), F.col("l_partkey") == F.col("p_partkey")).groupBy("l_orderkey").agg(F.concat_ws(" ", F.collect_list("p_name")).alias("text"))
    place = t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))  # nations and regions are 25 and 5 rows
    orders = t("orders").select("o_orderkey", "o_custkey").join(place.select("c_custkey", "n_name", "r_name").hint("merge"), F.col("o_custkey") == F.col("c_custkey"))  # before the texts: they are shuffled once less
    rows = words.join(orders.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey"))
    return corpus(rows, F.concat(F.lit("/"), "r_name", F.lit("/"), "n_name"), key="l_orderkey")


def many_labels(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Documents, and their one to three labels under the root: language, junk, toxic."""
    rows = _labelled(spark, sf_dir)
    labels = rows.select("doc_id", F.explode(F.array_compact(F.array(F.concat(F.lit("/"), "lang"), F.when(F.col("quality") == 0, "/junk"), F.when(F.col("toxic") == 1, "/toxic")))).alias("node"))
    return corpus(rows, F.lit("/")).drop("node"), labels


def first_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with the first of their labels alone: toxic, else junk, else the language."""
    return corpus(_labelled(spark, sf_dir), F.when(F.col("toxic") == 1, "/toxic").when(F.col("quality") == 0, "/junk").otherwise(F.concat(F.lit("/"), "lang")))


def domain_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages without tags under the top domain and host of their address."""
    host = F.regexp_extract("url", r"^[a-z]+://([^/?#:]+)", 1)
    return corpus(_untagged(spark, sf_dir), F.concat(F.lit("/"), F.regexp_extract(host, r"([^.]*)$", 1), F.lit("/"), host), key="page_id")


def link_terms(pages: DataFrame) -> DataFrame:
    """(doc_id, term): hosts and path words of each page's links, to be added to its bag."""
    links = pages.select(F.col("page_id").alias("doc_id"), F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1))).alias("href"))
    return links.select("doc_id", F.explode(F.regexp_extract_all(F.lower("href"), F.lit(r"\p{L}+"), F.lit(0))).alias("term"))


def save_model(model: DataFrame, path: str) -> None:
    """A node model by parent, so that a subtree's part can be read alone."""
    model.withColumn("folder", F.sha2("parent", 256).substr(1, 16)).repartition("folder", "term").sortWithinPartitions("term").write.mode("overwrite").partitionBy("folder").parquet(path)


def load_model(spark: SparkSession, path: str, nodes: list[str] | None = None) -> DataFrame:
    rows = spark.read.parquet(path)
    if nodes is not None:
        wanted = [F.sha2(F.lit(n), 256).substr(1, 16) for n in nodes]
        keys = [r[0] for r in spark.range(1).select(F.explode(F.array(*wanted))).collect()]  # as many as nodes are named
        rows = rows.where(F.col("folder").isin(keys)).where(F.col("parent").isin(nodes))
    return rows.drop("folder")
