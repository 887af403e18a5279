"""Exact deduplication as a stateful stream over a documents table.

Texts are equal when identical after each run of ``[\\x20\\x09-\\x0D]`` becomes one space. The
stream keys its state by the SHA-256 of that form. For each digest the disk-backed (RocksDB)
state store keeps, without expiry, the stable identifier (smallest doc_id), the content locator
(file and row of that document in the table) and the count. The state is a streaming
aggregation: each task folds its own rows per digest before the shuffle, so a text that holds a
third of all rows arrives as one row a task. Each micro-batch writes the entries that it changed
to the shared folder; a later batch's entry replaces an earlier one's.

Both joins by digest are plain joins of two written tables, so that a digest that a third of all rows
have is split over tasks at run time (adaptive skew joins).

A digest that was seen before is only a hit. Hits are compared with the located content byte by
byte; should any differ, the groups are formed anew by the texts themselves.

Defined results: a null text counts as empty; null doc_ids come after all others; of rows with
equal text and equal doc_id one row (the first by file and row) stays. A text of any length is hashed
and compared whole. Extra columns, whatever their names, are ignored by the groups and kept by
``deduplicated``. An empty table gives an empty result.
"""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topictree.session import shared_path, written
from topictree.streaming.stream import as_pattern

#: Runtime settings of the stream; each is put back afterwards.
STREAM_CONF = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "200",
    "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",  # else each partition's store reserves megabytes it doesn't fill
    "spark.sql.streaming.stateStore.unloadOnCommit": "true",  # a store is closed as soon as its task has committed
}
STATE = "digest binary, best struct<void:boolean,doc_id:bigint,file:string,row:bigint>, group_size bigint"


@contextmanager
def settings(spark: SparkSession, conf: dict[str, str]):
    old = {k: spark.conf.get(k, None) for k in conf}
    try:
        for k, v in conf.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in old.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def normal_text(text="text"):
    return F.regexp_replace(F.coalesce(F.col(text), F.lit("")), r"[\x20\x09-\x0D]+", " ")


def located(rows: DataFrame) -> DataFrame:
    """doc_id, normalised text, digest and locator of each row of a Parquet scan."""
    return rows.select(
        F.col("doc_id").cast("bigint").alias("doc_id"), normal_text().alias("norm"),
        F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"),
    ).withColumn("digest", F.unhex(F.sha2("norm", 256)))


def keyed_state(spark: SparkSession, path: str, *, files_per_batch: int = 10_000) -> DataFrame:
    """Runs the stream over all files of ``path``; the state's last entry for each digest."""
    out, rows = shared_path(spark, "exact-state"), spark.read.parquet(path)
    key = F.struct(F.isnull("doc_id").alias("void"), "doc_id", "file", "row")

    def sink(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")  # a batch that is run again replaces its own entries

    with settings(spark, STREAM_CONF):
        stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", files_per_batch).parquet(as_pattern(path))
        counted = located(stream).groupBy("digest").agg(F.min(key).alias("best"), F.count(F.lit(1)).alias("group_size"))
        query = counted.writeStream.outputMode("update").foreachBatch(sink).option("checkpointLocation", shared_path(spark, "exact-stream")).trigger(availableNow=True).start()
        query.awaitTermination()
    if not rows.inputFiles() or query.lastProgress is None:
        return spark.createDataFrame([], STATE)
    changed = spark.read.schema(STATE + ", batch int").parquet(out)
    last = changed.groupBy("digest").agg(F.max_by(F.struct("best", "group_size"), "batch").alias("s")).select("digest", "s.*")
    return written(last, "exact-last")  # a join of two tables as written: a partition of one hot digest can be split


def exact_groups(spark: SparkSession, path: str, **how) -> DataFrame:
    """One row per row of the Parquet table at ``path``: doc_id, keep_id, group_size, kept, digest (binary), file, row."""
    state = keyed_state(spark, path, **how).select("digest", F.col("best.doc_id").alias("keep_id"), F.col("best.file").alias("keep_file"), F.col("best.row").alias("keep_row"), "group_size")
    rows = located(spark.read.parquet(path)).join(state, "digest")
    kept = (F.col("file") == F.col("keep_file")) & (F.col("row") == F.col("keep_row"))
    rows = written(rows.select("doc_id", "keep_id", "group_size", kept.alias("kept"), "digest", "file", "row", F.when(F.col("group_size") > 1, F.col("norm")).alias("norm")), "exact-rows")
    content = rows.where("kept and group_size > 1").select("digest", F.col("norm").alias("content"))
    same = (F.col("group_size") == 1) | F.col("kept") | (F.col("norm") == F.col("content"))
    checked = written(rows.join(content, "digest", "left").select("doc_id", "keep_id", "group_size", "kept", "digest", "file", "row", same.alias("same")), "exact-checked")
    if checked.where("not same").limit(1).count():  # two texts with one digest
        return groups_by_text(spark, path)
    return checked.drop("same")


def groups_by_text(spark: SparkSession, path: str) -> DataFrame:
    """The same groups keyed by the whole texts, for tables in which a digest isn't unique."""
    rows = located(spark.read.parquet(path))
    key = F.struct(F.isnull("doc_id").alias("void"), "doc_id", "file", "row")
    groups = rows.groupBy("norm").agg(F.min(key).alias("best"), F.count(F.lit(1)).alias("group_size"))
    kept = (F.col("file") == F.col("best.file")) & (F.col("row") == F.col("best.row"))
    return rows.join(groups, "norm").select("doc_id", F.col("best.doc_id").alias("keep_id"), "group_size", kept.alias("kept"), "digest", "file", "row")


def deduplicated(docs: DataFrame) -> DataFrame:
    """Rows of ``docs`` whose text is the first of its kind, with all columns of ``docs``.

    The rows are written to the shared folder first: a stream reads files, and the
    locators point into them. Other columns go under numbers meanwhile, so no name can clash.
    """
    spark, path = docs.sparkSession, shared_path(docs.sparkSession, "exact-content")
    other = [c for c in docs.columns if c not in ("doc_id", "text")]
    docs.select("doc_id", "text", *[docs[f"`{c}`"].alias(f"c{k}") for k, c in enumerate(other)]).write.parquet(path)
    at = exact_groups(spark, path).where("kept").select(F.col("file").alias("kept_file"), F.col("row").alias("kept_row"))
    rows = spark.read.parquet(path).select("*", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"))
    kept = rows.join(at, (F.col("file") == F.col("kept_file")) & (F.col("row") == F.col("kept_row")), "left_semi")
    back = {"doc_id": "doc_id", "text": "text"} | {c: f"c{k}" for k, c in enumerate(other)}
    return kept.select(*[F.col(back[c]).alias(c) for c in docs.columns])


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with the document that stays for it."""
    g = exact_groups(spark, f"{sf_dir}/documents.parquet")
    return g.select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


OP8_SQL = r"""
WITH t AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, text_sha256
FROM t WINDOW w AS (PARTITION BY text_sha256)
"""
