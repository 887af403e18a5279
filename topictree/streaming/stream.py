"""Topics on streams: routing at arrival, training by log, windowed counts, rolling error."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topictree.functions.columns import ancestors
from topictree.operators.maintain import fold
from topictree.operators.router import Model, classify
from topictree.operators.stats import bag, frequency
from topictree.session import shared_path


def as_pattern(path: str) -> str:
    """A pattern that matches ``path`` alone: a stream then takes one file as well as a folder."""
    head, cut, name = path.rstrip("/").rpartition("/")
    plain = lambda part: re.sub(r"([\\\\{}\[\]*?])", r"\\\1", part)
    at = next((k for k, c in enumerate(name) if c.isalnum()), None)
    return plain(head) + cut + (plain(name) if at is None else f"{plain(name[:at])}[{name[at]}]{plain(name[at + 1 :])}")


def file_stream(spark: SparkSession, path: str, schema, *, kind: str = "parquet", files_per_batch: int = 1000) -> DataFrame:
    return spark.readStream.schema(schema).format(kind).option("maxFilesPerTrigger", files_per_batch).load(as_pattern(path))


def run(stream: DataFrame, each, checkpoint: str | None = None, mode: str = "append") -> None:
    """All that is available now, batch by batch."""
    stream.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", checkpoint or shared_path(stream.sparkSession, "stream")).trigger(availableNow=True).start().awaitTermination()


def route_stream(stream: DataFrame, model: Model, out: str, **how) -> DataFrame:
    """Routes each arriving document and writes two sinks: its topic and its keyword-index rows. Batches overwrite themselves."""

    def each(batch: DataFrame, number: int) -> None:
        bags = bag(batch)
        classify(bags, batch.select("doc_id"), model, **how).write.mode("overwrite").parquet(f"{out}/topics/batch={number}")
        bags.write.mode("overwrite").parquet(f"{out}/index/batch={number}")

    run(stream, each)
    return stream.sparkSession.read.schema("doc_id bigint, leaf string, logp double, batch int").parquet(f"{out}/topics").drop("batch")


def train_stream(stream: DataFrame, out: str) -> DataFrame:
    """Appends each batch's counters to a log keyed by batch, so a batch that runs again counts once; the folded log."""

    def each(batch: DataFrame, number: int) -> None:
        frequency(bag(batch), batch.select("doc_id", "node")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    run(stream, each)
    return fold(stream.sparkSession.read.schema("node string, term string, smc bigint, snc bigint, sf1 double, sf2 double, batch int").parquet(out))


def topic_counts(routed: DataFrame, *, time: str = "ts", width: str = "7 days", slide: str | None = None, late: str = "1 day", session: str | None = None) -> DataFrame:
    """(start, end, node, docs) for tumbling, sliding or session windows; works on streams and tables. Rows later than ``late`` are dropped by a stream."""
    rows = routed.withWatermark(time, late) if routed.isStreaming else routed
    w = F.session_window(time, session) if session else F.window(time, width, slide) if slide else F.window(time, width)
    rows = rows.select(time, F.explode(ancestors(F.col("leaf"))).alias("node"))
    return rows.groupBy(w.alias("w"), "node").agg(F.count(F.lit(1)).alias("docs")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "node", "docs")


def rolling_error(judged: DataFrame, last: int = 1000) -> DataFrame:
    """A stream of (parent, wrong 0/1) to (parent, seen, error): error over the last ``last`` decisions of each node."""

    def step(key, batches, state):
        seen, recent = state.get if state.exists else (0, [])
        recent = list(recent)
        for b in batches:
            seen += len(b)
            recent = (recent + b["wrong"].astype(int).tolist())[-last:]
        state.update((seen, recent))
        yield pd.DataFrame({"parent": [key[0]], "seen": [seen], "error": [sum(recent) / max(len(recent), 1)]})

    return judged.groupBy("parent").applyInPandasWithState(step, "parent string, seen bigint, error double", "seen bigint, recent array<int>", "update", "NoTimeout")


def rebuilt(spark: SparkSession, logs: list[DataFrame]) -> DataFrame:
    """The fold of several logs."""
    out = logs[0]
    for x in logs[1:]:
        out = out.unionByName(x)
    return fold(out)
