"""Streaming queries over the given tables: file streams run to their end (availableNow) into a
table in the shared folder, whose content is the query's result."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.rules import parse_rule
from ..sources.tables import doc_attrs, load
from ..storage import new_path
from .match import GrowingIndex, incremental_match, stream_match


def file_stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The table as a stream of files: a single file, or all files of a folder."""
    schema = load(spark, sf_dir, name).schema
    df = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").option("maxFilesPerTrigger", 8).parquet(f"{sf_dir}/{name}.parquet*")
    return df.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in df.columns else df  # watermarks need a zone


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    spark = df.sparkSession
    out = new_path(spark, "stream")
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", f"{out}-checkpoint").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").start(out).awaitTermination()
        return spark.read.schema(df.schema).parquet(out)

    def keep(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(out)

    writer.foreachBatch(keep).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def _windowed(window) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        events = file_stream(spark, sf_dir, "events").withWatermark("ts", "365 days")
        out = events.groupBy(window().alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))
        return drain(out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n", "total"), "complete")

    return query


def s_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tumbling counts in append mode: a window is given once the watermark passes it."""
    events = file_stream(spark, sf_dir, "events").withWatermark("ts", "1 hour")
    return drain(events.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("w.start", "n"))


def s_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = file_stream(spark, sf_dir, "events").withWatermark("ts", "365 days")
    return drain(events.dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type"))


def s_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events and total value of each user, kept as state across micro-batches."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [round(total, 4)]})

    from pyspark.sql.streaming.state import GroupStateTimeout

    out = file_stream(spark, sf_dir, "events").groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, total double", "n long, total double", "update", GroupStateTimeout.NoTimeout)
    return drain_latest(out, "user_id", "n")


def drain_latest(df: DataFrame, key: str, newest: str) -> DataFrame:
    """Update-mode output: of a key's rows the one with the greatest value of newest."""
    spark = df.sparkSession
    out = new_path(spark, "stream")

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    df.writeStream.outputMode("update").foreachBatch(keep).trigger(availableNow=True).option("checkpointLocation", f"{out}-checkpoint").start().awaitTermination()
    rows = spark.read.parquet(out).select(*df.columns)
    return rows.groupBy(key).agg(*(F.max_by(c, newest).alias(c) for c in df.columns if c != key))


def s_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views and purchases of one user within an hour, both sides streams."""
    events = file_stream(spark, sf_dir, "events")
    v = events.where("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("ts").alias("vt"), F.col("event_id").alias("view_id")).withWatermark("vt", "365 days")
    b = file_stream(spark, sf_dir, "events").where("event_type = 'purchase'").select("user_id", F.col("ts").alias("bt"), F.col("event_id").alias("purchase_id")).withWatermark("bt", "365 days")
    return drain(v.join(b, F.expr("u = user_id AND bt BETWEEN vt AND vt + INTERVAL 1 HOUR")).select("view_id", "purchase_id"))


RULE = parse_rule("jaccard(headline) >= 0.9 and jaccard(body) >= 0.8")


def s_stream_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Even documents as a stream against the odd ones as static records."""
    new = doc_attrs(file_stream(spark, sf_dir, "documents").where("doc_id % 2 = 0"))
    known = doc_attrs(load(spark, sf_dir, "documents").where("doc_id % 2 = 1"))
    out = new_path(spark, "stream")
    stream_match(new, known, RULE, out).awaitTermination()
    return spark.read.parquet(out).select("id_l", "id_r")


def s_incremental_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents as a stream into a growing index: the same pairs as one batch."""
    path = new_path(spark, "incremental")
    index = GrowingIndex(spark, f"{path}/index", RULE)
    incremental_match(doc_attrs(file_stream(spark, sf_dir, "documents")), index, f"{path}/pairs").awaitTermination()
    return spark.read.parquet(f"{path}/pairs").select("id_l", "id_r")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "s_tumbling": _windowed(lambda: F.window("ts", "1 day")),
    "s_sliding": _windowed(lambda: F.window("ts", "2 days", "1 day")),
    "s_session": _windowed(lambda: F.session_window("ts", "30 minutes")),
    "s_late": s_late,
    "s_dedup": s_dedup,
    "s_state": s_state,
    "s_interval_join": s_interval_join,
    "s_stream_match": s_stream_match,
    "s_incremental_match": s_incremental_match,
}
