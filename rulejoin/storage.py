"""Tables kept in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a temporary one only where the session has none and
    runs on this machine alone. On a cluster without that setting there is no shared folder."""
    sc = spark.sparkContext
    held = sc.getConf().get("spark.checkpoint.dir")
    if not held:
        got = sc._jsc.sc().getCheckpointDir()
        held = got.get() if got.isDefined() else None
    if not held:
        if not (sc.master == "local" or sc.master.startswith("local[")):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        held = "file://" + tempfile.mkdtemp(prefix="rulejoin-shared-")
        sc.setCheckpointDir(held)
    return held.rstrip("/")


def new_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/{what}-{uuid.uuid4().hex}"


def settle(df: DataFrame, what: str, codec: str = "zstd") -> DataFrame:
    """Write df as a table in the shared folder and read it back: lineage ends there and
    a lost executor costs only the tasks it ran. ``discard`` removes it."""
    spark = df.sparkSession
    path = new_path(spark, what)
    df.write.option("compression", codec).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._settled_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Remove settled tables that no later step reads."""
    for df in tables:
        _remove(df.sparkSession, df._settled_at)


def discard_all(spark: SparkSession) -> None:
    """Remove every table that this application settled, once its results are written."""
    _remove(spark, f"{shared_dir(spark)}/{spark.sparkContext.applicationId}")


def _remove(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def maybe_broadcast(df: DataFrame, most_rows: int) -> DataFrame:
    """df with a broadcast hint if it has no more than most_rows rows (counted, so pass a
    settled table); otherwise as it is, for a shuffled join."""
    return F.broadcast(df) if df.limit(most_rows + 1).count() <= most_rows else df
