"""Matching streams of new records against an index that grows by batches.

The element order is frozen when the index is made (any fixed order is correct); only a full
rebuild refreshes it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.fused import fused_rule_join, plan_anchors
from ..operators.prepare import heavy_lists, prepare, settled
from ..plans.rules import Rule
from ..storage import discard


class GrowingIndex:
    """Records matched so far, as a table under ``path``, one folder for each batch. Writing a
    batch again replaces its folder, so a repeated batch changes nothing."""

    def __init__(self, spark: SparkSession, path: str, rule: Rule, start: DataFrame | None = None, id_col: str = "id"):
        self.spark, self.path, self.rule, self.id_col = spark, path, rule, id_col
        self.heavy = heavy_lists(start, rule, id_col) if start is not None else None
        self.schema = None
        if start is not None:
            self.add(start, -1)

    def add(self, df: DataFrame, batch_id: int) -> None:
        self.schema = df.schema
        df.write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")

    def records(self, before: int) -> DataFrame | None:
        """Records of the batches before a number."""
        if self.schema is None:
            return None
        schema = T.StructType([*self.schema.fields, T.StructField("batch", T.IntegerType())])
        return self.spark.read.schema(schema).parquet(self.path).where(F.col("batch") < before).drop("batch")

    def match(self, batch: DataFrame, batch_id: int, strategy: str = "shuffle") -> DataFrame:
        """Pairs of the batch's records with earlier ones and with each other, least id first."""
        heavy = self.heavy or heavy_lists(batch, self.rule, self.id_col)
        self.heavy = heavy
        own = prepare(batch, self.rule, self.id_col, heavy=heavy)
        pairs = fused_rule_join(own, self.rule, strategy=strategy)
        old = self.records(batch_id)
        if old is not None:
            cross = fused_rule_join(own, self.rule, prepare(old, self.rule, self.id_col, heavy=heavy), strategy=strategy)
            pairs = pairs.unionByName(cross.select(F.least("id_l", "id_r").alias("id_l"), F.greatest("id_l", "id_r").alias("id_r")))
        return pairs


def incremental_match(stream: DataFrame, index: GrowingIndex, out: str):
    """Starts a query over an ``availableNow`` stream: each micro-batch is matched with the index
    and itself, its pairs are written to a folder of its own, and it joins the index."""

    def step(batch: DataFrame, batch_id: int) -> None:
        batch = batch.persist()
        index.match(batch, batch_id).write.mode("overwrite").parquet(f"{out}/batch={batch_id}")
        index.add(batch, batch_id)
        batch.unpersist()

    return stream.writeStream.foreachBatch(step).trigger(availableNow=True).option("checkpointLocation", f"{out}-checkpoint").start()


def stream_match(stream: DataFrame, records: DataFrame, rule: Rule, out: str, id_col: str = "id"):
    """Starts a query over an ``availableNow`` stream that writes the pairs (new id, known id) of each
    micro-batch with the static records to a folder of its own under out. The records are prepared
    once and choose the anchors; a batch is joined as a table, so no record is kept as state."""
    heavy = heavy_lists(records, rule, id_col)
    known = settled(prepare(records, rule, id_col, heavy=heavy))
    anchors = plan_anchors(known, rule)

    def step(batch: DataFrame, batch_id: int) -> None:
        new = settled(prepare(batch, rule, id_col, heavy=heavy))
        pairs = fused_rule_join(new, rule, known, anchors=anchors).select("id_l", "id_r")
        pairs.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")
        discard(new.df)

    return stream.writeStream.foreachBatch(step).trigger(availableNow=True).option("checkpointLocation", f"{out}-checkpoint").start()


__all__ = ["GrowingIndex", "incremental_match", "stream_match"]
