"""Entity clusters: connected components of matched pairs, and a record for each."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import discard, settle


def clusters(pairs: DataFrame, left: str = "id_l", right: str = "id_r", rounds: int = 60) -> DataFrame:
    """(id, cluster): the least id of each connected component of the pairs, for every id in
    a pair. Pairs with a null side are dropped; a self-pair makes a lone cluster.

    The edges themselves are rewired. In a large-star round each vertex ties its greater
    neighbours to the least one it sees; in a small-star round it ties its lesser neighbours, and
    itself, to the least of them. Components keep their vertices, and a few rounds, logarithmic in
    the size of a component, turn each into a star around its least id. A vertex of very many
    neighbours costs two map-side combined sums and one join, salted by Spark's skew handling;
    each round is written out, and the round before it is removed."""
    held = pairs.select(F.col(left).alias("a"), F.col(right).alias("b")).where("a is not null and b is not null")
    ids = settle(held.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "pairs")
    edges = ids.where("a <> b")
    had = None
    for _ in range(rounds):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = settle(both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct(), "large-star")
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("x"))
        small = settle(small.select("x.a", "x.b").where("a <> b").distinct(), "small-star")
        discard(large, *([had] if had is not None else []))
        edges = had = small
        # a star: no vertex has two lesser neighbours, and none is both a centre and a leaf
        centres = small.select(F.col("b").alias("a")).distinct()
        if small.count() == small.select("a").distinct().count() and not small.join(centres, "a", "left_semi").limit(1).count():
            break
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    every = ids.select(F.explode(F.array("a", "b")).alias("id")).distinct()
    return every.join(edges.select(F.col("a").alias("id"), F.col("b").alias("cluster")), "id", "left").select("id", F.coalesce("cluster", "id").alias("cluster"))


def canonical_record(members: DataFrame, df: DataFrame, best: Column, id_col: str = "id") -> DataFrame:
    """One record for each cluster: of its members the one with the greatest value of best,
    ties by least id; records in no cluster stand for themselves."""
    joined = df.join(members.select(F.col("id").alias(id_col), "cluster"), id_col, "left")
    joined = joined.withColumn("cluster", F.coalesce("cluster", id_col)).withColumn("_rank", F.struct(best.alias("v"), (-F.col(id_col)).alias("i")))
    return joined.groupBy("cluster").agg(*(F.max_by(c, "_rank").alias(c) for c in df.columns), F.count(F.lit(1)).alias("members"))
