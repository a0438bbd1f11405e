"""Cost measures: comparisons, candidates, matches, duplicates, pruning, and stage times."""

from __future__ import annotations

import time
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.rules import Predicate, Rule
from .attribute_join import candidate_pairs
from .kernel import kernel_candidates
from .prepare import Prepared, index_rows


def enumerations(prepared: Prepared, rule: Rule) -> DataFrame:
    """One row: pairs that a chained join enumerates over all index entries, repeats included."""
    tables = [index_rows(prepared, p).groupBy("key").agg(F.count(F.lit(1)).alias("b")) for p in rule.predicates if p.indexable]
    return reduce(lambda a, b: a.union(b), tables).agg(F.coalesce(F.sum(F.expr("b * (b - 1) div 2")), F.lit(0)).cast("long").alias("enumerations"))


def fused_counts(prepared: Prepared, rule: Rule, **options) -> DataFrame:
    """One row: probes, candidates, and what OR- and AND-pruning removed."""
    rows = kernel_candidates(prepared, rule, **options)
    return rows.agg(F.sum("probes").alias("probes"), F.count("id_l").alias("candidates"), F.sum("pruned_or").alias("pruned_or"), F.sum("pruned_and").alias("pruned_and"))


def duplicates(prepared: Prepared, p: Predicate) -> DataFrame:
    """One row: pairs emitted, distinct pairs, and the difference, without de-duplication."""
    pairs = candidate_pairs(prepared, None, p, "shuffle", "none", frozenset({"length"}))
    both = pairs.groupBy("id_l", "id_r").count().agg(F.coalesce(F.sum("count"), F.lit(0)).alias("emitted"), F.count(F.lit(1)).alias("pairs"))
    return both.withColumn("duplicates", F.col("emitted") - F.col("pairs"))


def candidate_precision(matches: int, candidates: int) -> float:
    return matches / candidates if candidates else 1.0


def speedup(baseline_s: float, method_s: float) -> float:
    return baseline_s / max(method_s, 1e-9)


def pair_quality(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: precision, recall and F1 of pairs against labelled pairs."""
    hit = found.join(truth, ["id_l", "id_r"], "left_semi").agg(F.count(F.lit(1)).alias("hit"))
    both = found.agg(F.count(F.lit(1)).alias("found")).crossJoin(truth.agg(F.count(F.lit(1)).alias("truth"))).crossJoin(hit)
    ratio = lambda a, b: F.when(b > 0, a / b).otherwise(1.0)
    return both.select(ratio(F.col("hit"), F.col("found")).alias("precision"), ratio(F.col("hit"), F.col("truth")).alias("recall"), ratio(2 * F.col("hit"), F.col("found") + F.col("truth")).alias("f1"))


def assert_same_pairs(a: DataFrame, b: DataFrame) -> None:
    """Same pairs, as often."""
    a, b = a.select("id_l", "id_r"), b.select("id_l", "id_r")
    more, less = a.exceptAll(b).limit(5).collect(), b.exceptAll(a).limit(5).collect()
    if more or less:
        raise AssertionError(f"only left: {more}; only right: {less}")


def force(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


class StageTimer:
    """Wall seconds of named stages; a stage's table is computed inside the block."""

    def __init__(self):
        self.seconds: dict[str, float] = {}

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began

    @property
    def total(self) -> float:
        return sum(self.seconds.values())


def io_profile(df: DataFrame) -> dict[str, int]:
    """How many exchanges, broadcasts and joins the physical plan has before it runs."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    names = ("Exchange", "BroadcastExchange", "BroadcastHashJoin", "SortMergeJoin", "BroadcastNestedLoopJoin", "CartesianProduct", "HashAggregate")
    words = plan.replace("(", " ").split()
    return {n: sum(w == n for w in words) for n in names}
