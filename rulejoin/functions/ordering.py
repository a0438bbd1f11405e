"""Global element orders, rarest first. Any one order is correct; rarity only saves work."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Buckets of the frequency sketch (a byte each), and levels of frequency for each doubling.
BUCKETS, LEVELS = 32768, 4


def document_frequency(df: DataFrame, elements: str) -> DataFrame:
    """(element, df) over an array column of distinct elements."""
    return df.select(F.explode(elements).alias("element")).groupBy("element").agg(F.count(F.lit(1)).alias("df"))


def order_exact(df: DataFrame, elements: str, out: str, id_col: str = "id", base: DataFrame | None = None) -> DataFrame:
    """df with out: the elements by ascending document frequency, ties by element. base: a settled table
    with the same ids and elements, so that several orders of one df do not repeat each other's work."""
    base = df if base is None else base
    single = base.select(id_col, F.explode(elements).alias("element"))
    ranked = single.join(document_frequency(base, elements), "element").groupBy(id_col)
    ranked = ranked.agg(F.transform(F.array_sort(F.collect_list(F.struct("df", "element"))), lambda s: s["element"]).alias(out))
    joined = df.join(ranked, id_col, "left")
    return joined.withColumn(out, F.coalesce(F.col(out), F.filter(F.col(elements), lambda _: F.lit(False))))


def frequency_sketch(df: DataFrame, elements: str) -> bytes:
    """How common elements are, by buckets of their hash: one byte each, a level that grows with
    the logarithm of the bucket's count. Its size is fixed, whatever the number of elements."""
    return frequency_sketches(df, {0: F.col(elements)})[0]


def frequency_sketches(df: DataFrame, elements: dict[int, Column]) -> dict[int, bytes]:
    """``frequency_sketch`` of several array columns, in one pass over df."""
    at = lambda j: lambda x: F.struct(F.lit(j).alias("j"), F.pmod(F.xxhash64(x), F.lit(BUCKETS)).cast("int").alias("bucket"))
    places = [F.coalesce(F.transform(c, at(j)), F.array().cast("array<struct<j:int,bucket:int>>")) for j, c in elements.items()]
    # a plain explode has a filter put before it, which computes the elements a second time
    found = df.select(F.explode_outer(F.concat(*places)).alias("x")).where("x is not null")
    out = {j: bytearray([1]) * BUCKETS for j in elements}
    for r in found.groupBy("x.j", "x.bucket").agg(F.count(F.lit(1)).alias("n")).collect():
        out[r["j"]][r["bucket"]] = min(127, 1 + int(LEVELS * math.log2(1 + r["n"])))
    return {j: bytes(b) for j, b in out.items()}


def order_sketched(elements: Column, sketch: bytes | None) -> Column:
    """Elements by ascending level, ties by element: no shuffle, and one byte looked up for each."""
    if not sketch:
        return F.array_sort(elements)
    level = lambda x: F.ascii(F.substring(F.lit(sketch), (F.pmod(F.xxhash64(x), F.lit(BUCKETS)) + 1).cast("int"), F.lit(1)).cast("string"))
    ranked = F.array_sort(F.transform(elements, lambda x: F.struct(level(x).alias("level"), x.alias("element"))))
    return F.transform(ranked, lambda s: s["element"])
