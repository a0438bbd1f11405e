"""SQL names of the measures: ``register(spark)`` makes them usable in queries."""

from __future__ import annotations

from pyspark.sql import SparkSession

#: name: (arguments, return type, body)
FUNCTIONS = {
    "set_overlap": ("a ARRAY<STRING>, b ARRAY<STRING>", "INT", "size(array_intersect(a, b))"),
    "set_jaccard": ("a ARRAY<STRING>, b ARRAY<STRING>", "DOUBLE", "size(array_intersect(a, b)) / (size(array_distinct(a)) + size(array_distinct(b)) - size(array_intersect(a, b)))"),
    "set_dice": ("a ARRAY<STRING>, b ARRAY<STRING>", "DOUBLE", "2 * size(array_intersect(a, b)) / (size(array_distinct(a)) + size(array_distinct(b)))"),
    "set_cosine": ("a ARRAY<STRING>, b ARRAY<STRING>", "DOUBLE", "size(array_intersect(a, b)) / sqrt(cast(size(array_distinct(a)) AS DOUBLE) * size(array_distinct(b)))"),
    "word_set": ("t STRING", "ARRAY<STRING>", r"array_distinct(filter(split(lower(t), '[^\\p{L}\\p{N}]+'), x -> x <> ''))"),
    "prefix_of": ("a ARRAY<STRING>, t DOUBLE", "ARRAY<STRING>", "slice(a, 1, greatest(size(a) - cast(ceil(size(a) * t - 1e-9) AS INT) + 1, 0))"),
}


def register(spark: SparkSession) -> None:
    for name, (args, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
