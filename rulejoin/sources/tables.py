"""Input tables, the views that the workloads derive from them, and rule and index storage."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.elements import NO_WORD, normalise, once, words
from ..plans.rules import Rule, rule_from_json, rule_to_json

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
KEY_CHARS, EDGE_WORDS, EDGE_CHARS = 24, 30, 480


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema: T.StructType | str, **options) -> DataFrame:
    """A scan with an explicit schema: csv, json, orc, parquet or text."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def views(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def _word_list(c: Column) -> Column:
    return F.filter(F.split(F.lower(c), NO_WORD), lambda x: x != "")


def edge_words(text: Column, last: bool) -> Column:
    """The first or last EDGE_WORDS words of a text. Of a long text only EDGE_CHARS characters are split, without
    the word at the cut, where they hold enough of them. Not so with a capital sigma, whose lower case
    depends on what stands around it."""

    def edge(ws: Column) -> Column:
        return once(ws, lambda w: F.slice(w, F.greatest(F.size(w) - EDGE_WORDS + 1, F.lit(1)) if last else F.lit(1), EDGE_WORDS))

    cut = F.right(text, F.lit(EDGE_CHARS)) if last else F.left(text, F.lit(EDGE_CHARS))
    inner = once(_word_list(cut), lambda w: F.slice(w, 2 if last else 1, F.greatest(F.size(w) - 1, F.lit(0))))
    near = F.when((F.length(text) > EDGE_CHARS) & ~F.contains(cut, F.lit("\u03a3")), edge(inner))
    return once(near, lambda e: F.when(F.size(e) == EDGE_WORDS, e).otherwise(edge(_word_list(text))))


def key_of(text: Column) -> Column:
    """The first KEY_CHARS characters of the normalised text; of a long text EDGE_CHARS characters are normalised
    where they give more than these (the last may be a run of others, cut short)."""
    made = lambda c: normalise(c, ascii=True, trim=False)
    near = F.when(F.length(text) > EDGE_CHARS, made(F.left(text, F.lit(EDGE_CHARS))))
    return F.substring(once(near, lambda k: F.when(F.length(k) > KEY_CHARS, k).otherwise(made(text))), 1, KEY_CHARS)


def doc_attrs(docs: DataFrame) -> DataFrame:
    """id, headline (up to the first line break), body, opening and closing (words), key."""
    text = F.col("text")
    return docs.select(
        F.col("doc_id").alias("id"),
        F.substring_index("text", "\n", 1).alias("headline"),
        text.alias("body"),
        edge_words(text, False).alias("opening"),
        edge_words(text, True).alias("closing"),
        key_of(text).alias("key"),
    )


def page_attrs(pages: DataFrame) -> DataFrame:
    """id, title, article (text of the article element, tags as blanks), url without scheme."""
    article = F.regexp_extract("html", r"(?s)<article>(.*?)</article>", 1)
    return pages.select(
        F.col("page_id").alias("id"),
        F.regexp_extract("html", r"(?s)<title>(.*?)</title>", 1).alias("title"),
        F.regexp_replace(article, r"<[^>]*>", " ").alias("article"),
        normalise(F.regexp_replace("url", r"^[a-z]+://", ""), ascii=True, trim=False).alias("url"),
    )


def part_attrs(part: DataFrame) -> DataFrame:
    return part.select(F.col("p_partkey").alias("id"), "p_name", "p_brand", "p_type")


def customer_attrs(customer: DataFrame) -> DataFrame:
    return customer.select(F.col("c_custkey").alias("id"), "c_name", "c_mktsegment")


def supplier_attrs(supplier: DataFrame) -> DataFrame:
    return supplier.select(F.col("s_suppkey").alias("id"), "s_name")


def bench_attrs(benchmark: DataFrame) -> DataFrame:
    return benchmark.select(F.col("item_id").alias("id"), F.col("text").alias("body"))


def save_rules(spark: SparkSession, rules: dict[str, Rule], path: str) -> None:
    spark.createDataFrame([(k, str(r), rule_to_json(r)) for k, r in rules.items()], "name string, rule string, clauses string").coalesce(1).write.mode("overwrite").json(path)


def load_rules(spark: SparkSession, path: str) -> dict[str, Rule]:
    return {r["name"]: rule_from_json(r["clauses"]) for r in spark.read.schema("name string, rule string, clauses string").json(path).collect()}


def save_index(index: DataFrame, table: str, buckets: int = 64) -> None:
    """A rule's indexes as a table partitioned by predicate and bucketed by key, so later joins
    of it on the key need no shuffle."""
    index.write.mode("overwrite").partitionBy("pred").bucketBy(buckets, "key").sortBy("key").format("parquet").saveAsTable(table)


__all__ = ["words", *[n for n in dir() if n.endswith("_attrs")]]
