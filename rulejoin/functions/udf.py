"""User functions beyond the built-in ones; none is on the path of a rule join."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.udtf import UserDefinedTableFunction

from ..plans.rules import Predicate, Rule


def weighted_edit(insert: float = 1.0, delete: float = 1.0, replace: float = 1.0, most: float | None = None):
    """An Arrow-batched function of two text columns: edit distance with costs of its own, null
    beyond ``most``. Built-in levenshtein serves unit costs."""

    def distance(a: str, b: str) -> float | None:
        row = [j * insert for j in range(len(b) + 1)]
        for i, c in enumerate(a, 1):
            before, row[0] = row[0], i * delete
            for j, d in enumerate(b, 1):
                before, row[j] = row[j], min(row[j] + delete, row[j - 1] + insert, before + (0 if c == d else replace))
            if most is not None and min(row) > most:
                return None
        return row[-1] if most is None or row[-1] <= most else None

    @F.pandas_udf("double")
    def weighted_edit_distance(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else distance(x, y) for x, y in zip(a, b, strict=True)], dtype="float64")

    return weighted_edit_distance


def token_profile():
    """A grouped aggregate of texts: mean number of words."""

    @F.pandas_udf("double")
    def mean_words(t: pd.Series) -> float:
        return float(t.fillna("").str.split().str.len().mean()) if len(t) else 0.0

    return mean_words


def probe_function(df: DataFrame, p: Predicate, most_rows: int = 50_000) -> UserDefinedTableFunction:
    """A table function (text) -> (id, shared): the records of a small table that share an element
    of the text's prefix, for interactive look-ups. The table's size is checked, as the index
    travels with the function."""
    from ..operators.prepare import heavy_lists, index_rows, prepare

    if df.limit(most_rows + 1).count() > most_rows:
        raise ValueError(f"a probe function holds at most {most_rows} records; use match for more")
    rule = Rule.single(p)
    rows = index_rows(prepare(df, rule, heavy=heavy_lists(df, rule)), p).select("id", "prefix").distinct().collect()
    words = prepare(df, rule, order="none").df.select("id", f"s{0}").collect()
    held: dict[str, list[int]] = {}
    for r in words:
        for e in r[1]:
            held.setdefault(e, []).append(r[0])
    known = {r["id"] for r in rows}

    class Probe:
        def eval(self, text: str):
            import re

            found: dict[int, int] = {}
            for e in {w for w in re.split(r"[\W_]+", (text or "").lower()) if w}:
                for i in held.get(e, []):
                    if i in known:
                        found[i] = found.get(i, 0) + 1
            yield from sorted(found.items(), key=lambda x: (-x[1], x[0]))

    return F.udtf(Probe, returnType="id long, shared int")


def register_probe(spark: SparkSession, name: str, df: DataFrame, p: Predicate) -> None:
    """``SELECT * FROM name('some text')`` afterwards."""
    spark.udtf.register(name, probe_function(df, p))
