"""Exact checks of pairs against a whole rule."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.measures import holds
from ..plans.rules import SET_MEASURES, Clause, Predicate, Rule
from .attribute_join import fetch
from .prepare import Prepared, l_, prepare, r_


def predicate_column(p: Predicate, prepared: Prepared) -> Column:
    j = prepared.number(p)
    if p.measure in SET_MEASURES:
        return holds(p, l_(f"s{j}"), r_(f"s{j}"), l_(f"n{j}"), r_(f"n{j}"))
    return holds(p, l_(f"v{j}"), r_(f"v{j}"))


def clause_column(c: Clause, prepared: Prepared, short_circuit: bool = True) -> Column:
    """AND of the predicates. Spark stops at the first false one; without short_circuit all are
    computed first (an ablation)."""
    parts = [predicate_column(p, prepared) for p in c.predicates]
    if not short_circuit:
        return F.aggregate(F.array(*parts), F.lit(True), lambda a, x: a & x)
    out = parts[0]
    for x in parts[1:]:
        out = out & x
    return out


def rule_column(rule: Rule, prepared: Prepared) -> Column:
    out = clause_column(rule.clauses[0], prepared)
    for c in rule.clauses[1:]:
        out = out | clause_column(c, prepared)
    return out


def verify(pairs: DataFrame, left: Prepared, rule: Rule, right: Prepared | None = None, broadcast: bool = False) -> DataFrame:
    """The pairs that satisfy the rule."""
    return fetch(pairs, left, right, rule.predicates, broadcast).where(rule_column(rule, left)).select("id_l", "id_r")


def cross_rule_join(df: DataFrame, rule: Rule, right: DataFrame | None = None, most_rows: int = 20_000) -> DataFrame:
    """Brute force over all pairs, the reference for tests; refuses larger inputs."""
    left = prepare(df, rule, order="none")
    other = left if right is None else prepare(right, rule, order="none")
    for side in {id(left): left, id(other): other}.values():
        if side.df.limit(most_rows + 1).count() > most_rows:
            raise ValueError(f"brute force is limited to {most_rows} records a side")
    a = left.df.select(*(F.col(c).alias("id_l" if c == "id" else f"l_{c}") for c in left.df.columns))
    b = other.df.select(*(F.col(c).alias("id_r" if c == "id" else f"r_{c}") for c in other.df.columns))
    pairs = a.crossJoin(b)
    pairs = pairs.where("id_l < id_r") if right is None else pairs
    return pairs.where(rule_column(rule, left)).select("id_l", "id_r")
