"""Element extraction: an attribute as a set of strings. All functions return null for null."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..plans.rules import Predicate

#: Runs of characters that are neither letter nor digit.
NO_WORD = r"[^\p{L}\p{N}]+"


def words(c: Column) -> Column:
    return F.array_distinct(F.filter(F.split(F.lower(c), NO_WORD), lambda x: x != ""))


def once(c: Column, f: Callable[[Column], Column]) -> Column:
    """f of c, for which c is computed once. Where f reads c in a lambda, Spark may put what c is computed
    from into that lambda, and so compute it for each element."""
    return F.get(F.transform(F.array(c), f), F.lit(0))


def _windows(c: Column, q: int, f: Callable[[Column, Column], Column]) -> Column:
    last = F.greatest(F.length(c) - F.lit(q - 1), F.lit(1))
    return F.transform(F.sequence(F.lit(1), last), lambda i: f(F.substring(c, i, F.lit(q)), i))


def ngrams(c: Column, q: int) -> Column:
    """Distinct q-grams; a text shorter than q is one element, an empty one has none."""
    return F.array_distinct(F.filter(once(c, lambda v: _windows(v, q, lambda gram, _: gram)), lambda x: x != ""))


def positional_grams(c: Column, q: int) -> Column:
    """Every q-gram with its place, from 1."""
    return once(c, lambda v: _windows(v, q, lambda gram, i: F.struct(gram.alias("gram"), i.alias("pos"))))


def edit_grams(c: Column, q: int) -> Column:
    """Distinct grams of exactly q characters, as the edit prefix join indexes them."""
    return F.filter(ngrams(c, q), lambda x: F.length(x) == q)


def items(c: Column, sep: str) -> Column:
    parts = F.split(c, F.lit(r"\Q" + sep + r"\E"))
    return F.array_distinct(F.filter(F.transform(parts, lambda x: F.trim(x)), lambda x: x != ""))


def as_is(c: Column) -> Column:
    return F.array_distinct(F.filter(c, lambda x: x.isNotNull()))


def whole(c: Column) -> Column:
    return F.when(c.isNotNull(), F.array(c))


def normalise(c: Column, lower: bool = True, trim: bool = True, ascii: bool = False, collapse_space: bool = True) -> Column:
    c = F.lower(c) if lower else c
    c = F.regexp_replace(c, "[^A-Za-z0-9]+", " ") if ascii else F.regexp_replace(c, r"\s+", " ") if collapse_space else c
    return F.trim(c) if trim else c


def extract(p: Predicate, c: Column) -> Column:
    if p.measure == "edit":
        return edit_grams(c, p.q)
    return {"words": words, "whole": whole, "array": as_is, "grams": lambda x: ngrams(x, p.q), "items": lambda x: items(x, p.sep)}[p.elements](c)
