"""Similarity measures on element arrays and texts, and predicates on pairs of columns.

A predicate is two-valued: null, and an empty element set, make it false."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..plans.rules import SET_MEASURES, Predicate
from .filters import length_ok


def overlap(x: Column, y: Column) -> Column:
    return F.size(F.array_intersect(x, y))


def set_similarity(measure: str, o: Column, nx: Column, ny: Column) -> Column:
    """From the shared number of elements and both sizes."""
    o = o.cast("double")
    return {
        "jaccard": lambda: o / (nx + ny - o),
        "dice": lambda: F.lit(2.0) * o / (nx + ny),
        "cosine": lambda: o / F.sqrt(nx.cast("double") * ny.cast("double")),
        "overlap": lambda: o,
        "containment": lambda: o / nx,
        "overlap_coefficient": lambda: o / F.least(nx, ny),
    }[measure]()


def similarity(measure: str, x: Column, y: Column) -> Column:
    return F.when((F.size(x) > 0) & (F.size(y) > 0), set_similarity(measure, overlap(x, y), F.size(x), F.size(y)))


def jaccard(x: Column, y: Column) -> Column:
    return similarity("jaccard", x, y)


def dice(x: Column, y: Column) -> Column:
    return similarity("dice", x, y)


def cosine(x: Column, y: Column) -> Column:
    return similarity("cosine", x, y)


def edit(x: Column, y: Column, most: int | None = None) -> Column:
    """Edit distance; with a bound, -1 beyond it."""
    return F.levenshtein(x, y) if most is None else F.levenshtein(x, y, most)


def least_shared(p: Predicate, nx: Column, ny: Column) -> Column:
    """Whether similarity computed from o meets the threshold, as a test on o alone."""
    return set_similarity(p.measure, F.col("o"), nx, ny)


def holds_shared(p: Predicate, o: Column, nx: Column, ny: Column) -> Column:
    """A set predicate, from the shared number of elements and both sizes."""
    s = set_similarity(p.measure, o, nx, ny)
    near = s > p.threshold if p.strict else s >= p.threshold
    test = F.coalesce((nx > 0) & (ny > 0) & length_ok(p, nx, ny) & near, F.lit(False))
    return ~test if p.negate else test


def holds(p: Predicate, x: Column, y: Column, nx: Column | None = None, ny: Column | None = None) -> Column:
    """The predicate on prepared values: element arrays with their sizes, texts, or plain values."""
    if p.measure in SET_MEASURES:
        nx, ny = F.size(x) if nx is None else nx, F.size(y) if ny is None else ny
        # Spark hashes the second set and looks the first one's elements up: so the contained one is second
        return holds_shared(p, overlap(y, x) if p.measure == "containment" else overlap(x, y), nx, ny)
    elif p.measure == "edit":
        test = (F.abs(F.length(x) - F.length(y)) <= p.bound) & (F.levenshtein(x, y, p.bound) >= 0)
    elif p.measure == "exact":
        test = x == y
    else:
        gap = F.abs(x - y)
        test = gap < p.threshold if p.strict else gap <= p.threshold
    test = F.coalesce(test, F.lit(False))
    return ~test if p.negate else test
