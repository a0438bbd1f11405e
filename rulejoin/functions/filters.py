"""Lossless filters: bounds that every pair meeting a predicate satisfies.

Each function works on Columns and on plain numbers. Ceilings are taken of ``v - 1e-9``, as a
bound such as 0.55 * 100 may come out a little above the whole number it is.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..plans.rules import Predicate

EPS = 1e-9


def _ceil(v):
    return F.ceil(v - F.lit(EPS)).cast("long") if isinstance(v, Column) else math.ceil(v - EPS)


def _least(a, b):
    return F.least(a, b) if isinstance(a, Column) or isinstance(b, Column) else min(a, b)


def _most(a, b):
    return F.greatest(a, b) if isinstance(a, Column) or isinstance(b, Column) else max(a, b)


def _root(v):
    return F.sqrt(v) if isinstance(v, Column) else math.sqrt(v)


def _num(v):
    return v.cast("double") if isinstance(v, Column) else v


def least_partner(p: Predicate, n):
    """Least size of a partner of a set of n elements (sets), or of the longer text (edit)."""
    t = p.threshold
    if p.measure == "jaccard":
        return _ceil(_num(n) * t)
    if p.measure == "dice":
        return _ceil(_num(n) * (t / (2 - t)))
    if p.measure == "cosine":
        return _ceil(_num(n) * (t * t))
    if p.measure == "containment":
        return _ceil(_num(n) * t)
    if p.measure == "overlap":
        return F.lit(int(t)).cast("long") if isinstance(n, Column) else int(t)
    return F.lit(1).cast("long") if isinstance(n, Column) else 1


def length_ok(p: Predicate, nx, ny):
    """Whether sizes (sets) or lengths (edit) allow a match."""
    if p.measure == "edit":
        return F.abs(nx - ny) <= p.bound if isinstance(nx, Column) else abs(nx - ny) <= p.bound
    if p.measure == "exact":
        return F.lit(True) if isinstance(nx, Column) else True
    if p.measure == "containment":
        return ny >= least_partner(p, nx)
    a, b = ny >= least_partner(p, nx), nx >= least_partner(p, ny)
    return a & b if isinstance(a, Column) else a and b


def min_overlap(p: Predicate, nx, ny):
    """Least number of shared elements; for edit nx and ny are text lengths, and grams counted."""
    t = p.threshold
    if p.measure == "jaccard":
        return _ceil(_num(nx + ny) * (t / (1 + t)))
    if p.measure == "dice":
        return _ceil(_num(nx + ny) * (t / 2))
    if p.measure == "cosine":
        return _ceil(_root(_num(nx) * _num(ny)) * t)
    if p.measure == "containment":
        return _ceil(_num(nx) * t)
    if p.measure == "overlap_coefficient":
        return _ceil(_num(_least(nx, ny)) * t)
    if p.measure == "overlap":
        return F.lit(int(t)).cast("long") if isinstance(nx, Column) else int(t)
    return _most(nx, ny) - p.q + 1 - p.q * p.bound


def prefix_len(p: Predicate, n, contained: bool = True):
    """How many of n ordered elements go into the index. contained: False for the containing
    side of a containment predicate, which is indexed whole. For edit, n counts grams."""
    if p.measure == "edit":
        return _least(n, F.lit(p.q * p.bound + 1).cast("long") if isinstance(n, Column) else p.q * p.bound + 1)
    if p.measure in ("exact", "overlap_coefficient") or (p.measure == "containment" and not contained):
        return n
    return _most(n - least_partner(p, n) + 1, F.lit(0).cast("long") if isinstance(n, Column) else 0)


def position_ok(p: Predicate, nx, ny, i, j):
    """Whether enough elements can follow the first shared one, at i and j (from 0)."""
    left = _least(nx - i - 1, ny - j - 1) + 1
    return left >= min_overlap(p, nx, ny)


def is_short(p: Predicate, grams):
    """Too few grams for the prefix argument: such texts are found by their length."""
    return grams <= p.q * p.bound


#: 64-bit words of a set's parity sketch.
SKETCH_WORDS = 4


def sketch(elements: Column, words: int = SKETCH_WORDS) -> Column:
    """A set's parity sketch, as an array of 64-bit words: each element flips the one bit that
    its hash names."""
    bits = F.transform(elements, lambda x: F.pmod(F.xxhash64(x), F.lit(64 * words)))
    flip = lambda k: F.aggregate(bits, F.lit(0).cast("long"), lambda acc, b: acc.bitwiseXOR(F.when(F.floor(b / 64) == k, F.call_function("shiftleft", F.lit(1).cast("long"), (b % 64).cast("int"))).otherwise(F.lit(0).cast("long"))))
    return F.array(*(flip(k) for k in range(words)))


def sketch_words(w: Column, words: int = SKETCH_WORDS) -> list[Column]:
    return [w[k] for k in range(words)]


def sketch_ok(p: Predicate, nx: Column, ny: Column, x: list[Column], y: list[Column]) -> Column:
    """Whether two sets' sketches allow the overlap that p needs: an element of one set alone flips
    one bit, so the sketches differ in no more bits than the sets do in elements."""
    differ = F.lit(0)
    for a, b in zip(x, y, strict=True):
        differ = differ + F.bit_count(a.bitwiseXOR(b))
    return differ <= nx + ny - 2 * min_overlap(p, nx, ny)


#: Bins of a text's character counts, and the most that one counts (four bits each of a 64-bit word).
CHAR_BINS, CHAR_MOST = 15, 15


def char_counts(c: Column) -> Column:
    """How many characters of a text fall into each bin, as one 64-bit word."""
    place = lambda x: (F.pmod(F.xxhash64(x), F.lit(CHAR_BINS)) * 4).cast("int")
    shift = lambda way, a, x: F.call_function(way, a, place(x))
    full = lambda acc, x: shift("shiftrightunsigned", acc, x).bitwiseAND(F.lit(CHAR_MOST).cast("long")) == CHAR_MOST
    one = F.lit(1).cast("long")
    return F.aggregate(F.split(c, ""), F.lit(0).cast("long"), lambda acc, x: F.when((x == "") | full(acc, x), acc).otherwise(acc + shift("shiftleft", one, x)))


def chars_ok(p: Predicate, x: Column, y: Column) -> Column:
    """Whether the character counts of two texts allow the edit distance: an edit takes away one
    character and adds one at most, and bins or ceilings only bring counts nearer."""
    differ = F.lit(0).cast("long")
    for k in range(CHAR_BINS):
        a, b = (F.shiftrightunsigned(w, 4 * k).bitwiseAND(F.lit(CHAR_MOST).cast("long")) for w in (x, y))
        differ = differ + F.abs(a - b)
    return differ <= 2 * p.bound


def edits_to_destroy(starts: Column, q: int) -> Column:
    """The fewest edits that touch a gram at each of the ascending starts: an edit at a gram's last
    character also touches the grams that start up to there."""
    none = F.struct(F.lit(0).alias("edits"), F.lit(0).alias("reach"))
    hit = lambda at, x: F.struct((at["edits"] + 1).alias("edits"), (x + (q - 1)).cast("int").alias("reach"))
    return F.aggregate(starts, none, lambda at, x: F.when(x > at["reach"], hit(at, x)).otherwise(at), lambda at: at["edits"])


def tight_prefix_len(p: Predicate, grams: Column, text: Column) -> Column:
    """The edit predicate's prefix, no longer than needed: the first grams in order that no bound
    edits can all destroy. Of two matching texts the one whose prefix ends earlier in the order keeps a
    gram of it, which the other's prefix then has as well."""
    most = p.q * p.bound + 1
    starts = F.transform(F.slice(grams, 1, most), lambda g: F.call_function("instr", text, g))
    enough = lambda k: edits_to_destroy(F.array_sort(F.slice(starts, 1, k)), p.q) > p.bound
    return F.coalesce(F.get(F.filter(F.sequence(F.lit(p.bound + 1), F.lit(most)), enough), F.lit(0)), F.lit(most)).cast("long")


def hamming_floor(x, y, depth: int) -> int:
    """A lower bound on how many elements two ascending number arrays do not share: both are
    split at y's middle element, as far as depth goes, and the parts' sizes compared."""
    if depth == 0 or not len(x) or not len(y):
        return abs(len(x) - len(y))
    m = len(y) // 2
    a = int(np.searchsorted(x, y[m]))
    held = a < len(x) and x[a] == y[m]
    return hamming_floor(x[:a], y[:m], depth - 1) + (0 if held else 1) + hamming_floor(x[a + held :], y[m + 1 :], depth - 1)


def suffix_ok(p: Predicate, x, y, depth: int) -> bool:
    """Whether the split sets x and y can share what p needs (numbers in any one order)."""
    return hamming_floor(x, y, depth) <= len(x) + len(y) - 2 * min_overlap(p, len(x), len(y))
