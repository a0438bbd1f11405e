"""Property: no filter dismisses a pair that meets the predicate."""

import math
import random
from fractions import Fraction

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from rulejoin.functions.filters import char_counts, chars_ok, edits_to_destroy, hamming_floor, is_short, least_partner, length_ok, min_overlap, position_ok, prefix_len, suffix_ok, tight_prefix_len
from rulejoin.plans.rules import Predicate

TIMES = [0.3, 0.5, 0.55, 0.6, 0.7, 0.8, 0.9, 1.0]


def sim(measure, x, y):
    o = len(set(x) & set(y))
    return {
        "jaccard": lambda: o / (len(x) + len(y) - o),
        "dice": lambda: 2 * o / (len(x) + len(y)),
        "cosine": lambda: o / math.sqrt(len(x) * len(y)),
        "overlap": lambda: o,
        "containment": lambda: o / len(x),
        "overlap_coefficient": lambda: o / min(len(x), len(y)),
    }[measure]()


@settings(max_examples=400, deadline=None)
@given(st.sets(st.integers(0, 30), min_size=1), st.sets(st.integers(0, 30), min_size=1), st.sampled_from(TIMES), st.sampled_from(["jaccard", "dice", "cosine", "containment", "overlap_coefficient"]))
def test_set_filters_are_lossless(a, b, t, measure):
    p = Predicate("a", measure, t)
    x, y = sorted(a), sorted(b)
    if sim(measure, x, y) < t:
        return
    assert length_ok(p, len(x), len(y))
    px, py = x[: prefix_len(p, len(x))], y[: prefix_len(p, len(y), contained=False)]
    shared = [e for e in px if e in py]
    assert shared
    assert len(a & b) >= min_overlap(p, len(x), len(y))
    assert position_ok(p, len(x), len(y), px.index(shared[0]), py.index(shared[0]))


@settings(max_examples=200, deadline=None)
@given(st.sets(st.integers(0, 20), min_size=1), st.sets(st.integers(0, 20), min_size=1), st.integers(1, 6))
def test_overlap_count_is_lossless(a, b, c):
    p = Predicate("a", "overlap", c)
    x, y = sorted(a), sorted(b)
    if len(a & b) >= c:
        assert length_ok(p, len(x), len(y)) and set(x[: prefix_len(p, len(x))]) & set(y[: prefix_len(p, len(y))])


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, c in enumerate(a, 1):
        prev, row[0] = row[0], i
        for j, d in enumerate(b, 1):
            prev, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, prev + (c != d))
    return row[-1]


@pytest.mark.parametrize("q", [2, 3, 4])
@pytest.mark.parametrize("tau", [0, 1, 2, 3, 4])
def test_edit_filters_are_lossless(q, tau):
    rng = random.Random(q * 10 + tau)
    p = Predicate("a", "edit", tau, q=q)
    grams = lambda s: sorted({s[i : i + q] for i in range(len(s) - q + 1)})
    for _ in range(1500):
        a = "".join(rng.choice("abc") for _ in range(rng.randint(0, 30)))
        b = list(a)
        for _ in range(rng.randint(0, tau)):
            k = rng.randint(0, len(b))
            b[k : k + rng.randint(0, 1)] = rng.choice(["", "a", "b", "c"])
        b = "".join(b)
        if edit(a, b) > tau:
            continue
        assert length_ok(p, len(a), len(b))
        x, y = grams(a), grams(b)
        if not is_short(p, len(x)) and not is_short(p, len(y)):
            assert set(x[: prefix_len(p, len(x))]) & set(y[: prefix_len(p, len(y))])


def test_ceilings_are_exact():
    for hundredth in range(5, 101):
        t, exact = hundredth / 100, Fraction(hundredth, 100)
        for n in range(1, 400):
            assert least_partner(Predicate("a", "jaccard", t), n) == math.ceil(exact * n)
            assert least_partner(Predicate("a", "dice", t), n) == math.ceil(exact / (2 - exact) * n)
            assert least_partner(Predicate("a", "cosine", t), n) == math.ceil(exact * exact * n)
            assert min_overlap(Predicate("a", "jaccard", t), n, 77) == math.ceil(exact / (1 + exact) * (n + 77))
    assert least_partner(Predicate("a", "jaccard", 0.55), 100) == 55


@settings(max_examples=400, deadline=None)
@given(st.sets(st.integers(0, 40)), st.sets(st.integers(0, 40)), st.integers(0, 6), st.sampled_from(TIMES))
def test_suffix_filter_is_a_lower_bound(a, b, depth, t):
    x, y = np.array(sorted(a)), np.array(sorted(b))
    assert hamming_floor(x, y, depth) <= len(a ^ b)
    assert hamming_floor(x, y, 60) == len(a ^ b)
    if a and b and len(a & b) / len(a | b) >= t:
        assert suffix_ok(Predicate("a", "jaccard", t), x, y, depth)


@pytest.mark.parametrize("tau", [0, 1, 2, 4])
def test_extra_edit_filters_are_lossless(spark, tau):
    rng = random.Random(tau)
    p = Predicate("a", "edit", tau)
    rows = []
    for i in range(400):
        a = "".join(rng.choice("abcdé\u4e00😀") for _ in range(rng.randint(0, 40)))
        b = list(a if i % 4 else a * 3)
        for _ in range(rng.randint(0, tau + 1)):
            k = rng.randint(0, len(b))
            b[k : k + rng.randint(0, 1)] = rng.choice(["", "a", "é", "x"])
        rows.append((a, "".join(b)))
    df = spark.createDataFrame([*rows, ("", ""), ("aaaaaaaaaaaaaaaaaaaaaaaa", "aaaaaaaaaaaaaaaaaaaaaaaa")], "a string, b string")
    from pyspark.sql import functions as F

    from rulejoin.functions.elements import edit_grams

    df = df.withColumns({"ga": F.array_sort(edit_grams(F.col("a"), p.q)), "gb": F.array_sort(edit_grams(F.col("b"), p.q))})
    df = df.withColumns({"ka": tight_prefix_len(p, F.col("ga"), F.col("a")), "kb": tight_prefix_len(p, F.col("gb"), F.col("b"))})
    df = df.withColumn("chars", chars_ok(p, char_counts(F.col("a")), char_counts(F.col("b"))))
    shorter = near = apart = 0
    for r in df.collect():
        assert r["ka"] <= prefix_len(p, p.q * tau + 1)
        if edit(r["a"], r["b"]) > tau:
            apart += not r["chars"]
            continue
        near += 1
        assert r["chars"]
        if not is_short(p, len(r["ga"])) and not is_short(p, len(r["gb"])):
            assert set(r["ga"][: r["ka"]]) & set(r["gb"][: r["kb"]])
            shorter += r["ka"] < p.q * tau + 1
    assert near > 50 and apart > 50 and (shorter > 0 or tau == 0)
    got = spark.sql("SELECT array(1, 2, 5) AS s").select(edits_to_destroy(F.col("s"), 2).alias("n")).first()
    assert got["n"] == 2
