"""Pairs of groups: sets that many records share cost their pairs in the result only."""

import pytest
from pyspark.sql import functions as F

from rulejoin.operators import groups as G
from rulejoin.operators import attribute_join as A
from rulejoin.operators import cells as C
from rulejoin.operators.attribute_join import entry_join
from rulejoin.operators.prepare import prepare
from rulejoin.operators.verify import cross_rule_join
from rulejoin.plans import planner
from rulejoin.plans.planner import match
from rulejoin.plans.rules import Predicate, Rule, parse_rule
from rulejoin.streaming.match import stream_match


def pairs(df):
    return sorted((r["id_l"], r["id_r"]) for r in df.collect())


@pytest.fixture(scope="module")
def shared(spark):
    """40 records of one headline, of which few bodies are alike, and some others."""
    rows = [(i, "one headline for all" if i < 40 else f"headline number {i % 3}", " ".join(f"w{(i % 7) * 10 + k}" for k in range(9)) + f" x{i // 14}") for i in range(46)]
    return spark.createDataFrame([*rows, (46, "", "w1"), (47, None, "w1")], "id long, h string, b string")


def test_pairs_of_groups_expand_to_all_pairs(shared, monkeypatch):
    monkeypatch.setattr(G, "CHUNK", 8)
    p = Predicate("h", "jaccard", 0.9)
    left = prepare(shared, Rule.single(p), order="none")
    for propose in (None, lambda firsts: entry_join(firsts, p)):
        got = G.group_pairs(left, None, p, "shuffle", propose=propose)
        assert got.pairs.count() == 4  # one headline, and three of two records each
        assert pairs(got.expanded()) == pairs(cross_rule_join(shared, Rule.single(p)))


def test_or_rules_leave_no_pair_out_and_none_twice(shared):
    for text in ("jaccard(h) >= 0.9 or jaccard(b) >= 0.8", "jaccard(b) >= 0.8 and edit(h) <= 2 or jaccard(h) >= 0.9"):
        rule = parse_rule(text)
        truth = pairs(cross_rule_join(shared, rule))
        for options in ({"method": "chained"}, {"method": "chained", "dedup": "canonical", "semi": True}, {}, {"prune_or": False}):
            assert pairs(match(shared, rule, **options)) == truth, (text, options)


def test_small_left_side_is_sent(spark, shared):
    few = shared.where("id < 3")
    rule = parse_rule("containment(b) >= 0.8")
    got = match(few, rule, shared, strategy="shuffle")
    assert pairs(got) == pairs(cross_rule_join(few, rule, shared))


def test_stream_match_keeps_no_state(spark, shared, tmp_path):
    shared.where("id % 2 = 0").repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(shared.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    rule = parse_rule("jaccard(h) >= 0.9 and jaccard(b) >= 0.8")
    query = stream_match(stream, shared.where("id % 2 = 1"), rule, str(tmp_path / "out"))
    query.awaitTermination()
    assert not any(p["stateOperators"] for p in query.recentProgress)
    truth = pairs(cross_rule_join(shared.where("id % 2 = 0"), rule, shared.where("id % 2 = 1")))
    assert truth and pairs(spark.read.parquet(str(tmp_path / "out")).select(F.col("id_l"), F.col("id_r"))) == truth


def test_edit_pairs_of_copies_meet_once(spark, monkeypatch):
    names = ["Customer#000000012", "Customer#000000013", "Customer#000000345", "ab", None, ""]
    df = spark.createDataFrame([(i, names[i % 6]) for i in range(60)], "id long, k string")
    p = Predicate("k", "edit", 1)
    rows = lambda d: sorted(map(tuple, d.collect()))
    seen = []
    join = G.measured
    monkeypatch.setattr(G, "measured", lambda left, *a: seen.append(left.df.count()) or join(left, *a))
    assert rows(G.edit_pairs(df, p)) == rows(A.attribute_join(df, p))
    assert seen == [5]  # one record of each text
    few = df.where("id < 6")
    assert rows(G.edit_pairs(few, p)) == rows(A.attribute_join(few, p))


def test_records_alike_are_joined_as_one(spark, monkeypatch):
    names, brands, kinds = ["hot bolt", "bolt hot", "old ring", "", None], ["Brand#1", "Brand#12", "Brand#7", None], ["LARGE", "SMALL", None]
    rows = [(i, names[i % 5], brands[i % 4], kinds[i % 3]) for i in range(60)]
    df = spark.createDataFrame([(i + 60 * k, *r) for k in range(3) for i, *r in rows], "id long, n string, b string, t string")
    seen = []
    join = planner.fused_rule_join
    monkeypatch.setattr(planner, "fused_rule_join", lambda left, *a, **o: seen.append(left.df.count()) or join(left, *a, **o))
    rule = parse_rule("jaccard(n) >= 0.9 and edit(b) <= 1 and exact(t)")
    assert pairs(match(df, rule)) == pairs(cross_rule_join(df, rule))
    assert seen.pop() == 36  # of five names, both orders of the words are one set and two have none
    rule = parse_rule("jaccard(n) >= 0.9 and not edit(b) <= 1 or exact(t) and edit(b) <= 1")
    assert pairs(match(df, rule)) == pairs(cross_rule_join(df, rule))
    assert seen.pop() == 36
    few = df.where("id < 60")
    assert pairs(match(few, rule)) == pairs(cross_rule_join(few, rule))
    assert seen == [60]  # too few are alike
    rule = parse_rule("containment(n) >= 0.5")
    assert pairs(match(df, rule)) == pairs(cross_rule_join(df, rule))
    assert seen == [60, 180]


@pytest.mark.parametrize("text", ["jaccard(h) >= 0.9 or jaccard(b) >= 0.6", "jaccard(h) >= 0.9 and jaccard(b) >= 0.6", "jaccard(h) >= 0.9 and not jaccard(b) >= 0.6", "cosine(b) > 0.7 and edit(h) <= 3"])
def test_sets_tested_in_cells(shared, monkeypatch, text):
    rule = parse_rule(text)
    truth = pairs(cross_rule_join(shared, rule))
    monkeypatch.setattr(C, "FETCHED_ELEMENTS", 0)
    monkeypatch.setattr(C, "BLOCK_ELEMENTS", 64)
    seen = []
    cells = C._counted
    monkeypatch.setattr(C, "_counted", lambda *a: seen.append(1) or cells(*a))
    for options in ({}, {"method": "chained", "dedup": "canonical", "semi": True}):
        assert pairs(match(shared, rule, **options)) == truth, options
    assert truth and seen


def test_sets_of_a_hub_move_once_for_each_cell(spark, monkeypatch):
    """200 long sets of which each two are candidates: fetching would send each of them 199 times."""
    df = spark.createDataFrame([(i, " ".join(f"w{k}" for k in range(60)) + " " + " ".join(f"x{i % 50}y{k}" for k in range(3 + i % 2))) for i in range(200)], "id long, b string")
    p = Predicate("b", "jaccard", 0.9)
    left = prepare(df, Rule.single(p), order="none")
    every = A.all_pairs(left, None)
    monkeypatch.setattr(C, "FETCHED_ELEMENTS", 1000)
    monkeypatch.setattr(C, "AT_ONCE", 500)
    moved = []
    join = C.maybe_broadcast
    monkeypatch.setattr(C, "maybe_broadcast", lambda d, n: moved.append(d.count()) or join(d, n))
    assert pairs(C.satisfying(every, left, None, [p])) == pairs(cross_rule_join(df, Rule.single(p)))
    assert moved[-1] <= 200 * C.LEAST_BLOCKS  # records and cells


def test_runs_of_shared_elements_are_met_once_and_keep_no_prefix(spark):
    df = spark.createDataFrame([(i, " ".join(f"w{k:03}" for k in range(80) if k % 17 != i)) for i in range(6)], "id long, b string")
    p = Predicate("b", "jaccard", 0.5)
    left = prepare(df, Rule.single(p), order="none")
    index = A.index_rows(left, p, previous=True)
    assert "prefix" not in index.columns
    met = {d: A.index_join(A.index_rows(left, p, previous=d == "runs"), A.index_rows(left, p, previous=d == "runs"), p, "shuffle", d, True, A.ALL_FILTERS).count() for d in ("none", "runs")}
    assert met["runs"] < met["none"] / 4
    assert pairs(A.candidate_pairs(left, None, p, dedup="runs")) == pairs(cross_rule_join(df, Rule.single(p)))


def test_kernel_indexes_leave_the_driver_room():
    from rulejoin.operators import kernel

    assert kernel.KERNEL_BYTES * kernel.PEAK < 400 << 20  # of 750 MB beside the JVM's heap
