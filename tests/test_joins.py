"""Joins: every method against brute force, hand-made cases, plans and counters."""

import pytest
from pyspark.sql import functions as F

from rulejoin.functions.measures import holds
from rulejoin.operators.attribute_join import all_pairs, attribute_join, candidate_pairs, entry_join, set_prefix_join
from rulejoin.operators.chained import chained_candidates
from rulejoin.operators.clusters import canonical_record, clusters
from rulejoin.operators.counters import StageTimer, assert_same_pairs, candidate_precision, duplicates, enumerations, force, fused_counts, io_profile, pair_quality, speedup
from rulejoin.operators.explain import explain_pairs
from rulejoin.operators.fused import candidate_graph, fused_rule_join
from rulejoin.operators import kernel
from rulejoin.operators.kernel import kernel_candidates
from rulejoin.operators.prepare import Prepared, heavy_lists, index_rows, index_stats, prefix_indexes, prepare, settled, slot_numbers
from rulejoin.operators.verify import cross_rule_join, verify
from rulejoin.plans.planner import all_orders, choose_order, match, rule_join
from rulejoin.plans.rules import Predicate, Rule, RuleError, parse_rule
from rulejoin.sources import tables as S
from rulejoin.workloads import ATTRS, RULES, attrs


def pairs(df):
    return sorted((r["id_l"], r["id_r"]) for r in df.collect())


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.createDataFrame(attrs(spark, sf, "documents").toPandas()).persist()


EXPECTED = {"w1_and": 21, "w2_or": 157, "w3_mixed": 153, "w4_edit": 22, "w5_single": 151, "w6_or_edit": 153, "w7_fig": 23, "w8_two_by_two": 23}


@pytest.mark.parametrize("name", sorted(EXPECTED))
def test_methods_agree_with_brute_force(spark, docs, name):
    rule = RULES[name][3]
    truth = pairs(cross_rule_join(docs, rule))
    assert len(truth) == EXPECTED[name]
    every = ({"strategy": "shuffle"}, {"method": "kernel"}, {"strategy": "broadcast"}, {"method": "chained"})
    for options in every if name in ("w1_and", "w3_mixed", "w4_edit") else every[:2]:
        got = pairs(match(docs, rule, **options))
        assert got == truth, options


@pytest.mark.parametrize("name,many", [("w9_part", 24), ("w10_customer", 255), ("w11_pages", 13)])
def test_other_tables(spark, sf, name, many):
    left, _, _, rule = RULES[name]
    df = attrs(spark, sf, left)
    assert pairs(match(df, rule)) == pairs(cross_rule_join(df, rule))
    assert match(df, rule).count() == many


@pytest.mark.parametrize("name,many", [("w12a_title", 77), ("w12b_names", 200), ("w12c_benchmark", 3)])
def test_two_inputs(spark, sf, name, many):
    left, right, mapping, rule = RULES[name]
    a, b = attrs(spark, sf, left), attrs(spark, sf, right)
    for strategy in ("broadcast", "shuffle"):
        assert match(a, rule, b, mapping=mapping, strategy=strategy).count() == many
    if name != "w12c_benchmark":
        assert match(a, rule, b, mapping=mapping, method="chained").count() == many


def test_two_inputs_equal_self_join(docs):
    rule = RULES["w4_edit"][3]
    both = match(docs, rule, docs).where("id_l < id_r")
    assert pairs(both) == pairs(match(docs, rule))


def test_orders_do_not_change_matches(docs):
    for name in ("w4_edit", "w6_or_edit"):
        rule = RULES[name][3]
        truth = pairs(match(docs, rule))
        for other in all_orders(rule):
            assert pairs(match(docs, other, strategy="broadcast")) == truth, str(other)
    left = prepare(docs, RULES["w6_or_edit"][3], heavy=heavy_lists(docs, RULES["w6_or_edit"][3]))
    assert {p for p in choose_order(left, RULES["w6_or_edit"][3]).predicates} == set(RULES["w6_or_edit"][3].predicates)


def test_no_pair_twice_and_ids_ascend(docs):
    for name in ("w2_or", "w3_mixed"):
        got = pairs(match(docs, RULES[name][3]))
        assert len(got) == len(set(got)) and all(a < b for a, b in got)


def test_switches_do_not_change_matches(docs):
    rule = RULES["w3_mixed"][3]
    left = prepare(docs, rule, heavy=heavy_lists(docs, rule))
    truth = pairs(match(docs, rule))
    for options in ({"prune_or": False}, {"prune_and": False}, {"filters": frozenset()}, {"broadcast_values": True}):
        assert pairs(fused_rule_join(left, rule, **options)) == truth


def test_empty_first_predicate_empties_the_clause(spark):
    df = spark.createDataFrame([(i, f"only{i}", "same words here") for i in range(6)], "id long, a string, b string")
    rule = parse_rule("jaccard(a) >= 0.5 and jaccard(b) >= 0.5")
    left = prepare(df, rule, order="exact")
    assert chained_candidates(left, rule).count() == 0
    assert kernel_candidates(left, rule).where("id_l is not null").count() == 0
    assert kernel_candidates(left, rule, empty_restart=True).where("id_l is not null").count() == 15
    assert match(df, rule).count() == 0


def test_missing_and_short_values(spark):
    rows = [(1, None, None), (2, None, None), (3, "", ""), (4, " .,", "ab"), (5, "x y", "b"), (6, "x y", "ab"), (7, None, "")]
    df = spark.createDataFrame(rows, "id long, t string, k string")
    for text in ("jaccard(t) >= 0.5", "edit(k) <= 1", "edit(k) <= 2", "exact(k)", "jaccard(t) >= 0.5 or edit(k) <= 1"):
        rule = parse_rule(text)
        truth = pairs(cross_rule_join(df, rule))
        assert pairs(match(df, rule, strategy="shuffle")) == truth, text
        if "exact" not in text:
            assert pairs(match(df, rule, method="kernel")) == truth, text
    assert pairs(match(df, parse_rule("jaccard(t) >= 0.5"))) == [(5, 6)]
    assert match(df.where("id < 0"), parse_rule("jaccard(t) >= 0.5")).count() == 0


def test_thresholds_are_met_exactly(spark):
    ten, nine = " ".join(f"w{i}" for i in range(10)), " ".join(f"w{i}" for i in range(9))
    big, small = " ".join(f"v{i}" for i in range(180)), " ".join(f"v{i}" for i in range(99))
    df = spark.createDataFrame([(1, ten), (2, nine), (3, big), (4, small)], "id long, t string")
    assert pairs(match(df, parse_rule("jaccard(t) >= 0.9"))) == [(1, 2)]
    assert pairs(match(df, parse_rule("jaccard(t) > 0.9"))) == []
    assert (3, 4) in pairs(match(df, parse_rule("jaccard(t) >= 0.55")))


def test_unicode_edit_distance(spark):
    df = spark.createDataFrame([(1, "café"), (2, "cafe"), (3, "cafes")], "id long, k string")
    assert pairs(match(df, parse_rule("edit(k) <= 1"))) == [(1, 2), (2, 3)]


def test_trace_of_one_pair(spark):
    rows = [(1, "a b c", "p q", "one two", "x y z", "m n"), (2, "c d e", "p q", "one two", "x y z", "m n"), (3, "a b c", "u v", "one two", "i j", "k l")]
    df = spark.createDataFrame(rows, "id long, c1 string, c2 string, c3 string, c4 string, c5 string")
    rule = parse_rule(" and ".join(f"jaccard(c{i}) >= 0.8" for i in (1, 2, 3)) + " or " + " and ".join(f"jaccard(c{i}) >= 0.8" for i in (4, 5)))
    left = prepare(df, rule, order="none")
    few = spark.createDataFrame([(1, 2), (1, 3)], "id_l long, id_r long")
    got = {(r["id_l"], r["id_r"]): [r[f"p{k}"] for k in range(1, 6)] for r in explain_pairs(few, left, rule).collect()}
    assert got[1, 2] == ["failed", "skipped", "skipped", "passed", "passed"]
    assert got[1, 3] == ["passed", "failed", "skipped", "failed", "skipped"]
    turned = Rule(rule.clauses[::-1])
    got = explain_pairs(few.where("id_r = 2"), prepare(df, turned, order="none"), turned).first()
    assert [got[f"p{k}"] for k in range(1, 6)] == ["passed", "passed", "skipped", "skipped", "skipped"]


def test_late_and_canonical_and_entry_forms(spark, docs):
    p = Predicate("headline", "jaccard", 0.8)
    assert_same_pairs(attribute_join(docs, p, dedup="late"), attribute_join(docs, p))
    left = prepare(docs, Rule.single(p), order="exact")
    every = candidate_pairs(left, None, p, dedup="late", filters=frozenset({"length"}))
    assert pairs(entry_join(left, p)) == pairs(every)
    row = duplicates(left, p).first()
    assert row["emitted"] - row["pairs"] == row["duplicates"] > 0
    twins = spark.createDataFrame([(1, "a b c d e f g h i j"), (2, "a b c d e f g h i j")], "id long, headline string")
    own = prepare(twins, Rule.single(p), order="exact")
    assert candidate_pairs(own, None, p, dedup="none").count() > candidate_pairs(own, None, p).count() == 1


def test_comparisons(docs):
    for name in ("w1_and", "w2_or", "w3_mixed", "w4_edit"):
        rule = RULES[name][3]
        left = prepare(docs, rule, order="exact").df.persist()
        left = Prepared(left, slot_numbers(rule))
        counts = fused_counts(left, rule).first()
        assert counts["probes"] <= enumerations(left, rule).first()[0]
        assert EXPECTED[name] <= counts["candidates"]
        assert 0 < candidate_precision(EXPECTED[name], counts["candidates"]) <= 1
        free = fused_counts(left, rule, prune_or=False, prune_and=False).first()
        assert counts["probes"] <= free["probes"]


def test_plans(docs):
    rule = RULES["w1_and"][3]
    left = prepare(docs, rule, heavy=heavy_lists(docs, rule))
    fused, chained = io_profile(fused_rule_join(left, rule, strategy="shuffle")), io_profile(match(docs, rule, method="chained", strategy="shuffle"))
    assert fused["CartesianProduct"] == fused["BroadcastNestedLoopJoin"] == 0
    assert fused["Exchange"] < chained["Exchange"]
    sent = io_profile(fused_rule_join(left, rule, strategy="broadcast"))
    assert sent["BroadcastHashJoin"] >= 1 and sent["CartesianProduct"] == 0


def test_index_tables(docs):
    rule = parse_rule("jaccard(headline) >= 0.9 and jaccard(body) >= 0.8 or jaccard(headline) >= 0.7")
    left = prepare(docs, rule, order="none")
    index = prefix_indexes(left, rule)
    assert index.select("pred").distinct().count() == 2
    row = index_stats(index_rows(left, rule.predicates[0])).first()
    assert row["rows"] >= row["entries"] >= 1 and row["largest"] >= 1


def test_salting_splits_a_hot_key(spark, monkeypatch):
    import rulejoin.operators.attribute_join as J

    df = spark.createDataFrame([(i, "one headline for all") for i in range(60)], "id long, t string")
    rule = parse_rule("jaccard(t) >= 0.8")
    left = prepare(df, rule, order="none")
    rows = index_rows(left, rule.predicates[0])
    a, b = J.salted(rows, rows, most=10)
    assert a.groupBy("key", "cell_l", "cell_r").count().agg(F.max("count")).first()[0] < 30
    monkeypatch.setattr(J.salted, "__defaults__", (10,))
    assert pairs(match(df, rule, strategy="shuffle")) == [(i, j) for i in range(60) for j in range(i + 1, 60)]


def test_sweep_is_monotone(docs):
    counts = [attribute_join(docs, Predicate("body", "jaccard", t)).count() for t in (0.5, 0.7, 0.9, 1.0)]
    assert counts == sorted(counts, reverse=True)


def test_graph_clusters_and_records(spark, docs):
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 4), (8, 9), (5, 5), (None, 3)], "id_l long, id_r long")
    got = {r["id"]: r["cluster"] for r in clusters(edges).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 1, 8: 8, 9: 8, 5: 5}
    chain = spark.createDataFrame([(i, i + 1) for i in range(64)], "id_l long, id_r long")
    assert clusters(chain).select("cluster").distinct().count() == 1
    assert clusters(edges.where("id_l > 100")).count() == 0
    graph = {r["id"]: r["neighbours"] for r in candidate_graph(edges.where("id_l < 4")).collect()}
    assert graph[2] == [1, 3]
    df = spark.createDataFrame([(1, 5), (2, 9), (7, 1)], "id long, v long")
    best = canonical_record(clusters(edges), df, F.col("v")).select("id", "cluster", "members").collect()
    assert sorted(map(tuple, best)) == [(2, 1, 2), (7, 7, 1)]


def test_small_measures(spark):
    a = spark.createDataFrame([(1, 2), (3, 4)], "id_l long, id_r long")
    b = spark.createDataFrame([(1, 2), (5, 6)], "id_l long, id_r long")
    assert tuple(pair_quality(a, b).first()) == (0.5, 0.5, 0.5)
    with pytest.raises(AssertionError):
        assert_same_pairs(a, b)
    timer = StageTimer()
    with timer.stage("join"):
        force(a)
    assert timer.total > 0 and speedup(2.0, 1.0) == 2.0


def test_transform_helper_and_residuals(spark):
    df = spark.createDataFrame([(1, "a b c", 1.0), (2, "a b c", 2.0), (3, "a b c", 9.0)], "id long, t string, v double")
    assert pairs(df.transform(rule_join(parse_rule("jaccard(t) >= 0.9 and absdiff(v) <= 1")))) == [(1, 2)]
    assert pairs(df.transform(rule_join(parse_rule("jaccard(t) >= 0.9 and not absdiff(v) <= 1")))) == [(1, 3), (2, 3)]


def test_rule_catalogue(spark, tmp_path):
    rules = {k: v[3] for k, v in RULES.items()}
    S.save_rules(spark, rules, str(tmp_path / "rules"))
    assert S.load_rules(spark, str(tmp_path / "rules")) == rules
    assert set(ATTRS) >= {"documents", "pages"}


def test_entry_form_takes_large_entries(docs):
    p = Predicate("headline", "jaccard", 0.8)
    left = prepare(docs, Rule.single(p), order="exact")
    want = pairs(candidate_pairs(left, None, p, dedup="late", filters=frozenset({"length"})))
    assert pairs(entry_join(left, p, largest=1)) == want == pairs(entry_join(left, p, largest=3))


def test_word_order_loses_no_pair(spark):
    """Equal sets in another order, for each attribute join, in one input and between two."""
    words = "one two three four five six seven eight nine ten".split()
    rows = [(1, " ".join(words)), (2, " ".join(reversed(words))), (3, " ".join(words[5:] + words[:5])), (4, "quite something else")]
    df = spark.createDataFrame(rows, "id long, t string")
    want = [(1, 2), (1, 3), (2, 3)]
    for measure in ("jaccard", "dice", "cosine", "containment", "overlap_coefficient"):
        p = Predicate("t", measure, 0.9)
        for dedup in ("canonical", "late"):
            assert pairs(attribute_join(df, p, dedup=dedup)) == want, measure
            assert pairs(set_prefix_join(df, p, dedup=dedup).distinct()) == want, measure
        both = pairs(attribute_join(df, p, df))
        assert [x for x in both if x[0] < x[1]] == want and (2, 1) in both
        assert pairs(match(df, Rule.single(p))) == want and pairs(match(df, Rule.single(p), method="kernel")) == want


def test_random_sets_against_brute_force(spark):
    import random

    rng = random.Random(12)
    rows = [(i, " ".join(rng.sample("abcdefghijkl", rng.randint(1, 9))), rng.choice("xyz")) for i in range(90)]
    df = spark.createDataFrame(rows, "id long, t string, s string")
    other = df.where("id % 3 = 0")
    for text in ("jaccard(t) >= 0.6", "containment(t) >= 0.8", "dice(t) >= 0.7 and exact(s)", "overlap(t) >= 4", "edit(t) <= 3 and exact(s)", "jaccard(t) >= 0.8 and containment(t) >= 0.9 or cosine(t) >= 0.85"):
        rule = parse_rule(text)
        truth = pairs(cross_rule_join(df, rule))
        assert pairs(match(df, rule)) == truth, text
        assert pairs(match(df, rule, collapse=False, anchors="first")) == truth, text
        assert pairs(match(df, rule, other)) == pairs(cross_rule_join(df, rule, other)), text
        if "exact" not in text:
            assert pairs(match(df, rule, method="kernel")) == truth, text
            assert pairs(match(df, rule, other, method="kernel")) == pairs(cross_rule_join(df, rule, other)), text


def test_residual_only_clauses(spark):
    df = spark.createDataFrame([(1, 1.0), (2, 1.4), (3, 9.0)], "id long, x double")
    for method in ("fused", "chained"):
        assert pairs(match(df, parse_rule("absdiff(x) <= 0.5"), allow_cartesian=True, method=method)) == [(1, 2)]
    with pytest.raises(RuleError):
        match(df, parse_rule("absdiff(x) <= 0.5"))
    with pytest.raises(ValueError):
        all_pairs(prepare(df, parse_rule("absdiff(x) <= 0.5")), None, most_rows=2)


def test_key_hot_on_one_side(spark):
    import rulejoin.operators.attribute_join as J

    left = spark.range(200).select(F.lit(7).cast("long").alias("key"), F.col("id"))
    right = spark.createDataFrame([(7, 1000), (8, 1001)], "key long, id long")
    for a, b, hot in ((left, right, 0), (right, left, 1)):
        a, b = J.salted(a, b, most=10)
        assert (a, b)[hot].groupBy("key", "cell_l", "cell_r").count().agg(F.max("count")).first()[0] < 40
        assert a.join(b.withColumnRenamed("id", "other"), ["key", "cell_l", "cell_r"]).count() == 200


def test_sketches_never_drop_a_match(docs):
    p = Predicate("body", "jaccard", 0.6)
    left = prepare(docs, Rule.single(p))
    plain = candidate_pairs(left, None, p)
    fewer = candidate_pairs(left, None, p, filters=frozenset({"length", "position", "sketch"}))
    assert pairs(verify(plain, left, Rule.single(p))) == pairs(verify(fewer, left, Rule.single(p)))
    assert fewer.count() <= plain.count()


def test_settled_tables_go(spark):
    from rulejoin.storage import discard, settle

    table = settle(spark.range(5), "five")
    assert table.count() == 5
    discard(table)
    with pytest.raises(Exception):
        spark.read.parquet(table._settled_at)


def test_extra_filters_change_no_match(spark, sf, docs):
    p = Predicate("key", "edit", 2)
    left = prepare(docs, Rule.single(p), heavy=heavy_lists(docs, Rule.single(p)))
    plain = candidate_pairs(left, None, p)
    want = pairs(verify(plain, left, Rule.single(p)))
    for more in ({"mismatch"}, {"chars"}, {"mismatch", "chars"}):
        fewer = candidate_pairs(left, None, p, filters=frozenset({"length", "position", *more}))
        assert pairs(verify(fewer, left, Rule.single(p))) == want
        assert fewer.count() <= plain.count()
    count = lambda **o: index_rows(left, p, **o).count()
    assert count(tight=True) < count()
    rule = RULES["w2_or"][3]
    own = prepare(docs, rule, heavy=heavy_lists(docs, rule))
    found = lambda depth: {(r["id_l"], r["id_r"]) for r in kernel_candidates(own, rule, suffix=depth).where("id_l is not null").collect()}
    loose, tight = found(0), found(4)
    assert tight <= loose and len(tight) >= EXPECTED["w2_or"]
    assert pairs(match(docs, rule, method="kernel", suffix=4)) == pairs(match(docs, rule))


def test_kernel_in_ranges_gives_the_same(docs):
    few = docs.where("id < 200").coalesce(1)
    rule = parse_rule("jaccard(headline) >= 0.9 or containment(headline) >= 0.8")
    left = settled(prepare(few, rule, order="none"))
    total = lambda most: tuple(kernel_candidates(left, rule, most_bytes=most).agg(F.sum("probes"), F.sum("pruned_or"), F.sum("pruned_and"), F.count("id_l")).first())
    size = kernel._index_bytes(left, list(dict.fromkeys(rule.predicates)), 0)
    assert total(size) == total(size - 1) and total(size)[3] > 0
    with pytest.raises(ValueError):
        kernel_candidates(left, rule, most_bytes=1, empty_restart=True)


def test_exact_orders_of_many_attributes_share_one_table(docs):
    rule = RULES["w3_mixed"][3]
    left = prepare(docs, rule, order="exact")
    files = left.df.inputFiles()
    assert len({f.rsplit("/", 2)[-2] for f in files}) == 1 and "elements-" in files[0]
    assert left.df._jdf.queryExecution().analyzed().toString().count("Relation [") <= 1 + 3 * len(left.slots)


def test_graph_computes_its_pairs_once(docs):
    found = match(docs, RULES["w1_and"][3])
    reads = lambda df: df._jdf.queryExecution().optimizedPlan().toString().count("Relation [")
    assert reads(candidate_graph(found)) == reads(found)


def test_containment_hashes_the_contained_set(spark):
    df = spark.createDataFrame([(["a", "b"], ["b", "a", "c", "d"]), (["a", "b", "c"], ["a"])], "x array<string>, y array<string>")
    out = df.select(holds(Predicate("x", "containment", 0.8), F.col("x"), F.col("y")).alias("ok"))
    assert [r["ok"] for r in out.collect()] == [True, False]
    assert "array_intersect(y" in out._jdf.queryExecution().analyzed().toString()
