"""SQL functions, user functions, sources, trees and streams."""

import pytest
from pyspark.sql import functions as F

from rulejoin.functions import elements as E
from rulejoin.functions.ordering import frequency_sketches
from rulejoin.functions.sql import register
from rulejoin.functions.udf import register_probe, token_profile, weighted_edit
from rulejoin.operators.counters import pair_quality
from rulejoin.plans.planner import match
from rulejoin.plans.rules import Predicate, parse_rule
from rulejoin.plans.tree_rules import FEATURES, rule_from_forest, rule_from_tree, train_tree
from rulejoin.sources import tables as S
from rulejoin.streaming.match import GrowingIndex


def test_elements(spark):
    df = spark.createDataFrame([("Ab b, ab-C9 é", "x; y;;x ", ["q", None, "q"]), (None, None, None), ("", "", [])], "t string, i string, a array<string>")
    got = df.select(E.words(F.col("t")).alias("w"), E.ngrams(F.col("t"), 3).alias("g"), E.items(F.col("i"), ";").alias("i"), E.as_is(F.col("a")).alias("a"), E.whole(F.col("t")).alias("o")).collect()
    assert got[0]["w"] == ["ab", "b", "c9", "é"] and got[0]["i"] == ["x", "y"] and got[0]["a"] == ["q"] and got[0]["g"][:2] == ["Ab ", "b b"]
    assert got[1]["w"] is None and got[1]["o"] is None and got[2]["w"] == [] and got[2]["g"] == []
    assert df.select(E.normalise(F.col("t"), ascii=True).alias("n")).first()["n"] == "ab b ab c9"


def test_sql_functions(spark):
    register(spark)
    row = spark.sql("SELECT set_jaccard(array('a','b'), array('b','c')) j, set_dice(array('a','b'), array('b','c')) d, size(prefix_of(array('a','b','c','d','e'), 0.8D)) p, size(word_set('A a b')) w").first()
    assert (round(row["j"], 4), row["d"], row["p"], row["w"]) == (0.3333, 0.5, 2, 2)


def test_user_functions(spark):
    df = spark.createDataFrame([(1, "kitten", "sitting"), (2, "a", None), (3, "abc", "abc")], "id long, a string, b string")
    assert [r[0] for r in df.orderBy("id").select(weighted_edit(replace=2.0)("a", "b")).collect()] == [5.0, None, 0.0]
    assert [r[0] for r in df.where("id = 1").select(weighted_edit(most=2)("a", "b")).collect()] == [None]
    assert df.groupBy().agg(token_profile()("a").alias("m")).first()["m"] == 1.0
    register_probe(spark, "rule_probe", df, Predicate("a", "jaccard", 0.5))
    assert [tuple(r) for r in spark.sql("SELECT * FROM rule_probe('abc kitten')").collect()] == [(1, 1), (3, 1)]


def test_sources(spark, sf, tmp_path):
    part = S.load(spark, sf, "part").select("p_partkey", "p_name")
    for fmt in ("csv", "json", "orc", "parquet"):
        part.write.format(fmt).save(str(tmp_path / fmt))
        assert S.read(spark, fmt, str(tmp_path / fmt), part.schema).count() == part.count()


def test_tree_rule_predicts_as_the_tree(spark, sf):
    model, rows = train_tree(spark, sf)
    rule = rule_from_tree(model, FEATURES)
    docs = S.doc_attrs(S.load(spark, sf, "documents")).join(S.load(spark, sf, "labels").select(F.col("doc_id").alias("id")), "id", "left_semi")
    labels = rows.groupBy("label").count().collect()
    assert {r["label"] for r in labels} == {0.0, 1.0}  # both, and not by a threshold on a feature
    found = model.transform(rows)
    quality = pair_quality(found.where("prediction = 1"), rows.where("label = 1")).first()
    assert quality["recall"] >= 0.9 and quality["precision"] >= 0.7
    said = {(r["id_l"], r["id_r"]) for r in model.transform(rows).where("prediction = 1").collect()}
    got = {(r["id_l"], r["id_r"]) for r in match(docs, rule, allow_cartesian=False).collect()}
    assert said <= got and all(p in got for p in said)
    from pyspark.ml.classification import RandomForestClassifier

    forest = RandomForestClassifier(numTrees=3, maxDepth=2, seed=1).fit(rows)
    some, most = rule_from_forest(forest, FEATURES, "any"), rule_from_forest(forest, FEATURES, "majority")
    assert some.clauses and most.clauses


def test_growing_index_equals_one_batch(spark, sf, tmp_path):
    docs = S.doc_attrs(S.load(spark, sf, "documents"))
    rule = parse_rule("jaccard(headline) >= 0.9 and jaccard(body) >= 0.8")
    index = GrowingIndex(spark, str(tmp_path / "index"), rule)
    found = set()
    for k in range(2):
        batch = docs.where(F.pmod(F.col("id") * 7, F.lit(2)) == k)
        for _ in range(2):  # a repeated batch changes nothing
            found |= {(r["id_l"], r["id_r"]) for r in index.match(batch, k).collect()}
            index.add(batch, k)
    assert found == {(r["id_l"], r["id_r"]) for r in match(docs, rule).collect()}


def test_registry_without_a_session():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["s_tumbling", "s_state", "s_incremental_match"])
def test_streams_run(spark, sf, name):
    import __spark_entry__ as entry

    assert entry.queries()[name](spark, sf).count() > 0


def test_edge_words_and_keys_of_cut_texts_are_those_of_whole_ones(spark):
    odd = [None, "", "   ", "a", "ΑΣ " * 300, "x'Σ " * 200, "word " * 29, "word " * 30, " ".join(f"w{i}" for i in range(1000)), "." * 479 + "a b", "-" * 1000, "-" * 1000 + "key word here"]
    odd += ["Ab" + "-" * 1000 + "cd", "Kİİ" * 400, "𝒜b " * 400, "é" * 481, "a" * 10000, " " * 480 + "aaaa " * 100, "ab " * 7 + "-" * 470 + "tail end of key", "abc " * 6 + "-" * 600 + "zz"]
    docs = spark.createDataFrame(list(enumerate(odd)), "doc_id long, text string")
    ws = F.filter(F.split(F.lower("text"), E.NO_WORD), lambda x: x != "")
    last = F.slice(ws, F.greatest(F.size(ws) - (S.EDGE_WORDS - 1), F.lit(1)), S.EDGE_WORDS)
    plain = docs.select("doc_id", F.slice(ws, 1, S.EDGE_WORDS), last, F.substring(E.normalise(F.col("text"), ascii=True, trim=False), 1, S.KEY_CHARS))
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(S.doc_attrs(docs).select("id", "opening", "closing", "key")) == rows(plain)


def test_what_grams_are_made_of_is_computed_once(spark):
    """Not inside the lambda, for each gram."""
    texts = spark.createDataFrame([("Some Text",)], "t string").select(E.normalise(F.col("t"), ascii=True).alias("k"))
    for make in (E.ngrams, E.positional_grams):
        # a filter on the grams goes below what they are made of, and so makes it anew: once, as the rows that stay do
        plan = texts.select(make(F.col("k"), 2).alias("e")).where("size(e) > 0")._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("regexp_replace") == 2, plan
    found = frequency_sketches(texts.select(E.ngrams(F.col("k"), 2).alias("e"), E.words(F.col("k")).alias("w")), {0: F.col("e"), 3: F.col("w")})
    assert sum(b > 1 for b in found[0]) == 8 and sum(b > 1 for b in found[3]) == 2


def test_frequency_sketch_tells_rare_elements_apart(spark):
    """Of 20,000 elements that are there once, most have a bucket of their own."""
    once = spark.range(20_000).select(F.array(F.concat(F.lit("word"), "id")).alias("e"))
    levels = frequency_sketches(once, {0: F.col("e")})[0]
    assert sum(b == 5 for b in levels) > sum(b > 5 for b in levels)
