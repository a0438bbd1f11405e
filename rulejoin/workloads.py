"""The rule workloads, and the registry of the engine's queries."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import relational
from .functions import elements as E
from .functions.filters import prefix_len
from .functions.measures import set_similarity
from .functions.ordering import document_frequency
from .operators.attribute_join import ALL_FILTERS, attribute_join, edit_prefix_join, entry_join, fetch
from .operators.clusters import clusters
from .operators.counters import duplicates, enumerations, fused_counts
from .operators.explain import explain_pairs
from .operators.fused import candidate_graph
from .operators.groups import GroupPairs, edit_pairs, group_pairs
from .operators.prepare import heavy_lists, prepare, settled
from .plans.planner import match
from .plans.rules import Predicate, Rule, parse_rule
from .plans.tree_rules import learnt_rule_join
from .sources import tables as S
from .streaming.queries import QUERIES as STREAMS

#: name: (left view, right view or None, attribute map, rule)
RULES: dict[str, tuple[str, str | None, dict[str, str], Rule]] = {
    name: (left, right, mapping, parse_rule(text))
    for name, left, right, mapping, text in [
        ("w1_and", "documents", None, {}, "jaccard(headline) >= 0.9 and jaccard(body) >= 0.8"),
        ("w2_or", "documents", None, {}, "jaccard(headline) >= 0.9 or jaccard(body) >= 0.8"),
        ("w3_mixed", "documents", None, {}, "jaccard(body) >= 0.9 and jaccard(opening, array) >= 0.9 and jaccard(closing, array) >= 0.9 or jaccard(headline) >= 0.9"),
        ("w4_edit", "documents", None, {}, "jaccard(closing, array) >= 0.9 and edit(key) <= 2"),
        ("w5_single", "documents", None, {}, "jaccard(headline) >= 0.8"),
        ("w6_or_edit", "documents", None, {}, "jaccard(headline) >= 0.8 or jaccard(body) >= 0.6 and edit(key) < 3"),
        ("w7_fig", "documents", None, {}, "jaccard(headline) >= 0.9 and jaccard(body) >= 0.8 and edit(key) <= 2 or jaccard(opening, array) >= 0.8 and jaccard(closing, array) >= 0.8"),
        ("w8_two_by_two", "documents", None, {}, "jaccard(headline) >= 0.9 and jaccard(body) >= 0.8 or jaccard(opening, array) >= 0.9 and jaccard(closing, array) >= 0.9"),
        ("w9_part", "part", None, {}, "jaccard(p_name) >= 0.9 and edit(p_brand) <= 1 and exact(p_type)"),
        ("w10_customer", "customer", None, {}, "edit(c_name) <= 1 and exact(c_mktsegment)"),
        ("w11_pages", "pages", None, {}, "jaccard(title) >= 0.8 or jaccard(article) >= 0.6 and edit(url) < 3"),
        ("w12a_title", "pages", "documents", {"title": "headline"}, "jaccard(title) >= 0.5"),
        ("w12b_names", "customer", "supplier", {"c_name": "s_name"}, "edit(c_name) <= 6"),
        ("w12c_benchmark", "benchmark", "documents", {}, "containment(body) >= 0.8"),
    ]
}
ATTRS = {"documents": S.doc_attrs, "pages": S.page_attrs, "part": S.part_attrs, "customer": S.customer_attrs, "supplier": S.supplier_attrs, "benchmark": S.bench_attrs}
SWEEP = (0.5, 0.6, 0.7, 0.8, 0.9, 1.0)


def attrs(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return ATTRS[table](S.load(spark, sf_dir, table))


def run_rule(name: str, **options) -> Callable[[SparkSession, str], DataFrame]:
    left, right, mapping, rule = RULES[name]

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        other = attrs(spark, sf_dir, right) if right else None
        return match(attrs(spark, sf_dir, left), rule, other, mapping=mapping, **options)

    return query


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return attrs(spark, sf_dir, "documents")


def _prepared(spark: SparkSession, sf_dir: str, rule: Rule, order: str = "heavy"):
    df = _documents(spark, sf_dir)
    return prepare(df, rule, order=order) if order == "exact" else prepare(df, rule, heavy=heavy_lists(df, rule))


def w13_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matches of body JS by threshold: the pairs of the loosest one once, the rest by filter."""
    pairs = attribute_join(_documents(spark, sf_dir), Predicate("body", "jaccard", min(SWEEP)))
    steps = F.explode(F.array(*(F.lit(t) for t in SWEEP)))
    hits = pairs.withColumn("threshold", steps).where("similarity >= threshold").groupBy("threshold").agg(F.count(F.lit(1)).alias("n"))
    every = spark.createDataFrame([(t,) for t in SWEEP], "threshold double")
    return every.join(F.broadcast(hits), "threshold", "left").select("threshold", F.coalesce("n", F.lit(0)).alias("matches"))


def measure(name: str) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        p = Predicate("headline", "jaccard", 0.8)
        key = Predicate("key", "edit", 2)
        left = settled(_prepared(spark, sf_dir, Rule.single(p) | key if name == "edit" else Rule.single(p)))
        found = group_pairs(left, None, p, "shuffle", ALL_FILTERS | {"sketch"})
        if name == "edit":
            pairs = fetch(found.expanded(), left, None, [key])
            return pairs.select("id_l", "id_r", F.round(F.levenshtein("l_v1", "r_v1").cast("double"), 6).alias("similarity"))
        # records of one group have one set: a pair of groups is measured once
        pairs = fetch(found.pairs.select(F.col("g_l").alias("id_l"), F.col("g_r").alias("id_r")), left, None, [p])
        value = set_similarity(name, F.size(F.array_intersect("l_s0", "r_s0")), F.col("l_n0"), F.col("r_n0"))
        pairs = pairs.select(F.col("id_l").alias("g_l"), F.col("id_r").alias("g_r"), F.round(value, 6).alias("similarity"))
        return GroupPairs(pairs, found.members, None).expanded("similarity")

    return query


def element_counts(make) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return make(spark, sf_dir).select("id", F.size("e").alias("n"))

    return query


def e_element_df(spark: SparkSession, sf_dir: str) -> DataFrame:
    return document_frequency(_documents(spark, sf_dir).select(E.words(F.col("headline")).alias("e")), "e")


def i_prefix_len(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = F.size(E.words(F.col("body"))).cast("long")
    rows = _documents(spark, sf_dir).select("id", n.alias("n"))
    out = None
    for m in ("jaccard", "dice", "cosine"):
        part = rows.select("id", F.lit(m).alias("measure"), "n", prefix_len(Predicate("body", m, 0.8), F.col("n")).alias("prefix_len"))
        out = part if out is None else out.unionByName(part)
    return out


def i_entry_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries of the exact-order headline index by size."""
    from .operators.prepare import index_rows

    p = Predicate("headline", "jaccard", 0.9)
    sizes = index_rows(_prepared(spark, sf_dir, Rule.single(p), "exact"), p).groupBy("key").agg(F.count(F.lit(1)).alias("b"))
    return sizes.groupBy("b").agg(F.count(F.lit(1)).alias("entries"))


def by_workload(f, names=("w1_and", "w2_or", "w3_mixed", "w4_edit")) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = None
        for n in names:
            part = f(spark, sf_dir, n).withColumn("workload", F.lit(n))
            out = part if out is None else out.unionByName(part)
        return out

    return query


def _counts(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    rule = RULES[name][3]
    return fused_counts(settled(_prepared(spark, sf_dir, rule, "exact")), rule)


def a_join(p: Predicate, table: str, **options) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        join = edit_pairs if p.measure == "edit" else attribute_join
        return join(attrs(spark, sf_dir, table), p, **options).select("id_l", "id_r", F.round("similarity", 6).alias("similarity"))

    return query


def a_entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Predicate("headline", "jaccard", 0.9)
    left = settled(_prepared(spark, sf_dir, Rule.single(p)))
    return group_pairs(left, None, p, "shuffle", propose=lambda firsts: entry_join(firsts, p)).expanded()


def x_explain(spark: SparkSession, sf_dir: str) -> DataFrame:
    rule = RULES["w7_fig"][3]
    left = _prepared(spark, sf_dir, rule)
    pairs = run_rule("w5_single")(spark, sf_dir)
    return explain_pairs(pairs, left, rule)


def g_candidate_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    return candidate_graph(run_rule("w1_and")(spark, sf_dir)).select("id", F.size("neighbours").alias("degree"))


def g_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return clusters(run_rule("w1_and")(spark, sf_dir))


def q_best_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each document the most similar headline partner (Jaccard >= 0.5), ties by id."""
    pairs = attribute_join(_documents(spark, sf_dir), Predicate("headline", "jaccard", 0.5))
    both = pairs.select(F.col("id_l").alias("id"), F.col("id_r").alias("partner"), "similarity").unionByName(pairs.select(F.col("id_r").alias("id"), F.col("id_l").alias("partner"), "similarity"))
    best = both.groupBy("id").agg(F.max_by(F.struct("partner", "similarity"), F.struct("similarity", (-F.col("partner")).alias("p"))).alias("x"))
    return best.select("id", "x.partner", F.round("x.similarity", 6).alias("similarity"))


def q_topk_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = attribute_join(_documents(spark, sf_dir), Predicate("body", "jaccard", 0.5))
    return pairs.orderBy(F.desc("similarity"), "id_l", "id_r").limit(100).select("id_l", "id_r", F.round("similarity", 6).alias("similarity"))


def q_join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents without a match under W1."""
    pairs = run_rule("w1_and")(spark, sf_dir)
    ids = pairs.select(F.explode(F.array("id_l", "id_r")).alias("id"))
    return _documents(spark, sf_dir).select("id").join(ids, "id", "left_anti")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {name: run_rule(name) for name in RULES}
for _n in ("w1_and", "w2_or", "w3_mixed", "w4_edit"):
    QUERIES[f"{_n}_chained"] = run_rule(_n, method="chained", strategy="shuffle")
    QUERIES[f"{_n}_kernel"] = run_rule(_n, method="kernel")
    QUERIES[f"{_n}_shuffle"] = run_rule(_n, strategy="shuffle")
    QUERIES[f"{_n}_broadcast"] = run_rule(_n, strategy="broadcast")
QUERIES |= {
    "w1_chained_canonical": run_rule("w1_and", method="chained", dedup="canonical"),
    "w1_chained_semi": run_rule("w1_and", method="chained", dedup="canonical", semi=True),
    "w2_no_or_pruning": run_rule("w2_or", prune_or=False),
    "w3_no_and_pruning": run_rule("w3_mixed", prune_and=False),
    "w4_no_filters": run_rule("w4_edit", filters=frozenset()),
    "w6_cost_order": run_rule("w6_or_edit", order="cost"),
    "w13_sweep": w13_sweep,
    **{f"m_{m}": measure(m) for m in ("jaccard", "dice", "cosine", "overlap", "containment", "overlap_coefficient", "edit")},
    "e_words": element_counts(lambda s, d: _documents(s, d).select("id", E.words(F.col("body")).alias("e"))),
    "e_ngrams": element_counts(lambda s, d: _documents(s, d).select("id", E.ngrams(F.col("key"), 3).alias("e"))),
    "e_positional_grams": element_counts(lambda s, d: _documents(s, d).select("id", E.positional_grams(F.col("key"), 2).alias("e"))),
    "e_items": element_counts(lambda s, d: attrs(s, d, "part").select("id", E.items(F.col("p_name"), " ").alias("e"))),
    "e_whole": element_counts(lambda s, d: attrs(s, d, "part").select("id", E.whole(F.col("p_brand")).alias("e"))),
    "e_element_df": e_element_df,
    "i_prefix_len": i_prefix_len,
    "i_entry_histogram": i_entry_histogram,
    "c_enumerations": by_workload(lambda s, d, n: enumerations(_prepared(s, d, RULES[n][3], "exact"), RULES[n][3])),
    "c_candidates": by_workload(_counts),
    "c_matches": by_workload(lambda s, d, n: run_rule(n)(s, d).agg(F.count(F.lit(1)).alias("matches"))),
    "c_duplicates": lambda s, d: duplicates(_prepared(s, d, Rule.single(Predicate("headline", "jaccard", 0.8)), "exact"), Predicate("headline", "jaccard", 0.8)),
    "a_set_prefix_join": a_join(Predicate("headline", "jaccard", 0.8), "documents"),
    "a_set_prefix_join_late": a_join(Predicate("headline", "jaccard", 0.8), "documents", dedup="late"),
    "a_dice_join": a_join(Predicate("headline", "dice", 0.8), "documents"),
    "a_cosine_join": a_join(Predicate("headline", "cosine", 0.8), "documents"),
    "a_edit_prefix_join": a_join(Predicate("c_name", "edit", 1), "customer"),
    "a_edit_prefix_join_late": a_join(Predicate("c_name", "edit", 1), "customer", dedup="late"),
    "a_entry_join": a_entry,
    "x_explain": x_explain,
    "g_candidate_graph": g_candidate_graph,
    "g_clusters": g_clusters,
    "q_best_match": q_best_match,
    "q_topk_pairs": q_topk_pairs,
    "q_join_anti": q_join_anti,
    "r_tree_rule": learnt_rule_join,
    **relational.QUERIES,
    **STREAMS,
}

__all__ = ["QUERIES", "RULES", "edit_prefix_join"]
