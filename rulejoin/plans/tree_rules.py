"""Rules learnt as decision trees and forests of Spark ML, compiled to clauses."""

from __future__ import annotations

from itertools import combinations, product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.elements import NO_WORD
from ..functions.measures import similarity
from .rules import Clause, Predicate, Rule, RuleError, simplify


def _paths(node, spots: list[Predicate], so_far: tuple[Predicate, ...] = ()):
    """Predicates on the way to each leaf that predicts a match. ``node`` is the model's own."""
    if node.subtreeDepth() == 0:
        if node.prediction() == 1.0:
            yield so_far
        return
    split = node.split()
    p, t = spots[split.featureIndex()], float(split.threshold())
    # a tree goes left when the feature is at most t
    if p.measure in ("edit", "absdiff"):
        left = Predicate(p.attr, p.measure, t, p.elements, p.q)
        right = Predicate(p.attr, p.measure, t, p.elements, p.q, negate=True)
    else:
        right = Predicate(p.attr, p.measure, min(max(t, 1e-9), 1.0), p.elements, p.q, strict=True)
        left = Predicate(p.attr, p.measure, min(max(t, 1e-9), 1.0), p.elements, p.q, strict=True, negate=True)
    yield from _paths(node.leftChild(), spots, (*so_far, left))
    yield from _paths(node.rightChild(), spots, (*so_far, right))


def rule_from_tree(model, features: list[Predicate]) -> Rule:
    """OR over the match leaves of AND over their paths. features names, by place in the feature
    vector, the measure on an attribute that the tree saw there (thresholds are the tree's)."""
    clauses = [Clause(p) for p in _paths(model._call_java("rootNode"), features)]
    if not clauses:
        raise RuleError("the tree never predicts a match")
    return simplify(Rule(tuple(clauses)))


def rule_from_forest(model, features: list[Predicate], vote: str = "any", most_trees: int = 5) -> Rule:
    """'any': a match if one tree says so. 'majority': a hard vote, as an OR over choices of more
    than half the trees of one match path of each; combinatorial, so only for few trees."""
    trees = []
    for t in model.trees:
        try:
            trees.append(rule_from_tree(t, features).clauses)
        except RuleError:
            trees.append(())
    if vote == "any":
        return simplify(Rule(tuple(c for t in trees for c in t)))
    if len(trees) > most_trees:
        raise RuleError(f"a majority of more than {most_trees} trees is too large a rule; use 'any' and vote in verification")
    out = [Clause(tuple(dict.fromkeys(p for c in pick for p in c.predicates))) for few in combinations(trees, len(trees) // 2 + 1) for pick in product(*few)]
    return simplify(Rule(tuple(out)))


FEATURES = [Predicate("headline", "jaccard", 0.5), Predicate("body", "jaccard", 0.5), Predicate("key", "edit", 3)]


def pair_features(df: DataFrame, pairs: DataFrame) -> DataFrame:
    """(id_l, id_r, features): headline and body Jaccard and the key's edit distance of pairs."""
    from pyspark.ml.functions import array_to_vector

    from ..operators.attribute_join import fetch
    from ..operators.prepare import prepare

    left = prepare(df, Rule(tuple(Clause((p,)) for p in FEATURES)), order="none")
    rows = fetch(pairs, left, None, FEATURES)
    sims = [F.coalesce(similarity("jaccard", F.col(f"l_s{j}"), F.col(f"r_s{j}")), F.lit(0.0)) for j in (0, 1)]
    gap = F.coalesce(F.levenshtein("l_v2", "r_v2"), F.lit(1000)).cast("double")
    return rows.select("id_l", "id_r", array_to_vector(F.array(*sims, gap)).alias("features"))


def alike_in_order(df: DataFrame, pairs: DataFrame, text: str = "body", run: int = 3, least: float = 0.7) -> DataFrame:
    """pairs with label 1.0 where the texts' runs of so many words are alike (Jaccard), else 0.0. A
    measure of word order, which none of FEATURES sees."""
    w = F.filter(F.split(F.lower(text), NO_WORD), lambda x: x != "")
    rows = df.select("id", w.alias("w"))
    last = F.greatest(F.size("w") - (run - 1), F.lit(1))
    rows = rows.select("id", F.array_distinct(F.transform(F.sequence(F.lit(1), last), lambda i: F.array_join(F.slice("w", i, run), " "))).alias("runs"))
    both = pairs.join(rows.select(F.col("id").alias("id_l"), F.col("runs").alias("a")), "id_l", "left").join(rows.select(F.col("id").alias("id_r"), F.col("runs").alias("b")), "id_r", "left")
    return both.withColumn("label", F.coalesce(similarity("jaccard", F.col("a"), F.col("b")) >= least, F.lit(False)).cast("double")).drop("a", "b")


def train_tree(spark: SparkSession, sf_dir: str, depth: int = 3):
    """A tree on pairs of labelled documents: candidates by a loose rule, labels from the texts' word
    order (``alike_in_order``), so that no feature gives the label away."""
    from pyspark.ml.classification import DecisionTreeClassifier

    from ..sources.tables import doc_attrs, load
    from .planner import match
    from .rules import parse_rule

    docs = doc_attrs(load(spark, sf_dir, "documents")).join(load(spark, sf_dir, "labels").select(F.col("doc_id").alias("id")), "id", "left_semi")
    rows = pair_features(docs, match(docs, parse_rule("jaccard(headline) >= 0.3 or jaccard(body) >= 0.3")))
    rows = alike_in_order(docs, rows)
    return DecisionTreeClassifier(maxDepth=depth, seed=3).fit(rows), rows


def learnt_rule_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matches of all documents under the whole rule learnt from the labelled ones. A clause
    without an indexable predicate compares all pairs, and is refused beyond a bounded table."""
    from ..sources.tables import doc_attrs, load
    from .planner import match

    model, _ = train_tree(spark, sf_dir)
    return match(doc_attrs(load(spark, sf_dir, "documents")), rule_from_tree(model, FEATURES), allow_cartesian=True)
