"""The fused rule join: candidates are pruned over the whole rule, record by record.

Each clause is entered through one predicate's index (its anchor). A pair is met once, at the
first element that both prefixes share; the clause's other predicates run on it in order and
stop at the first that fails; and a clause gives only pairs that no earlier clause accepts.
So nothing is intersected or de-duplicated across joins, and every match is given once.

Work that repeated values would cause is done once: records with one and the same set are one
group, the anchor's join and test run over groups, and only accepted pairs of groups become
pairs of records. Equalities of a clause are part of its index keys. Sizes and sketches of
the other predicates are looked at before any elements move."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.rules import Clause, Predicate, Rule
from .attribute_join import ALL_FILTERS, all_pairs, candidate_pairs, fetch, pruned, short_values
from .cells import cellable, satisfying
from .groups import GroupPairs, group_pairs, groupable, lone
from .prepare import Prepared, anchor, best_anchor
from .verify import clause_column, rule_column


def fused_rule_join(
    left: Prepared,
    rule: Rule,
    right: Prepared | None = None,
    strategy: str = "shuffle",
    prune_or: bool = True,
    prune_and: bool = True,
    filters: frozenset[str] = ALL_FILTERS,
    broadcast_values: bool = False,
    collapse: bool = True,
    anchors: str | dict[Clause, Predicate | None] = "best",
) -> DataFrame:
    """(id_l, id_r) of the matches. strategy: 'broadcast' sends the index of the right side to
    every worker, 'shuffle' joins by key, 'plain' leaves the choice to Spark (streams: no counts and
    no groups). broadcast_values sends the prepared values too. anchors: 'best' by counted pairs of
    a sample (``plan_anchors`` does it ahead), or 'first' of each clause."""
    quiet = strategy == "plain"
    collapse = collapse and not quiet
    # clauses of one set predicate come first: their pairs of groups tell, by numbers, what later ones leave out
    first = sorted(rule.clauses, key=lambda c: not (collapse and lone(c, right)))
    held: dict[Clause, GroupPairs] = {}
    alone, out = [], []
    for k, c in enumerate(first):
        ahead = first[:k] if prune_or else []
        p = lone(c, right) if collapse else None
        if p:
            mine = group_pairs(left, right, p, strategy, filters | {"sketch"} if filters else filters).settled()
            pairs = mine.expanded()
            for known in held.values():
                pairs = known.among(pairs, "left_anti")
            held[c] = mine
            alone.append(pairs)
            continue
        p = anchors[c] if isinstance(anchors, dict) else anchor(c) if quiet or anchors == "first" else best_anchor(left, c)
        pairs, known = _entered(left, right, c, p, strategy, filters, collapse)
        rest = tuple(q for q in c.predicates if q not in known)
        if rest and prune_and and not quiet and not broadcast_values:
            # a short text costs no more to move than its character counts
            pairs = pruned(pairs, left, right, [q for q in rest if q.measure != "edit" or not short_values(left, q)])
        tests = [q for q in rest if cellable(q)] if prune_and and not quiet and not broadcast_values else []
        if tests:
            pairs = satisfying(pairs, left, right, tests)
            rest = tuple(q for q in rest if q not in tests)
        needed = [*rest, *(q for d in ahead if d not in held for q in d.predicates)]
        if needed:
            pairs = fetch(pairs, left, right, needed, broadcast_values)
            accepted = clause_column(Clause(rest), left, prune_and) if rest else F.lit(True)
            for d in ahead:
                accepted = accepted if d in held else accepted & ~clause_column(d, left)
            pairs = pairs.where(accepted)
        out.append(pairs.select("id_l", "id_r"))
    # pairs of groups settle what lone clauses share; without OR-pruning others drop their repeats here
    if out:
        rest = reduce(lambda a, b: a.unionByName(b), out)
        rest = rest if prune_or or len(out) == 1 else rest.distinct()
        for known in held.values():
            rest = known.among(rest, "left_anti")
        alone.append(rest)
    return reduce(lambda a, b: a.unionByName(b), alone)


def plan_anchors(left: Prepared, rule: Rule) -> dict[Clause, Predicate | None]:
    """Each clause's anchor, for ``fused_rule_join(anchors=...)``."""
    return {c: best_anchor(left, c) for c in rule.clauses}


def _entered(left: Prepared, right: Prepared | None, c: Clause, p: Predicate | None, strategy: str, filters: frozenset[str], collapse: bool) -> tuple[DataFrame, tuple[Predicate, ...]]:
    """Pairs that a clause's anchor gives, and the predicates that are known to hold for them."""
    if p is None:
        return all_pairs(left, right), ()
    equal = tuple(q for q in c.predicates if q.measure == "exact" and q.indexable and q != p)
    if collapse and not equal and groupable(p, right):
        return grouped_pairs(left, right, p, strategy, filters), (p,)
    carry = p.measure == "edit" and strategy != "plain" and short_values(left, p)
    if filters and p.measure == "edit":
        filters = filters | {"mismatch"} | (frozenset() if carry else {"chars"})
    pairs = candidate_pairs(left, right, p, strategy, "canonical", filters, equal, carry)
    return pairs, (p,) if carry else ()


def grouped_pairs(left: Prepared, right: Prepared | None, p: Predicate, strategy: str, filters: frozenset[str] = ALL_FILTERS) -> DataFrame:
    """(id_l, id_r) of the pairs that meet a set predicate, joined and tested over groups of records
    with equal sets (told by two 64-bit hashes and the size)."""
    return group_pairs(left, right, p, strategy, filters | {"sketch"} if filters else filters).expanded()


def candidate_graph(pairs: DataFrame) -> DataFrame:
    """(id, neighbours): the pairs as adjacency."""
    ends = F.array(F.struct(F.col("id_l").alias("id"), F.col("id_r").alias("other")), F.struct(F.col("id_r").alias("id"), F.col("id_l").alias("other")))
    both = pairs.select(F.inline(ends))  # not a union, which would compute the pairs twice
    return both.groupBy("id").agg(F.array_sort(F.collect_set("other")).alias("neighbours"))


__all__ = ["candidate_graph", "fused_rule_join", "grouped_pairs", "plan_anchors", "rule_column"]
