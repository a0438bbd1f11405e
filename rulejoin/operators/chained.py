"""The chained rule join, the baseline: one prefix join for each predicate, intersected inside a
clause, united over clauses, verified.

Each predicate's join runs over groups of records with equal sets and gives pairs of groups. A
clause expands those of one predicate to records and intersects them with the others' by the
records' group numbers; a clause of one predicate is verified as pairs of groups. So a set that many
records share costs its pairs nowhere but in the result."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame

from ..plans.rules import Clause, Predicate, Rule
from .attribute_join import ALL_FILTERS, all_pairs, candidate_pairs
from .cells import cellable, satisfying
from .groups import GroupPairs, group_pairs, groupable, lone
from .prepare import Prepared, best_anchor
from .verify import verify

#: Sketches are tested before repeats are dropped, else those of long sets are most of what is shuffled.
FILTERS = ALL_FILTERS | {"sketch"}


def clause_candidates(left: Prepared, c: Clause, right: Prepared | None, dedup: str, semi: bool, strategy: str) -> DataFrame:
    """Candidates of one clause after filters. Once nothing is left of a clause, nothing comes back.
    Residual predicates wait for verification. semi: intersect by left-semi joins instead."""
    able = [p for p in c.predicates if p.indexable]
    if not able:
        return all_pairs(left, right)
    def proposed(p: Predicate):
        join = group_pairs(left, right, p, strategy, FILTERS, dedup, tested=False) if groupable(p, right) else None
        return join or candidate_pairs(left, right, p, strategy, dedup)

    sets = [proposed(p) for p in able]
    if len(sets) > 1 and all(isinstance(s, GroupPairs) for s in sets):  # the fewest pairs of records are expanded
        sets = sorted((s.settled() for s in sets), key=GroupPairs.count)
    elif len(sets) > 1:
        base = best_anchor(left, c) or able[0]
        sets.insert(0, sets.pop(able.index(base)))
    out = sets[0] if isinstance(sets[0], DataFrame) else sets[0].expanded()
    for s in sets[1:]:
        if isinstance(s, DataFrame):
            out = out.join(s, ["id_l", "id_r"], "left_semi") if semi else out.intersect(s)
        else:
            out = s.among(out, "left_semi" if semi else "inner")
    return out


def chained_candidates(left: Prepared, rule: Rule, right: Prepared | None = None, dedup: str = "late", semi: bool = False, strategy: str = "shuffle") -> DataFrame:
    """Candidates of all clauses after filters, each once."""
    return reduce(lambda a, b: a.union(b), [clause_candidates(left, c, right, dedup, semi, strategy) for c in rule.clauses]).distinct()


def chained_rule_join(left: Prepared, rule: Rule, right: Prepared | None = None, dedup: str = "late", semi: bool = False, strategy: str = "shuffle") -> DataFrame:
    """The matches: clauses of one predicate as verified pairs of groups; of the others' matches, each
    once, those that are not among them."""
    held = [(c, group_pairs(left, right, p, strategy, FILTERS, dedup).settled()) for c in rule.clauses if (p := lone(c, right))]
    out = []
    for k, (_, mine) in enumerate(held):
        pairs = mine.expanded()
        for _, other in held[:k]:
            pairs = other.among(pairs, "left_anti")
        out.append(pairs)
    rest = [_verified(clause_candidates(left, c, right, dedup, semi, strategy), left, c, right) for c in rule.clauses if not lone(c, right)]
    if rest:
        pairs = reduce(lambda a, b: a.union(b), rest).distinct()
        for _, other in held:
            pairs = other.among(pairs, "left_anti")
        out.append(pairs)
    return reduce(lambda a, b: a.unionByName(b), out)


def _verified(pairs: DataFrame, left: Prepared, c: Clause, right: Prepared | None) -> DataFrame:
    """The pairs that satisfy a clause; its set predicates are tested first."""
    tests = [p for p in c.predicates if cellable(p)]
    rest = tuple(p for p in c.predicates if p not in tests)
    pairs = satisfying(pairs, left, right, tests) if tests else pairs
    return verify(pairs, left, Rule((Clause(rest),)), right) if rest else pairs
