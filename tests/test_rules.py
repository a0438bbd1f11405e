"""Rules: text form, normal form, simplification, binding, stored form."""

import itertools
import random

import pytest
from pyspark.sql import types as T

from rulejoin.plans.rules import Clause, Predicate, Rule, RuleError, parse_rule, rule_from_json, rule_to_json, simplify, to_dnf

A, B, C, D = (Predicate(x, "exact") for x in "abcd")


def value(e, env):
    if isinstance(e, Predicate):
        return env[e.attr] != e.negate
    if isinstance(e, Clause):
        return all(value(p, env) for p in e.predicates)
    if isinstance(e, Rule):
        return any(value(c, env) for c in e.clauses)
    op, parts = e
    if op == "not":
        return not value(parts, env)
    got = [value(p, env) for p in parts]
    return all(got) if op == "and" else any(got)


def tables():
    return [dict(zip("abcd", v, strict=True)) for v in itertools.product([False, True], repeat=4)]


def random_expr(rng, depth):
    if depth == 0 or rng.random() < 0.3:
        return rng.choice([A, B, C, D])
    op = rng.choice(["and", "or", "not"])
    return (op, random_expr(rng, depth - 1)) if op == "not" else (op, [random_expr(rng, depth - 1) for _ in range(rng.randint(1, 3))])


def test_normal_form_keeps_the_truth_table():
    rng = random.Random(4)
    for _ in range(120):
        e = random_expr(rng, 3)
        rule = to_dnf(e, 2000)
        for env in tables():
            assert value(rule, env) == value(e, env)


def test_simplify_keeps_meaning_and_drops_what_is_implied():
    loose, tight = Predicate("a", "jaccard", 0.5), Predicate("a", "jaccard", 0.8)
    assert simplify(Rule((Clause((loose, tight)),))) == Rule((Clause((tight,)),))
    assert simplify(Rule((Clause((tight, B)), Clause((loose,))))) == Rule((Clause((loose,)),))
    assert simplify(Rule((Clause((A,)), Clause((A,))))) == Rule((Clause((A,)),))
    far, near = Predicate("k", "edit", 3), Predicate("k", "edit", 1)
    assert simplify(Rule((Clause((far, near)),))) == Rule((Clause((near,)),))
    rng = random.Random(5)
    for _ in range(60):
        rule = to_dnf(random_expr(rng, 3), 2000)
        for env in tables():
            assert value(simplify(rule), env) == value(rule, env)


def test_simplify_by_numbers():
    rng = random.Random(6)
    make = lambda: Predicate("a", rng.choice(["jaccard", "edit"]), rng.choice([0.5, 0.7, 1.0]), strict=rng.random() < 0.5, negate=rng.random() < 0.3)

    def holds(p, s, d):
        if p.measure == "edit":
            ok = d < p.threshold if p.strict else d <= p.threshold
        else:
            ok = s > p.threshold if p.strict else s >= p.threshold
        return ok != p.negate

    for _ in range(200):
        rule = Rule(tuple(Clause(tuple(make() for _ in range(rng.randint(1, 3)))) for _ in range(rng.randint(1, 3))))
        for s, d in itertools.product([0.4, 0.5, 0.6, 0.7, 0.9, 1.0], [0, 0.5, 0.6, 0.7, 1, 2]):
            truth = lambda r: any(all(holds(p, s, d) for p in c.predicates) for c in r.clauses)  # noqa: B023, E731
            assert truth(rule) == truth(simplify(rule)), str(rule)


@pytest.mark.parametrize(
    "text",
    [
        "jaccard(title, words) >= 0.9 and edit(key) <= 2 or dice(body, grams 3) > 0.8",
        "exact(a) and not cosine(b, items ';') >= 0.5 and absdiff(c) < 2.5",
        "containment(x, array) >= 0.8 or overlap(y, whole) >= 3",
    ],
)
def test_text_round_trip(text):
    rule = parse_rule(text)
    assert parse_rule(str(rule)) == rule
    assert rule_from_json(rule_to_json(rule)) == rule


def test_precedence_and_parentheses():
    rule = parse_rule("exact(a) and (exact(b) or not exact(c))")
    assert [len(c.predicates) for c in rule.clauses] == [2, 2]
    for bad in ("jaccard(a) <= 0.5", "edit(a) >= 2", "jaccard(a) >= 1.5", "nothing(a) >= 1", "jaccard(a) >= 0.5 extra", "jaccard(a", "edit(a) < 0"):
        with pytest.raises(RuleError):
            parse_rule(bad)


def test_binding_names_what_does_not_fit():
    schema = T.StructType([T.StructField("t", T.StringType()), T.StructField("n", T.LongType()), T.StructField("l", T.ArrayType(T.StringType()))])
    assert parse_rule("jaccard(t) >= 0.5 and absdiff(n) <= 2").bind(schema)
    for bad in ("jaccard(x) >= 0.5", "jaccard(n) >= 0.5", "edit(l) <= 1", "jaccard(l) >= 0.5", "jaccard(t, array) >= 0.5", "absdiff(n) <= 2", "not jaccard(t) >= 0.5"):
        with pytest.raises(RuleError):
            parse_rule(bad).bind(schema)
    assert parse_rule("absdiff(n) <= 2").bind(schema, allow_cartesian=True)


def test_strict_edit_bound():
    assert parse_rule("edit(k) < 3").clauses[0].predicates[0].bound == 2
    assert parse_rule("edit(k) <= 2").clauses[0].predicates[0].bound == 2
