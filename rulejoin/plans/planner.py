"""Choice of strategy and order, and the one call that runs a rule."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.chained import chained_rule_join
from ..operators.fused import fused_rule_join
from ..operators.groups import alike, among_alike
from ..operators.kernel import kernel_rule_join
from ..operators.prepare import Prepared, anchor, heavy_lists, index_rows, index_stats, prepare, settled
from ..operators.verify import predicate_column
from .rules import Clause, Rule, simplify

#: An index up to this size may be broadcast, whatever the session's own threshold allows less.
BROADCAST_BYTES = 64 << 20


def broadcast_limit(df: DataFrame) -> int:
    raw = df.sparkSession.conf.get("spark.sql.autoBroadcastJoinThreshold").lower()
    scale = {"k": 10, "m": 20, "g": 30}
    number = raw.rstrip("b")
    size = int(number[:-1]) << scale[number[-1]] if number[-1:] in scale else int(number)
    return min(BROADCAST_BYTES, size) if size >= 0 else 0


def choose_strategy(left: Prepared, rule: Rule) -> str:
    """'broadcast' if every anchor's index is counted to fit, else 'shuffle'."""
    limit = broadcast_limit(left.df)
    total = sum(index_stats(index_rows(left, p)).first()["bytes"] or 0 for p in map(anchor, rule.clauses) if p)
    return "broadcast" if total <= limit else "shuffle"


def choose_order(left: Prepared, rule: Rule, sample_rows: int = 2000) -> Rule:
    """Predicates by (cost) / (1 - pass rate) inside a clause and clauses by cost / pass rate:
    costs are enumerated pairs of the index, rates come from pairs of a bounded sample of
    records. The result's matches are the same; only work differs."""
    cost = {p: (index_stats(index_rows(left, p)).first()["pairs"] or 0) + 1 for p in set(rule.predicates) if p.indexable}
    rows = left.df.orderBy(F.xxhash64("id")).limit(sample_rows)
    a = rows.select(*(F.col(c).alias("id_l" if c == "id" else f"l_{c}") for c in rows.columns)).withColumn("b", F.pmod(F.xxhash64("id_l"), F.lit(64)))
    b = rows.select(*(F.col(c).alias("id_r" if c == "id" else f"r_{c}") for c in rows.columns)).withColumn("b", F.pmod(F.xxhash64("id_r"), F.lit(64)))
    pairs = a.join(b, "b").where("id_l < id_r")
    names = {p: f"p{k}" for k, p in enumerate(dict.fromkeys(rule.predicates))}
    got = pairs.agg(*(F.avg(predicate_column(p, left).cast("double")).alias(n) for p, n in names.items())).first()
    rate = {p: (got[n] if got[n] is not None else 0.0) for p, n in names.items()}
    worth = lambda p: cost.get(p, 1) / max(1 - rate[p], 1e-9)
    clauses = [Clause(tuple(sorted(c.predicates, key=lambda p: (not p.indexable, worth(p))))) for c in rule.clauses]

    def clause_worth(c: Clause) -> float:
        passed = 1.0
        for p in c.predicates:
            passed *= rate[p]
        return cost.get(anchor(c), 1e18) / max(passed, 1e-9)

    return Rule(tuple(sorted(clauses, key=clause_worth)))


def match(
    df: DataFrame,
    rule: Rule,
    right: DataFrame | None = None,
    method: str = "fused",
    strategy: str = "auto",
    order: str = "given",
    id_col: str = "id",
    mapping: dict[str, str] | None = None,
    allow_cartesian: bool = False,
    **options,
) -> DataFrame:
    """(id_l, id_r) of the pairs that satisfy the rule, within df or between df and right.

    method: 'fused', 'kernel' (fused, record by record on broadcast indexes) or 'chained' (the
    baseline). strategy: 'broadcast', 'shuffle' or 'auto'. order: 'given' or 'cost'. The prepared
    records are written once to the shared folder, as every step after reads some columns of them."""
    rule = simplify(rule).bind(df.schema, right.schema if right is not None else None, mapping, allow_cartesian)
    heavy = heavy_lists(df, rule, id_col)
    left = settled(prepare(df, rule, id_col, heavy=heavy))
    other = None if right is None else settled(prepare(right, rule, id_col, mapping=mapping, heavy=heavy))
    if order == "cost":
        rule = choose_order(left, rule)
    if method == "kernel":
        return kernel_rule_join(left, rule, other, **options)
    # records that are alike in all the rule reads are joined as one
    classes = alike(left, rule) if method == "fused" and right is None and options.get("collapse", True) else None
    left = classes[0] if classes else left
    if strategy == "auto":
        strategy = choose_strategy(other or left, rule)
    if classes:
        return among_alike(fused_rule_join(left, rule, strategy=strategy, **options), *classes, rule)
    if method == "chained":
        return chained_rule_join(left, rule, other, strategy=strategy, **options)
    return fused_rule_join(left, rule, other, strategy=strategy, **options)


def rule_join(rule: Rule, **options):
    """For ``df.transform(rule_join(rule))``."""
    return lambda df: match(df, rule, **options)


def all_orders(rule: Rule) -> list[Rule]:
    """The rule with each two clauses, and each two predicates of a clause, swapped (tests)."""
    out = []
    for i, j in combinations(range(len(rule.clauses)), 2):
        cs = list(rule.clauses)
        cs[i], cs[j] = cs[j], cs[i]
        out.append(Rule(tuple(cs)))
    for k, c in enumerate(rule.clauses):
        for i, j in combinations(range(len(c.predicates)), 2):
            ps = list(c.predicates)
            ps[i], ps[j] = ps[j], ps[i]
            out.append(Rule((*rule.clauses[:k], Clause(tuple(ps)), *rule.clauses[k + 1 :])))
    return out
