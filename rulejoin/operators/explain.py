"""What a rule does with one pair: each predicate passed, failed, or was not run."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.rules import Rule
from .attribute_join import fetch
from .prepare import Prepared
from .verify import predicate_column


def explain_pairs(pairs: DataFrame, left: Prepared, rule: Rule, right: Prepared | None = None) -> DataFrame:
    """pairs with p1, p2, …: 'passed', 'failed' or 'skipped', clauses and predicates in order. A
    clause after an accepted one is skipped whole, a predicate after a failed one likewise."""
    rows = fetch(pairs, left, right, rule.predicates)
    done, k, out = F.lit(False), 0, []
    for c in rule.clauses:
        alive = ~done
        for p in c.predicates:
            k += 1
            ok = predicate_column(p, left)
            out.append(F.when(~alive, "skipped").when(ok, "passed").otherwise("failed").alias(f"p{k}"))
            alive = alive & ok
        done = done | alive
    return rows.select("id_l", "id_r", *out)
