"""Records prepared for a rule: for each slot (attribute and element pattern) the ordered
elements and their number, or the plain value."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.elements import extract
from ..functions.filters import char_counts, is_short, min_overlap, prefix_len, sketch, tight_prefix_len
from ..functions.ordering import frequency_sketches, order_exact, order_sketched
from ..plans.rules import SET_MEASURES, Clause, Predicate, Rule
from ..storage import settle


@dataclass
class Prepared:
    """df has id and, for slot number j, s{j} (elements in one global order), n{j} (their number, or
    a text's length for edit), w{j} (the parity sketch, or a text's character counts for edit) and
    v{j} (the value, for edit and plain slots)."""

    df: DataFrame
    slots: dict[tuple, int]

    def number(self, p: Predicate) -> int:
        return self.slots[p.slot]

    def columns(self, p: Predicate) -> list[str]:
        j = self.number(p)
        if p.measure in SET_MEASURES:
            return [f"s{j}", f"n{j}"]
        return [f"v{j}"]

    def narrow(self, p: Predicate) -> list[str]:
        """What the lossless filters of a set or edit predicate read."""
        j = self.number(p)
        return [f"n{j}", f"w{j}"]


def slot_numbers(rule: Rule) -> dict[tuple, int]:
    return {s: j for j, s in enumerate(dict.fromkeys(p.slot for p in rule.predicates))}


def prepare(df: DataFrame, rule: Rule, id_col: str = "id", order: str = "heavy", mapping: dict[str, str] | None = None, heavy: dict[int, bytes] | None = None) -> Prepared:
    """order: 'heavy' (by the frequency sketches of ``heavy``, no shuffle of records), 'exact' (by
    exact frequencies) or 'none' (by the elements themselves). Each is one order for all records,
    as the prefixes need it. heavy: sketches by slot, to give two inputs, or later batches, one
    and the same order."""
    slots = slot_numbers(rule)
    by = {p.slot: p for p in rule.predicates}
    out = df.select(F.col(id_col).alias("id"), *(F.col((mapping or {}).get(slot[0], slot[0])).alias(f"v{j}") for slot, j in slots.items()))
    drop = []
    none = F.array().cast("array<string>")
    sets = {slot: j for slot, j in slots.items() if slot[1] != "value"}
    out = out.withColumns({f"s{j}": F.coalesce(extract(by[slot], F.col(f"v{j}")), none) for slot, j in sets.items()})
    if order == "exact":
        out = base = settle(out.withColumnsRenamed({f"s{j}": f"_s{j}" for j in sets.values()}), "elements")
    for slot, j in sets.items():
        p = by[slot]
        if order == "exact":
            out = order_exact(out, f"_s{j}", f"s{j}", base=base).drop(f"_s{j}")
        else:
            out = out.withColumn(f"s{j}", order_sketched(F.col(f"s{j}"), heavy[j] if heavy is not None and order == "heavy" else None))
        if p.measure == "edit":
            out = out.withColumn(f"n{j}", F.length(f"v{j}")).withColumn(f"w{j}", char_counts(F.col(f"v{j}")))
        else:
            out = out.withColumn(f"n{j}", F.size(f"s{j}")).withColumn(f"w{j}", sketch(F.col(f"s{j}")))
            drop.append(f"v{j}")
    return Prepared(out.drop(*drop), slots)


def settled(prepared: Prepared) -> Prepared:
    """The same records written once to the shared folder, so that elements are extracted once and
    each later step reads the columns it needs."""
    return Prepared(settle(prepared.df, "records"), prepared.slots)


def heavy_lists(df: DataFrame, rule: Rule, id_col: str = "id", mapping: dict[str, str] | None = None) -> dict[int, bytes]:
    """The frequency sketch of each slot, for an order without a shuffle of records."""
    by = {p.slot: p for p in rule.predicates}
    found = {j: extract(by[slot], F.col((mapping or {}).get(slot[0], slot[0]))) for slot, j in slot_numbers(rule).items() if slot[1] != "value"}
    return frequency_sketches(df, found) if found else {}


#: Symmetric measures whose index side may keep the shorter prefix of the smaller record.
SIZED = ("jaccard", "dice", "cosine")


def index_rows(prepared: Prepared, p: Predicate, side: str = "both", equal: tuple[Predicate, ...] = (), carry: tuple[str, ...] = (), tight: bool = False, previous: bool = False) -> DataFrame:
    """(key, id, n, pos, prefix): the record under each element of its prefix; keys are 64-bit
    hashes, which can add candidates but never change a result. Texts too short for grams are
    left out (see ``short_rows``). side: 'right' for the containing side of a containment,
    'small' for the smaller record of a pair under one of SIZED. equal: exact predicates of the
    same clause, whose values become part of the keys. carry: 'w' (sketch or counts) and 'value'
    (of an edit predicate) to travel with each row. tight: an edit predicate's shorter prefix.
    previous: prev, the key before this one in the prefix (or null), in place of the prefix."""
    j = prepared.number(p)
    same = [F.col(f"v{prepared.number(e)}") for e in equal]
    rows = prepared.df
    for c in same:
        rows = rows.where(c.isNotNull())
    if p.measure == "exact":
        key = F.when(F.col(f"v{j}").isNotNull(), F.xxhash64(F.lit(p.attr), f"v{j}"))
        return rows.select(key.alias("key"), "id", F.lit(1).alias("n"), F.lit(0).alias("pos"), F.array(key).alias("prefix")).where("key is not null")
    n = F.size(f"s{j}").cast("long")
    rows = rows.where(F.size(f"s{j}") > 0)
    if p.measure == "edit":
        rows = rows.where(~is_short(p, n))
    many = n - min_overlap(p, n, n) + 1 if side == "small" else prefix_len(p, n, contained=side != "right")
    if tight and p.measure == "edit":
        many = tight_prefix_len(p, F.col(f"s{j}"), F.col(f"v{j}"))
    prefix = F.transform(F.slice(f"s{j}", 1, F.greatest(many, F.lit(0)).cast("int")), lambda x: F.xxhash64(x, *same))
    more = [F.col(f"{'v' if c == 'value' else c}{j}").alias(c) for c in carry]
    rows = rows.select("id", F.col(f"n{j}").alias("n"), *more, prefix.alias("prefix"))
    names = [c for c in rows.columns if c != "prefix"]
    rows = rows.select(F.posexplode("prefix").alias("pos", "key"), *names, "prefix")
    held = F.get("prefix", F.col("pos") - 1).alias("prev") if previous else F.col("prefix")
    return rows.select("key", "id", "n", "pos", held, *names[2:])


def short_rows(prepared: Prepared, p: Predicate, equal: tuple[Predicate, ...] = ()) -> DataFrame:
    """(id, n, value, short, same) of every text, for the length-key branch of an edit predicate."""
    j = prepared.number(p)
    rows = prepared.df.where(F.col(f"v{j}").isNotNull())
    for e in equal:
        rows = rows.where(F.col(f"v{prepared.number(e)}").isNotNull())
    same = F.xxhash64(F.lit(0), *(F.col(f"v{prepared.number(e)}") for e in equal))
    return rows.select("id", F.col(f"n{j}").alias("n"), F.col(f"v{j}").alias("value"), is_short(p, F.size(f"s{j}")).alias("short"), same.alias("same"))


def prefix_indexes(prepared: Prepared, rule: Rule) -> DataFrame:
    """All indexes of a rule in one table with ``pred``; predicates of one slot and measure share
    the index of the loosest threshold, which serves the tighter ones as well."""
    loose: dict[tuple, Predicate] = {}
    for p in rule.predicates:
        if p.indexable:
            k = (p.slot, p.measure)
            weaker = p.measure == "edit" and k in loose and p.bound > loose[k].bound or p.measure != "edit" and k in loose and p.threshold < loose[k].threshold
            loose[k] = p if k not in loose or weaker else loose[k]
    tables = [index_rows(prepared, p).withColumn("pred", F.lit(i)) for i, p in enumerate(loose.values())]
    out = tables[0]
    for t in tables[1:]:
        out = out.unionByName(t)
    return out


def index_stats(index: DataFrame, by: str = "key") -> DataFrame:
    """One row: entries, rows, largest entry, pairs enumerated, and bytes if broadcast."""
    sizes = index.groupBy(by).agg(F.count(F.lit(1)).alias("b"), F.sum(F.size("prefix") * 8 + 40).alias("bytes"))
    pairs = F.col("b") * (F.col("b") - 1) / 2
    return sizes.agg(F.count(F.lit(1)).alias("entries"), F.sum("b").alias("rows"), F.max("b").alias("largest"), F.sum(pairs.cast("long")).alias("pairs"), F.sum("bytes").alias("bytes"))


def anchor(clause: Clause) -> Predicate | None:
    """The predicate whose index proposes a clause's pairs: the first that can, an equality only if
    there is no other (its values go into the keys). None if only residuals are there."""
    able = [p for p in clause.predicates if p.indexable]
    return next((p for p in able if p.measure != "exact"), able[0] if able else None)


def best_anchor(prepared: Prepared, clause: Clause, sample_rows: int = 20_000) -> Predicate | None:
    """The anchor that meets the fewest pairs, counted on the index of a bounded sample of records;
    only the order of work depends on it."""
    able = [p for p in clause.predicates if p.indexable and p.measure != "exact"]
    if len(able) < 2:
        return anchor(clause)
    total = prepared.df.count()
    few = prepared.df if total <= sample_rows else prepared.df.where(F.pmod(F.xxhash64("id"), F.lit(-(-total // sample_rows))) == 0)
    own = Prepared(few, prepared.slots)
    equal = tuple(p for p in clause.predicates if p.measure == "exact" and p.indexable)
    tables = [index_rows(own, p, equal=equal).select(F.lit(k).alias("k"), "key") for k, p in enumerate(able)]
    sizes = reduce(DataFrame.unionAll, tables).groupBy("k", "key").agg(F.count(F.lit(1)).cast("double").alias("b"))
    pairs = {r["k"]: r["pairs"] for r in sizes.groupBy("k").agg(F.sum(F.col("b") * (F.col("b") - 1)).alias("pairs")).collect()}
    return min(enumerate(able), key=lambda kp: (pairs.get(kp[0], 0.0), kp[0]))[1]


def l_(c: str) -> Column:
    return F.col(f"l_{c}")


def r_(c: str) -> Column:
    return F.col(f"r_{c}")


def sided(df: DataFrame, side: str) -> DataFrame:
    return df.select(*(F.col(c).alias(f"{side}_{c}") for c in df.columns))
