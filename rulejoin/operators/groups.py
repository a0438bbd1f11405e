"""Groups of records with equal sets, and pairs of groups in place of pairs of records.

The pairs of a set predicate are a small table of pairs of groups, however many records share a
set. A pair of records is looked up in it by its two group numbers, so a test against a predicate
moves two numbers, no elements. Only pairs that stay are expanded to records, in chunks of members
that are dealt out evenly, with nothing shuffled afterwards."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import set_similarity
from ..plans.rules import SET_MEASURES, Clause, Predicate, Rule
from ..storage import maybe_broadcast, settle
from .attribute_join import ALL_FILTERS, both_prepared, candidate_pairs, fetch, measured
from .cells import SENT_ROWS, satisfying
from .prepare import Prepared, settled
from .verify import predicate_column, rule_column

#: Elements that the groups of a left side have, at most, to be sent to every worker.
SENT_ELEMENTS = 1 << 20
#: Members of a group that stand in one row when pairs of groups are expanded.
CHUNK = 256


@dataclass
class GroupPairs:
    """pairs: (g_l, g_r), each once and g_l <= g_r within one input, where a group is paired with
    itself as well. members: (id, gid, n, many) of the left records, other: of the right ones, or
    None within one input."""

    pairs: DataFrame
    members: DataFrame
    other: DataFrame | None

    def count(self) -> int:
        """How many pairs of records these are, about: a group is counted with itself in full."""
        many = [m.where("id = gid").select(F.col("gid").alias(f"g_{s}"), F.col("many").alias(f"m_{s}")) for m, s in ((self.members, "l"), (self.members if self.other is None else self.other, "r"))]
        return self.pairs.join(many[0], "g_l").join(many[1], "g_r").agg(F.sum(F.col("m_l") * F.col("m_r"))).first()[0] or 0

    def settled(self) -> GroupPairs:
        return GroupPairs(settle(self.pairs, "group-pairs"), self.members, self.other)

    def keyed(self, pairs: DataFrame) -> DataFrame:
        """pairs of records with g_l, g_r; null where a record has no elements."""
        a, b = F.col("gid").alias("a"), F.col("gid").alias("b")
        out = pairs.join(self.members.select(F.col("id").alias("id_l"), a), "id_l", "left")
        out = out.join((self.members if self.other is None else self.other).select(F.col("id").alias("id_r"), b), "id_r", "left")
        lo, hi = (F.col("a"), F.col("b")) if self.other is not None else (F.least("a", "b"), F.greatest("a", "b"))
        both = F.col("a").isNotNull() & F.col("b").isNotNull()
        return out.withColumns({"g_l": F.when(both, lo), "g_r": F.when(both, hi)}).drop("a", "b")

    def among(self, pairs: DataFrame, how: str = "left_semi") -> DataFrame:
        """The pairs of records that are among these; how: 'left_anti' for those that are not."""
        return self.keyed(pairs).join(self.pairs, ["g_l", "g_r"], how).select(*pairs.columns)

    def expanded(self, *more: str) -> DataFrame:
        """(id_l, id_r, *more) of all pairs of records; more: columns of pairs."""
        alike = F.lit(self.other is None) & (F.col("g_l") == F.col("g_r"))
        out = self.pairs.join(_chunks(self.members, "l"), "g_l").join(_chunks(self.members if self.other is None else self.other, "r"), "g_r")
        out = out.where(~alike | (F.col("c_l") <= F.col("c_r")))
        conf = out.sparkSession.conf
        n = max(int(conf.get("spark.sql.shuffle.partitions")), out.sparkSession.sparkContext.defaultParallelism)
        out = out.repartition(n, "g_l", "c_l", "g_r", "c_r").withColumn("same", alike & (F.col("c_l") == F.col("c_r")))
        out = out.select("same", F.explode("m_l").alias("x"), "m_r", *more).select("same", "x", F.explode("m_r").alias("y"), *more)
        out = out.where(~F.col("same") | (F.col("x") < F.col("y")))
        x, y = (F.col("x"), F.col("y")) if self.other is not None else (F.least("x", "y"), F.greatest("x", "y"))
        return out.select(x.alias("id_l"), y.alias("id_r"), *more)


def _chunks(members: DataFrame, side: str) -> DataFrame:
    """(g, c, m) of a side: the members of each group, CHUNK of them in a row or some more."""
    number = F.pmod(F.xxhash64("id"), F.ceil(F.col("many") / CHUNK)).alias(f"c_{side}")
    return members.select(F.col("gid").alias(f"g_{side}"), number, "id").groupBy(f"g_{side}", f"c_{side}").agg(F.collect_list("id").alias(f"m_{side}"))


def groupable(p: Predicate, right: Prepared | None) -> bool:
    """A containment within one input is left out: ids, not groups, say which record is contained."""
    return p.measure in SET_MEASURES and p.indexable and not (p.measure == "containment" and right is None)


def lone(c: Clause, right: Prepared | None) -> Predicate | None:
    """The predicate of a clause that is nothing but one groupable predicate."""
    return c.predicates[0] if len(c.predicates) == 1 and groupable(c.predicates[0], right) else None


def grouped(side: Prepared, p: Predicate) -> tuple[DataFrame, Prepared]:
    """(id, gid, n, many) of each record, written once, and the first record of each group. Equal
    sets are told by two 64-bit hashes and the size."""
    j = side.number(p)
    same = [F.col(f"n{j}").alias("n"), F.xxhash64(f"s{j}").alias("h1"), F.xxhash64(F.lit(1), f"s{j}").alias("h2")]
    own = side.df.where(F.col(f"n{j}") > 0).select("id", *same)
    held = own.groupBy("n", "h1", "h2").agg(F.min("id").alias("gid"), F.count(F.lit(1)).alias("many"))
    members = settle(own.join(held, ["n", "h1", "h2"]).select("id", "gid", "n", "many"), "groups")
    # sent where they are not too many, so that sets stay where they are
    ids = maybe_broadcast(members.where("id = gid").select("id"), SENT_ROWS)
    firsts = side.df.select("id", f"s{j}", f"n{j}", f"w{j}").join(ids, "id", "left_semi")
    return members, Prepared(firsts, side.slots)


def group_pairs(left: Prepared, right: Prepared | None, p: Predicate, strategy: str, filters: frozenset[str] = ALL_FILTERS, dedup: str = "canonical", tested: bool = True, propose: Callable[[Prepared], DataFrame] | None = None) -> GroupPairs:
    """The pairs of groups that meet a set predicate; tested: False for its candidates. propose:
    another way to candidates within one input."""
    members, firsts = grouped(left, p)
    other, others = (None, None) if right is None else grouped(right, p)
    few = right is not None and (members.where("id = gid").agg(F.sum("n")).first()[0] or 0) <= SENT_ELEMENTS
    if propose:
        found = propose(firsts)
    elif few:  # repeats leave afterwards, so the right side's rows carry no prefix and stay where they are
        found = candidate_pairs(firsts, others, p, "left", "late", filters - {"sketch"})
    else:
        # whole prefixes in every index row would take the square of a long set's prefix
        found = candidate_pairs(firsts, others, p, strategy, "runs" if dedup == "canonical" else dedup, filters)
    if tested and few:
        found = fetch(found, firsts, others, [p], few=True).where(predicate_column(p, left))
    elif tested:
        found = satisfying(found, firsts, others, [p])
    pairs = found.select(F.col("id_l").alias("g_l"), F.col("id_r").alias("g_r"))
    if right is None:
        n = F.col("n")
        whole = set_similarity(p.measure, n, n, n)
        own = members.where("id = gid").where(whole > p.threshold if p.strict else whole >= p.threshold)
        pairs = pairs.unionByName(own.select(F.col("gid").alias("g_l"), F.col("gid").alias("g_r")))
    return GroupPairs(pairs, members, other)


def alike(left: Prepared, rule: Rule) -> tuple[Prepared, DataFrame] | None:
    """The first record of each class of records that are alike in all the rule reads, and (id, gid, n, many) of
    all records (n: 1), where classes have two records or more on average; else None. Classes are told by two
    64-bit hashes. A containment is left out, as in ``groupable``."""
    if any(p.measure == "containment" for p in rule.predicates):
        return None
    read = [c for j in left.slots.values() for c in (f"s{j}", f"v{j}") if c in left.df.columns]
    seen = [x for c in read for x in (F.col(c).isNull(), F.col(c))]
    own = left.df.select("id", F.xxhash64(*seen).alias("h1"), F.xxhash64(F.lit(1), *seen).alias("h2"))
    held = settle(own.groupBy("h1", "h2").agg(F.min("id").alias("gid"), F.count(F.lit(1)).alias("many")), "classes")
    size = held.agg(F.count(F.lit(1)).alias("classes"), F.sum("many").alias("records")).first()
    if 2 * size["classes"] > (size["records"] or 0):
        return None
    members = settle(own.join(held, ["h1", "h2"]).select("id", "gid", F.lit(1).alias("n"), "many"), "groups")
    return settled(Prepared(left.df.join(members.where("id = gid").select("id"), "id", "left_semi"), left.slots)), members


def among_alike(pairs: DataFrame, firsts: Prepared, members: DataFrame, rule: Rule) -> DataFrame:
    """(id_l, id_r) of all records, from the pairs of their classes' first records that satisfy the rule and the
    classes whose records satisfy it among themselves."""
    both = members.where("id = gid and many > 1").select(F.col("gid").alias("id_l"), F.col("gid").alias("id_r"))
    own = fetch(both, firsts, None, rule.predicates).where(rule_column(rule, firsts)).select("id_l", "id_r")
    held = pairs.unionByName(own).select(F.col("id_l").alias("g_l"), F.col("id_r").alias("g_r"))
    return GroupPairs(held, members, None).expanded()


def edit_pairs(df: DataFrame, p: Predicate, strategy: str = "shuffle", dedup: str = "canonical") -> DataFrame:
    """(id_l, id_r, similarity) of an edit predicate within one input: ``attribute_join`` over the first record
    of each text, then expanded, where texts have two records or more on average; else over all records."""
    left = settled(both_prepared(df, Rule.single(p), None)[0])
    text = f"v{left.number(p)}"
    own = left.df.where(F.col(text).isNotNull()).select("id", text)
    held = own.groupBy(text).agg(F.min("id").alias("gid"), F.count(F.lit(1)).alias("many"))
    members = settle(own.join(held, text).select("id", "gid", "many"), "groups")
    groups = members.where("id = gid")
    if 2 * groups.count() > members.count():
        return measured(left, None, p, strategy, dedup)
    firsts = settled(Prepared(left.df.join(groups.select("id"), "id", "left_semi"), left.slots))
    pairs = measured(firsts, None, p, strategy, dedup).select(F.col("id_l").alias("g_l"), F.col("id_r").alias("g_r"), "similarity")
    alike = groups.where("many > 1").select(F.col("gid").alias("g_l"), F.col("gid").alias("g_r"), F.lit(0.0).alias("similarity"))
    return GroupPairs(pairs.unionByName(alike), members, None).expanded("similarity")
