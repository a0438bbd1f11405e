"""Similarity joins on one attribute: prefix index, length and position filters.

A join gives candidate pairs (id_l, id_r), id_l < id_r within one input. A pair that shares
several prefix elements is met several times: ``dedup='canonical'`` keeps it only at its first
shared element (no shuffle), ``'late'`` drops repeats afterwards, as the baseline does, and
``'none'`` leaves them; ``'runs'`` keeps it where a run of shared elements starts, for which an index row carries
the one element before its own instead of the whole prefix, and drops what repeats are left afterwards. Filters: length, position, 'sketch' (parity sketches travel with the index
rows), and for edit distances 'chars' (character counts do) and 'mismatch' (shorter prefixes). Within one input and with a symmetric measure, the index side keeps the shorter
prefix that the smaller record of a pair needs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.filters import chars_ok, length_ok, min_overlap, position_ok, sketch_ok, sketch_words
from ..functions.measures import holds, set_similarity
from ..plans.rules import SET_MEASURES, Predicate, Rule
from ..storage import maybe_broadcast, settle
from .prepare import SIZED, Prepared, heavy_lists, index_rows, l_, prepare, r_, short_rows, sided

#: Rows under one key beyond which the shuffled join splits the key into a grid of chunks.
HOT_KEY = 2000
#: Hot keys up to which their table (16 bytes each) is broadcast; it is joined by shuffle beyond.
HOT_KEYS = 100_000


def meets(p: Predicate, dedup: str, filters: frozenset[str]) -> Column:
    """The filters on two index rows of one key; canonical: the key is the first shared one."""
    ok = F.lit(True)
    if "length" in filters:
        ok = ok & length_ok(p, l_("n"), r_("n"))
    if "sketch" in filters and p.measure in SET_MEASURES:
        ok = ok & sketch_ok(p, l_("n"), r_("n"), sketch_words(l_("w")), sketch_words(r_("w")))
    if "chars" in filters and p.measure == "edit":
        ok = ok & chars_ok(p, l_("w"), r_("w"))
    if dedup == "canonical":
        ok = ok & (F.element_at(F.array_intersect(l_("prefix"), r_("prefix")), 1) == l_("key"))
    if dedup == "runs":
        ok = ok & F.coalesce(l_("prev") != r_("prev"), F.lit(True))
    if "position" in filters and p.measure in SET_MEASURES and p.measure != "overlap_coefficient":
        if dedup == "canonical":
            ok = ok & position_ok(p, l_("n"), r_("n"), l_("pos"), r_("pos"))
        else:  # holds at any shared element: up to min(pos) others may stand before it
            most = F.least(l_("n") - l_("pos"), r_("n") - r_("pos")) + F.least(l_("pos"), r_("pos"))
            ok = ok & (most >= min_overlap(p, l_("n"), r_("n")))
    return ok


def salted(index_l: DataFrame, index_r: DataFrame, most: int = HOT_KEY, *, within: bool = False) -> tuple[DataFrame, DataFrame]:
    """Both sides with columns cell_l, cell_r: a key of many rows on either side becomes a grid in
    which each pair of chunks meets once, in a task of its own. Other keys have the one cell
    (0, 0). The hot keys are one settled table, so both sides see the same ones. within: the right
    side's rows are among the left's, so counting those is enough."""
    grid = lambda c: F.greatest(F.ceil(F.col(c) / most), F.lit(1)).cast("int")
    sizes = index_l.select("key", F.lit(1).alias("a"), F.lit(int(within)).alias("b"))
    sizes = sizes if within else sizes.unionByName(index_r.select("key", F.lit(0).alias("a"), F.lit(1).alias("b")))
    sizes = sizes.groupBy("key").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    sizes = sizes.where((F.greatest("a", "b") > most) & (F.least("a", "b") > 0)).select("key", grid("a").alias("grid_l"), grid("b").alias("grid_r"))
    hot = maybe_broadcast(settle(sizes, "hot-keys"), HOT_KEYS)
    out = []
    for df, side, other in ((index_l, "l", "r"), (index_r, "r", "l")):
        df = df.join(hot, "key", "left").withColumns({g: F.coalesce(g, F.lit(1)) for g in ("grid_l", "grid_r")})
        df = df.withColumn(f"cell_{side}", F.pmod(F.xxhash64("id", F.lit(side)), F.col(f"grid_{side}")).cast("int"))
        out.append(df.withColumn(f"cell_{other}", F.explode(F.sequence(F.lit(0), F.col(f"grid_{other}") - 1))).drop("grid_l", "grid_r"))
    return out[0], out[1]


def sided_join(left: DataFrame, right: DataFrame, strategy: str, condition: Column, within: bool = False) -> DataFrame:
    """Rows with key (and id) of both sides that meet the condition, by strategy."""
    keys = ["key"]
    if strategy == "shuffle":
        left, right = salted(left, right, within=within)
        keys = ["key", "cell_l", "cell_r"]
    left, right = sided(left, "l"), sided(right, "r")
    if strategy == "broadcast":
        right = F.broadcast(right)
    elif strategy == "left":
        left = F.broadcast(left)
    elif strategy == "shuffle":
        right = right.hint("merge")
    on = condition
    for k in keys:
        on = (l_(k) == r_(k)) & on
    return left.join(right, on)


def index_join(index_l: DataFrame, index_r: DataFrame, p: Predicate, strategy: str, dedup: str, selfjoin: bool, filters: frozenset[str], small: bool = False) -> DataFrame:
    """small: index_r holds the prefixes of smaller records, so a pair's larger one comes from the
    left."""
    on = meets(p, dedup, filters)
    if "value" in index_l.columns:
        on = on & holds(p, l_("value"), r_("value"))
    if small:
        on = ((l_("n") > r_("n")) | ((l_("n") == r_("n")) & (l_("id") < r_("id")))) & on
    elif selfjoin:
        on = (l_("id") < r_("id")) & on
    pairs = sided_join(index_l, index_r, strategy, on, selfjoin and p.measure != "containment").select(l_("id").alias("id_l"), r_("id").alias("id_r"))
    return pairs.select(F.least("id_l", "id_r").alias("id_l"), F.greatest("id_l", "id_r").alias("id_r")) if small else pairs


def short_join(left: DataFrame, right: DataFrame, p: Predicate, selfjoin: bool, strategy: str = "shuffle") -> DataFrame:
    """Pairs that meet the predicate, of which at least one text is too short for grams. The short
    text probes the lengths around its own; a pair of two short ones comes from its left. The
    values are compared in the join, whose keys (length, equal values) are split where hot."""
    span = F.explode(F.sequence(F.greatest(F.col("n") - p.bound, F.lit(0)), F.col("n") + p.bound))

    def probe(a: DataFrame, b: DataFrame, both: bool) -> DataFrame:
        x = a.where("short").withColumn("want", span).select(F.xxhash64("want", "same").alias("key"), "id", "value")
        y = (b if both else b.where("not short")).select(F.xxhash64("n", "same").alias("key"), "id", "value")
        return sided_join(x, y, "shuffle" if strategy == "shuffle" else "plain", holds(p, l_("value"), r_("value"))).select(l_("id").alias("a"), r_("id").alias("b"))

    one = probe(left, right, True).select(F.col("a").alias("id_l"), F.col("b").alias("id_r"))
    if selfjoin:
        return one.where("id_l <> id_r").select(F.least("id_l", "id_r").alias("id_l"), F.greatest("id_l", "id_r").alias("id_r")).distinct()
    return one.unionByName(probe(right, left, False).select(F.col("b").alias("id_l"), F.col("a").alias("id_r")))


ALL_FILTERS = frozenset({"length", "position"})


#: Longest text that index rows of an edit predicate carry, so that the join itself compares.
CARRIED_CHARS = 64


def short_values(prepared: Prepared, p: Predicate) -> bool:
    """Whether all values of an edit predicate are short enough to travel with the index."""
    return (prepared.df.agg(F.max(f"n{prepared.number(p)}")).first()[0] or 0) <= CARRIED_CHARS


def candidate_pairs(
    left: Prepared,
    right: Prepared | None,
    p: Predicate,
    strategy: str = "shuffle",
    dedup: str = "canonical",
    filters: frozenset[str] = ALL_FILTERS,
    equal: tuple[Predicate, ...] = (),
    carry: bool = False,
) -> DataFrame:
    """Candidates of one indexable predicate; with equal, of it and those equalities. carry: an
    edit predicate's values travel with the index and are compared there."""
    own = right or left
    small = right is None and p.measure in SIZED and dedup in ("canonical", "runs")
    edits = p.measure == "edit"
    more = (*(("w",) if p.measure != "exact" and ("chars" if edits else "sketch") in filters else ()), *(("value",) if carry and edits else ()))
    rows = [index_rows(side, p, which, equal, more, "mismatch" in filters, dedup == "runs") for side, which in ((left, "both"), (own, "small" if small else "right"))]
    pairs = index_join(*rows, p, strategy, dedup, right is None, filters, small)
    pairs = pairs.dropDuplicates(["id_l", "id_r"]) if dedup in ("late", "runs") else pairs
    if p.measure == "edit":
        pairs = pairs.unionByName(short_join(short_rows(left, p, equal), short_rows(own, p, equal), p, right is None, strategy))
    return pairs


def all_pairs(left: Prepared, right: Prepared | None, most_rows: int = 20_000) -> DataFrame:
    """Every pair, for a clause that no index can look up; refuses larger inputs."""
    for side in (left, right or left):
        if side.df.limit(most_rows + 1).count() > most_rows:
            raise ValueError(f"a clause without an indexable predicate is limited to {most_rows} records a side")
    pairs = left.df.select(F.col("id").alias("id_l")).crossJoin((right or left).df.select(F.col("id").alias("id_r")))
    return pairs.where("id_l < id_r") if right is None else pairs


def both_prepared(df: DataFrame, rule: Rule, right: DataFrame | None) -> tuple[Prepared, Prepared | None]:
    """Both inputs with their elements in one order."""
    heavy = heavy_lists(df, rule)
    return prepare(df, rule, heavy=heavy), None if right is None else prepare(right, rule, heavy=heavy)


def set_prefix_join(df: DataFrame, p: Predicate, right: DataFrame | None = None, **options) -> DataFrame:
    """Candidates of a set-similarity predicate on one attribute."""
    if p.measure not in SET_MEASURES:
        raise ValueError(f"{p.measure} is not a set measure")
    return _join(df, p, right, **options)


def edit_prefix_join(df: DataFrame, p: Predicate, right: DataFrame | None = None, **options) -> DataFrame:
    """Candidates of an edit-distance predicate on one attribute."""
    if p.measure != "edit":
        raise ValueError(f"{p.measure} is not the edit distance")
    return _join(df, p, right, **options)


def _join(df: DataFrame, p: Predicate, right: DataFrame | None, **options) -> DataFrame:
    return candidate_pairs(*both_prepared(df, Rule.single(p), right), p, **options)


def attribute_join(df: DataFrame, p: Predicate, right: DataFrame | None = None, strategy: str = "shuffle", dedup: str = "canonical") -> DataFrame:
    """(id_l, id_r, similarity) of the pairs that meet the predicate; edit gives the distance."""
    return measured(*both_prepared(df, Rule.single(p), right), p, strategy, dedup)


def measured(left: Prepared, other: Prepared | None, p: Predicate, strategy: str = "shuffle", dedup: str = "canonical") -> DataFrame:
    """``attribute_join`` of prepared records."""
    filters = ALL_FILTERS | {"sketch"} if dedup == "canonical" else ALL_FILTERS
    pairs = fetch(candidate_pairs(left, other, p, strategy, dedup, filters), left, other, [p])
    j = left.number(p)
    if p.measure in SET_MEASURES:
        pairs = pairs.withColumn("o", F.size(F.array_intersect(l_(f"s{j}"), r_(f"s{j}"))))
        s = set_similarity(p.measure, F.col("o"), l_(f"n{j}"), r_(f"n{j}"))
        return pairs.where(s > p.threshold if p.strict else s >= p.threshold).select("id_l", "id_r", s.alias("similarity"))
    pairs = pairs.where(holds(p, l_(f"v{j}"), r_(f"v{j}")))
    value = F.levenshtein(l_(f"v{j}"), r_(f"v{j}")).cast("double") if p.measure == "edit" else F.lit(1.0)
    return pairs.select("id_l", "id_r", value.alias("similarity"))


def fetch(pairs: DataFrame, left: Prepared, right: Prepared | None, predicates: list[Predicate], broadcast: bool = False, narrow: bool = False, few: bool = False) -> DataFrame:
    """pairs with the prepared columns of both sides that the predicates need; narrow: those that
    their lossless filters need; few: the left side is small and sent last, so no set is shuffled twice."""
    own = right or left
    need = list(dict.fromkeys(c for p in predicates for c in (left.narrow(p) if narrow else left.columns(p))))
    hint = F.broadcast if broadcast else (lambda x: x)
    a = hint(left.df.select(F.col("id").alias("id_l"), *(F.col(c).alias(f"l_{c}") for c in need)))
    b = hint(own.df.select(F.col("id").alias("id_r"), *(F.col(c).alias(f"r_{c}") for c in need)))
    return pairs.join(b, "id_r").join(F.broadcast(a), "id_l") if few else pairs.join(a, "id_l").join(b, "id_r")


def pruned(pairs: DataFrame, left: Prepared, right: Prepared | None, predicates: list[Predicate]) -> DataFrame:
    """The pairs that the sizes, sketches and character counts of set and edit predicates allow,
    before their elements move."""
    own = [p for p in predicates if p.measure in (*SET_MEASURES, "edit") and not p.negate]
    if not own:
        return pairs
    ok = F.lit(True)
    for p in own:
        j = left.number(p)
        n = l_(f"n{j}"), r_(f"n{j}")
        w = l_(f"w{j}"), r_(f"w{j}")
        ok = ok & length_ok(p, *n) & (chars_ok(p, *w) if p.measure == "edit" else sketch_ok(p, *n, *map(sketch_words, w)))
    return fetch(pairs, left, right, own, narrow=True).where(ok).select("id_l", "id_r")


def entry_join(prepared: Prepared, p: Predicate, largest: int = 5000) -> DataFrame:
    """The index-entry form: each entry's members are gathered and its pairs flat-mapped. Entries
    of more rows than largest go through the salted index join; the results are united."""
    index = index_rows(prepared, p)
    big = index.groupBy("key").agg(F.count(F.lit(1)).alias("b")).where(F.col("b") > largest).select("key")
    large = index.join(F.broadcast(big), "key", "left_semi")
    split = index_join(large, large, p, "shuffle", "none", True, frozenset({"length"}))
    rows = index.join(F.broadcast(big), "key", "left_anti").groupBy("key").agg(F.array_sort(F.collect_list(F.struct("id", "n", "pos"))).alias("m"))
    rows = rows.select(F.posexplode("m").alias("i", "a"), "m").select("a", F.explode(F.slice("m", F.col("i") + 2, F.size("m"))).alias("b"))
    ok = length_ok(p, F.col("a.n"), F.col("b.n"))
    rows = rows.where(F.col("a.id") < F.col("b.id")).where(ok).select(F.col("a.id").alias("id_l"), F.col("b.id").alias("id_r"))
    return rows.unionByName(split).distinct()
