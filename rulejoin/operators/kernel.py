"""The record-by-record kernel: all indexes of a rule, broadcast as flat arrays, and a walk over
the rule for each record. It is the literal record-parallel form of the fused join, and the
definition of its counters; the DataFrame forms scale further.

A record's candidates come from the index of the predicate at hand, less those that an earlier
clause accepted (by filters) and those that failed an earlier predicate of the clause; what is
left is probed with the filters. An empty candidate set stays empty: only the first predicate of
a clause may fill it (``empty_restart`` gives the other reading, in which a later one refills it).
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache, reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.filters import is_short, length_ok, min_overlap, prefix_len, suffix_ok
from ..plans.rules import SET_MEASURES, Predicate, Rule
from ..storage import settle
from .prepare import Prepared
from .verify import verify

#: Bytes of prefix elements that the driver gathers and broadcasts, at most. Building an index takes its Python
#: up to PEAK times as many.
KERNEL_BYTES = 128 << 20
PEAK = 2.7
#: Pairs that a worker gathers, about, before it hands them on.
ROWS = 100_000


@dataclass
class FlatIndex:
    """One predicate on one side: for each record its size and the numbers of its prefix elements
    (CSR), and for each element the records that have it and where it stands in them (CSR). Both
    sides number alike. whole: all elements' hashes of each record, ascending (CSR), where the
    suffix filter is asked for."""

    size: np.ndarray
    grams: np.ndarray
    at: np.ndarray
    element: np.ndarray
    entry_at: np.ndarray
    record: np.ndarray
    place: np.ndarray
    whole: tuple[np.ndarray, np.ndarray] | None = None

    def elements(self, i: int) -> np.ndarray:
        values, at = self.whole
        return values[at[i] : at[i + 1]]

    def prefix(self, i: int) -> np.ndarray:
        return self.element[self.at[i] : self.at[i + 1]]

    def holders(self, elements: np.ndarray, least: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(records from number least on that have one of the elements, the first they have, its place in them)."""
        spans = [(self.entry_at[e] + np.searchsorted(self.record[self.entry_at[e] : self.entry_at[e + 1]], least), self.entry_at[e + 1]) for e in elements]
        if not spans:
            none = np.zeros(0, np.int64)
            return none, none, none
        found, first = np.unique(np.concatenate([self.record[a:b] for a, b in spans]), return_index=True)
        which = np.repeat(np.arange(len(spans)), [b - a for a, b in spans])
        place = np.concatenate([self.place[a:b] for a, b in spans])
        return found.astype(np.int64), which[first], place[first].astype(np.int64)


def _whole(side: Prepared, p: Predicate) -> tuple[np.ndarray, np.ndarray]:
    """All elements' hashes of each record, ascending, and where each record's start."""
    hashes = F.array_sort(F.transform(f"s{side.number(p)}", lambda x: F.xxhash64(x)))
    rows = side.df.select("id", F.coalesce(hashes, F.array().cast("array<bigint>")).alias("e")).toArrow()
    lists = rows["e"].combine_chunks().take(pa.array(np.argsort(rows["id"].to_numpy())))
    return lists.flatten().to_numpy(), np.concatenate([[0], np.cumsum(np.diff(lists.offsets.to_numpy()))])


def flat_indexes(left: Prepared, right: Prepared | None, p: Predicate, suffix: bool = False) -> tuple[FlatIndex, FlatIndex]:
    """The probing and the indexed side of a predicate; within one input they are one, but for a
    containment, whose indexed side is indexed whole. suffix: with all elements of set records."""
    j = left.number(p)
    n = F.size(f"s{j}").cast("long")

    def lists(side: Prepared, contained: bool):
        part = F.transform(F.slice(f"s{j}", 1, prefix_len(p, n, contained=contained).cast("int")), lambda x: F.xxhash64(x))
        part = F.when(n > 0, part).otherwise(F.array().cast("array<bigint>"))
        rows = side.df.select("id", F.coalesce(f"n{j}", F.lit(0)).alias("n"), n.alias("g"), part.alias("p")).toArrow()
        order = np.argsort(rows["id"].to_numpy())
        prefixes = rows["p"].combine_chunks().take(pa.array(order))
        return rows["n"].to_numpy()[order].astype(np.int64), rows["g"].to_numpy()[order], np.diff(prefixes.offsets.to_numpy()), prefixes.flatten().to_numpy()

    one = right is None and p.measure != "containment"
    sides = [lists(left, True)] if one else [lists(left, True), lists(right or left, False)]
    values, numbers = np.unique(np.concatenate([x[3] for x in sides]), return_inverse=True)
    out = []
    whole = [_whole(side, p) if suffix and p.measure in SET_MEASURES else None for side in ([left] if one else [left, right or left])]
    for x, own, every in zip(sides, np.split(numbers, np.cumsum([len(x[3]) for x in sides])[:-1]), whole, strict=True):
        owner = np.repeat(np.arange(len(x[0])), x[2])
        entries = np.concatenate([[0], np.cumsum(np.bincount(own, minlength=len(values)))])
        at = np.concatenate([[0], np.cumsum(x[2])])
        order = np.argsort(own, kind="stable")
        place = np.arange(len(own)) - np.repeat(at[:-1], x[2])
        out.append(FlatIndex(x[0], x[1], at, own.astype(np.int32), entries, owner[order].astype(np.int32), place[order].astype(np.int32), every))
    return out[0], out[-1]


@lru_cache(1 << 18)
def _bounds(p: Predicate, nx: int, ny: int) -> tuple[bool, int]:
    """Whether the sizes allow a match, and how many elements it must share."""
    return length_ok(p, nx, ny), 0 if p.measure == "edit" else min_overlap(p, nx, ny)


def passes(p: Predicate, probe: FlatIndex, ix: FlatIndex, i: int, hits: np.ndarray, first: np.ndarray, place: np.ndarray, suffix: int = 0) -> np.ndarray:
    """Which of the hits pass the filters of a predicate; first and place: where the first shared
    element stands in both. suffix: how deep the suffix filter splits the sets (0: not at all)."""
    if not len(hits):
        return np.zeros(0, bool)
    nx = int(probe.size[i])
    sizes, which = np.unique(ix.size[hits], return_inverse=True)
    bounds = [_bounds(p, nx, int(n)) for n in sizes]
    ok = np.array([b[0] for b in bounds])[which]
    if p.measure == "edit":
        return ok
    least = np.array([b[1] for b in bounds])[which]
    ok &= np.minimum(nx - first, sizes[which] - place) >= least
    if suffix:
        for k in np.flatnonzero(ok):
            ok[k] = suffix_ok(p, probe.elements(i), ix.elements(int(hits[k])), suffix)
    return ok


def walk(rule: Rule, indexes: dict[Predicate, tuple[FlatIndex, FlatIndex]], i: int, prune_or: bool = True, prune_and: bool = True, empty_restart: bool = False, least: int = 0, suffix: int = 0, counted: bool = True) -> tuple[np.ndarray, dict[str, int]]:
    """(accepted candidates from number least on, counts) of record i; counted: False leaves out
    what only the counts need."""
    none = np.zeros(0, np.int64)
    accepted = none
    count = {"probes": 0, "pruned_or": 0, "pruned_and": 0}
    for c in rule.clauses:
        alive: np.ndarray | None = None
        for p in (q for q in c.predicates if q.indexable):
            if alive is not None and not len(alive) and not counted and not empty_restart:
                break
            probe, ix = indexes[p]
            hits, first, place = ix.holders(probe.prefix(i), least)
            if p.measure == "edit":
                hits = np.union1d(hits, _short_partners(p, probe, ix, i, least))
                first = place = np.zeros(len(hits), np.int64)
            if prune_or and len(accepted):
                new = ~np.isin(hits, accepted, assume_unique=True)
                count["pruned_or"] += len(hits) - int(new.sum())
                hits, first, place = hits[new], first[new], place[new]
            if alive is not None and not (empty_restart and not len(alive)):
                kept = np.isin(hits, alive, assume_unique=True)
                count["pruned_and"] += len(hits) - int(kept.sum())
                if prune_and:
                    hits, first, place = hits[kept], first[kept], place[kept]
            count["probes"] += len(hits)
            good = hits[passes(p, probe, ix, i, hits, first, place, suffix)]
            alive = good if alive is None or prune_and else np.intersect1d(good, alive, assume_unique=True)
        accepted = np.union1d(accepted, none if alive is None else alive)
    return accepted, count


def _short_partners(p: Predicate, probe: FlatIndex, ix: FlatIndex, i: int, least: int) -> np.ndarray:
    near = np.abs(ix.size[least:] - probe.size[i]) <= p.bound
    if not is_short(p, probe.grams[i]):
        near &= is_short(p, ix.grams[least:])
    return np.flatnonzero(near) + least


def _index_bytes(side: Prepared, wanted: list[Predicate], suffix: int) -> int:
    size = lambda p: F.size(f"s{side.number(p)}").cast("long")
    sizes = [F.sum(F.least(size(p), prefix_len(p, size(p), contained=False)) * 24 + 64) for p in wanted]
    if suffix:
        sizes += [F.sum(size(p) * 8) for p in wanted if p.measure in SET_MEASURES]
    return sum(v or 0 for v in side.df.agg(*(x.alias(str(k)) for k, x in enumerate(sizes))).first())


def _ids(side: Prepared) -> np.ndarray:
    return np.sort(side.df.select("id").toArrow()["id"].to_numpy())


def _ranges(side: Prepared, blocks: int) -> list[Prepared]:
    """The records in so many ranges of ids, about equally many in each."""
    ids = _ids(side)
    cuts = sorted({int(ids[len(ids) * k // blocks]) for k in range(1, blocks)}) if len(ids) else []
    lows, highs = [None, *cuts], [*cuts, None]
    inside = lambda a, b: (F.lit(True) if a is None else F.col("id") >= a) & (F.lit(True) if b is None else F.col("id") < b)
    return [Prepared(side.df.where(inside(a, b)), side.slots) for a, b in zip(lows, highs, strict=True)]


def kernel_candidates(
    prepared: Prepared,
    rule: Rule,
    right: Prepared | None = None,
    prune_or: bool = True,
    prune_and: bool = True,
    empty_restart: bool = False,
    most_bytes: int = KERNEL_BYTES,
    suffix: int = 0,
    counted: bool = True,
) -> DataFrame:
    """(id_l, id_r, probes, pruned_or, pruned_and): candidates after filters, within one input or
    against right; counts stand on rows of their own, with null ids. suffix: the depth of the suffix
    filter on sets, for which all their elements are sent. counted: False leaves counts incomplete.

    Indexes beyond most_bytes are met range by range of the ids, each two ranges once, written to the
    shared folder one after another; counts add up, as each of them is a sum over pairs. Only
    empty_restart asks about all candidates of a record at once, so it is refused there."""
    if any(p.measure == "exact" for p in rule.predicates):
        raise ValueError("the kernel indexes sets and edit distances; use the DataFrame forms with exact predicates")
    if any(not any(p.indexable for p in c.predicates) for c in rule.clauses):
        raise ValueError("the kernel needs an indexable predicate in each clause")
    wanted = list(dict.fromkeys(p for p in rule.predicates if p.indexable))
    size = sum(_index_bytes(side, wanted, suffix) for side in (prepared, *([right] if right else [])))
    options = (prune_or, prune_and, empty_restart, suffix, counted)
    if size <= most_bytes:
        return _within(prepared, rule, right, wanted, *options)[0]
    if empty_restart:
        raise ValueError(f"indexes of {size} bytes are too large to broadcast; use strategy 'shuffle'")
    lefts = _ranges(prepared, -(-2 * size // most_bytes))
    rights = lefts if right is None else _ranges(right, len(lefts))
    parts = []
    for k, a in enumerate(lefts):
        for b in rights[k:] if right is None else rights:
            found, held = _within(a, rule, None if a is b else b, wanted, *options)
            parts.append(settle(found, "kernel"))
            held.destroy()
    return reduce(DataFrame.unionByName, parts)


def _within(prepared: Prepared, rule: Rule, right: Prepared | None, wanted: list[Predicate], prune_or: bool, prune_and: bool, empty_restart: bool, suffix: int, counted: bool):
    """(candidates and counts, the broadcast of the indexes)."""
    spark = prepared.df.sparkSession
    ids = _ids(prepared)
    other = ids if right is None else _ids(right)
    held = spark.sparkContext.broadcast((ids, other, rule, {p: flat_indexes(prepared, right, p, suffix > 0) for p in wanted}))
    selfjoin = right is None

    def run(batches):
        ids, other, rule, indexes = held.value
        for batch in batches:
            found, second, counts = [], [], {"probes": 0, "pruned_or": 0, "pruned_and": 0}
            for i in np.searchsorted(ids, batch.column(0).to_numpy()):
                got, own = walk(rule, indexes, int(i), prune_or, prune_and, empty_restart, int(i) + 1 if selfjoin else 0, suffix, counted)
                found.append(np.full(len(got), ids[i]))
                second.append(other[got])
                counts = {k: v + own[k] for k, v in counts.items()}
                if sum(map(len, found)) > ROWS:
                    yield _rows(found, second, counts)
                    found, second, counts = [], [], dict.fromkeys(counts, 0)
            yield _rows(found, second, counts)

    return prepared.df.select("id").repartition(spark.sparkContext.defaultParallelism).mapInArrow(run, "id_l long, id_r long, probes long, pruned_or long, pruned_and long"), held


def _rows(found: list[np.ndarray], second: list[np.ndarray], counts: dict[str, int]) -> pa.RecordBatch:
    n = sum(map(len, found))
    ids = [pa.concat_arrays([pa.array(np.concatenate([np.zeros(0, np.int64), *x]), pa.int64()), pa.nulls(1, pa.int64())]) for x in (found, second)]
    return pa.RecordBatch.from_arrays([*ids, *(pa.array(np.append(np.zeros(n, np.int64), v)) for v in counts.values())], names=["id_l", "id_r", *counts])


def kernel_rule_join(prepared: Prepared, rule: Rule, right: Prepared | None = None, **options) -> DataFrame:
    pairs = kernel_candidates(prepared, rule, right, counted=False, **options).where("id_l is not null").select("id_l", "id_r")
    return verify(pairs, prepared, rule, right)
