"""Sharding by a minimax contiguous partition.

Documents with equal texts are one atomic group; groups are ordered by a hash of their text.
The partition into contiguous runs whose largest run is smallest is found by binary search
over the capacity, checking a capacity greedily. The driver never holds the groups: it holds
sums over ranges of the hash (prefixes of it), coarse where no cut can fall and refined, level
by level, where one can, until each range that a cut may split is one group. A level opens
about shards^2 / 2 ranges into 2^STEP each, whatever the number of rows.

Defined cases: a null text counts no bytes and has the group of the empty text; equal rows
ride together; an empty table gives no row; more shards than groups leaves shards empty; a text
of any length is only hashed and measured; columns other than the id and the text are left
out. Groups whose first 60 bits of MD5 agree are one group.
"""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import settle

BITS, STEP = 60, 8
FIELDS = ("first", "last", "size", "bits")
#: Rows that one run of the slot numbering orders in one task, about, and the runs beyond which
#: they grow with the input instead of becoming more.
SLOT_ROWS, RUNS = 500, 200_000


@dataclass
class Ranges:
    """Ranges of the hash in order: first and last key seen, the bytes between, and how many
    leading bits the range's keys share."""

    first: np.ndarray
    last: np.ndarray
    size: np.ndarray
    bits: np.ndarray

    @property
    def single(self) -> np.ndarray:
        return self.first == self.last


def greedy(run: list[int], capacity: int, shards: int, spare: int = 0) -> list[int]:
    """Ends (numbers of ranges) of the shards when each takes as much as fits, and spare ranges
    more. run: running sum with a leading 0. It fits if the last end is len(run) - 1."""
    ends, at = [], 0
    for _ in range(shards):
        at = min(len(run) - 1, bisect_right(run, run[at] + capacity) - 1 + spare)
        ends.append(at)
    return ends


def smallest_capacity(run: list[int], shards: int, least: int, spare: int = 0) -> int:
    lo, hi = max(least, -(-run[-1] // shards)), run[-1]
    while lo < hi:
        mid = (lo + hi) // 2
        if greedy(run, mid, shards, spare)[-1] < len(run) - 1:
            lo = mid + 1
        else:
            hi = mid
    return lo


def even_cuts(run: list[int], shards: int, capacity: int) -> list[int]:
    """Cuts within the capacity, each as near an even share of what is left as it may be, and
    never so early that the rest would not fit the shards behind it."""
    n, need = len(run) - 1, [len(run) - 1]
    for _ in range(shards):  # the earliest start from which the last k shards hold the rest
        goal = run[need[-1]] - capacity
        need.append(max(0, min(need[-1], bisect_right(run, goal - 1) if goal > 0 else 0)))
    ends, at = [], 0
    for k in range(shards, 0, -1):
        want = run[at] + (run[n] - run[at]) / k
        j = bisect_right(run, want) - 1
        if j + 1 <= n and run[j + 1] - want < want - run[j]:
            j += 1
        j = max(j, min(n, at + 1))  # a group beyond any share stands alone, no shard stays empty before it
        most = bisect_right(run, run[at] + capacity) - 1
        at = n if k == 1 else max(at, min(max(j, need[k - 1]), most))
        ends.append(at)
    return ends


def _refine(rows: DataFrame, bits: int, opened: Ranges | None) -> Ranges:
    """Sums by the first bits of the key, inside the opened ranges: their prefixes are few (see
    above) and meet the rows in a broadcast join, those of each length of prefix in one."""
    part = rows.select("key", "size")
    if opened is not None:
        parts = []
        for level in np.unique(opened.bits).tolist():
            zones = (opened.first[opened.bits == level] >> (BITS - level)).tolist()
            zones = rows.sparkSession.createDataFrame([(z,) for z in zones], "zone long")
            parts.append(part.join(F.broadcast(zones), F.shiftright("key", BITS - level) == F.col("zone"), "left_semi"))
        part = reduce(DataFrame.unionAll, parts)
    got = part.groupBy(F.shiftright("key", BITS - bits).alias("p")).agg(F.min("key"), F.max("key"), F.sum("size")).orderBy("p").collect()
    return Ranges(*(np.array([r[i] for r in got], np.int64) for i in (1, 2, 3)), np.full(len(got), bits))


def cut_keys(rows: DataFrame, shards: int) -> tuple[list[int], int]:
    """(first keys of shards 1 and up, capacity) of the best partition of rows (key, size)."""
    bits = STEP
    have = _refine(rows, bits, None)
    while True:
        run = [0, *np.cumsum(have.size).tolist()]
        n = len(have.size)
        biggest_single = int(have.size[have.single].max(initial=0))
        high = smallest_capacity(run, shards, int(have.size.max(initial=0)))
        cuts = even_cuts(run, shards, high) if n else [0] * shards
        if bits >= BITS or have.single.all():
            break
        low = smallest_capacity(run, shards, biggest_single, spare=1)
        touch: set[int] = set()
        for c in cuts:
            touch.update(range(max(0, c - 1), min(n, c + 1)))
        if low < high:  # a cut of any capacity between them falls between these two greedy ends
            for a, b in zip(greedy(run, low, shards), greedy(run, high, shards, 1), strict=True):
                touch.update(range(max(0, a - 1), min(n, b + 1)))
        open_ = [i for i in sorted(touch) if not have.single[i]]
        if not open_:
            break
        bits = min(BITS, bits + STEP)
        fine = _refine(rows, bits, Ranges(*(getattr(have, f)[open_] for f in FIELDS)))
        keep = np.ones(n, bool)
        keep[open_] = False
        merged = [np.concatenate([getattr(have, f)[keep], getattr(fine, f)]) for f in FIELDS]
        order = np.argsort(merged[0])
        have = Ranges(*(m[order] for m in merged))
    ends = cuts[:-1]
    return [int(have.first[e]) if e < len(have.size) else (1 << BITS) for e in ends], high


def shard(docs: DataFrame, shards: int = 16, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot): slots are gapless from 0 in each shard."""
    bytes_ = F.encode(F.coalesce(F.col(text), F.lit("")), "UTF-8")
    key = F.conv(F.substring(F.md5(bytes_), 1, BITS // 4), 16, 10).cast("long")
    rows = settle(docs.select(F.col(doc_id).alias("doc_id"), (F.octet_length(bytes_) + 1).cast("long").alias("size"), F.crc32(bytes_).alias("text_crc32"), key.alias("key")), "keys")
    cuts, _ = cut_keys(rows, shards)
    number = F.lit(0)
    for c in cuts:
        number = number + F.when(F.col("key") >= c, 1).otherwise(0)
    total = rows.count()
    runs = max(1, -(-total // (shards * max(SLOT_ROWS, total // RUNS))))
    placed = rows.withColumn("shard", number.cast("int")).withColumn("run", F.pmod(F.xxhash64("doc_id", "key"), F.lit(runs)))
    counts = placed.groupBy("shard", "run").agg(F.count(F.lit(1)).alias("n"))
    before = counts.withColumn("base", F.sum("n").over(Window.partitionBy("shard").orderBy("run")) - F.col("n")).drop("n")
    inside = F.row_number().over(Window.partitionBy("shard", "run").orderBy("doc_id", "key")) - 1
    return placed.join(before, ["shard", "run"]).select("doc_id", "size", "text_crc32", "shard", (F.col("base") + inside).cast("long").alias("slot"))
