"""Set predicates tested in cells: sets move once for each cell that has pairs of theirs, not for each pair.

Pairs that wide parity sketches rule out leave first, as sketches are small. Records are dealt into blocks of bounded size, partners to the same one where possible: by the smallest id
among a record's partners. A cell is two blocks with the pairs between them. Its elements are numbered exactly,
and its pairs counted on arrays; Spark then compares the similarities as everywhere else."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.filters import min_overlap
from ..functions.measures import holds_shared
from ..plans.rules import SET_MEASURES, Predicate
from ..storage import maybe_broadcast, settle
from .attribute_join import fetch
from .prepare import Prepared

#: Elements that pairs may move when both sets of each pair are fetched; beyond, cells are used.
FETCHED_ELEMENTS = 4 << 20
#: Elements of a block's records, about; a pair counts as PAIR_WEIGHT of them, each of its ends half.
BLOCK_ELEMENTS = 4 << 20
PAIR_WEIGHT = 32
#: Fewest blocks; of the sketches' blocks, the most records and about the most pairs of a cell.
LEAST_BLOCKS, BLOCK_RECORDS, BLOCK_PAIRS = 5, 16_000, 1_000_000
#: Bits of a wide parity sketch.
SKETCH_BITS = 4096
#: Rows (record, cell) up to which they are sent to the sets rather than joined by shuffle.
SENT_ROWS = 1_000_000
#: Elements that are looked up at once.
AT_ONCE = 1 << 22


def cellable(p: Predicate) -> bool:
    return p.measure in SET_MEASURES


def satisfying(pairs: DataFrame, left: Prepared, right: Prepared | None, predicates: list[Predicate]) -> DataFrame:
    """The pairs (id_l, id_r) that meet all of these set predicates. Pairs with few elements, and those of two
    inputs, are tested by fetching both sets of each."""
    slots = sorted({left.number(p) for p in predicates})
    if right is None:
        pairs = settle(pairs.select("id_l", "id_r"), "tested")
        ends, moved = _ends(pairs, left, slots)
        if moved > FETCHED_ELEMENTS and (near := [p for p in predicates if not p.negate]):
            pairs = settle(_sketched(pairs, ends, left, near), "sketched")
            ends, moved = _ends(pairs, left, slots)
        if moved > FETCHED_ELEMENTS:
            found = _counted(pairs, _blocks(ends), left, slots)
            for p in predicates:
                j = left.number(p)
                found = found.where(holds_shared(p, F.col(f"o{j}"), F.col(f"a{j}"), F.col(f"b{j}")))
            return found.select("id_l", "id_r")
    from .verify import predicate_column

    out = fetch(pairs, left, right, predicates)
    for p in predicates:
        out = out.where(predicate_column(p, left))
    return out.select("id_l", "id_r")


def _ends(pairs: DataFrame, left: Prepared, slots: list[int]) -> tuple[DataFrame, int]:
    """(id, label, degree, size) of the records in pairs, and how many elements fetching for each pair moves."""
    ends = pairs.select(F.explode(F.array("id_l", "id_r")).alias("id"), F.least("id_l", "id_r").alias("least"))
    ends = ends.groupBy("id").agg(F.min("least").alias("label"), F.count(F.lit(1)).alias("degree"))
    size = sum(F.col(f"n{j}") for j in slots).cast("long").alias("size")
    ends = settle(ends.join(left.df.select("id", size), "id"), "ends")
    return ends, ends.agg(F.sum(F.col("size") * F.col("degree"))).first()[0] or 0


def _sketched(pairs: DataFrame, ends: DataFrame, left: Prepared, predicates: list[Predicate]) -> DataFrame:
    """The pairs that wide parity sketches allow. Records are dealt by their ids, each sent once to every block."""
    got = ends.agg(F.count(F.lit(1)), F.sum("degree")).first()
    n = max(LEAST_BLOCKS, -(-got[0] // BLOCK_RECORDS), math.isqrt((got[1] or 0) // BLOCK_PAIRS))
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(n)).cast("int")
    cell = lambda a, b: (F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi"))
    slots = sorted({left.number(p) for p in predicates})
    own = left.df.join(maybe_broadcast(ends.select("id"), SENT_ROWS), "id", "left_semi")
    own = own.select("id", *(F.col(f"n{j}").cast("long").alias(f"n{j}") for j in slots), *(F.transform(f"s{j}", lambda x: F.xxhash64(x)).alias(f"s{j}") for j in slots))

    def sketch(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                part = batch.slice(at, 1000)
                out = [part["id"], *(part[f"n{j}"] for j in slots)]
                for j in slots:
                    lists = part[f"s{j}"]
                    owner = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy(zero_copy_only=False))
                    bit = lists.flatten().to_numpy(zero_copy_only=False).view(np.uint64) % SKETCH_BITS
                    odd = np.bincount(owner * SKETCH_BITS + bit.astype(np.int64), minlength=len(lists) * SKETCH_BITS) & 1
                    words = np.packbits(odd.astype(bool)).tobytes()
                    out.append(pa.array([words[k : k + SKETCH_BITS // 8] for k in range(0, len(words), SKETCH_BITS // 8)], pa.binary()))
                yield pa.RecordBatch.from_arrays(out, names=["id", *(f"n{j}" for j in slots), *(f"w{j}" for j in slots)])

    def run(cell: pa.Table, records: pa.Table) -> pa.Table:
        x, y = _places(cell, records)
        keep = np.ones(len(x), bool)
        for p in predicates:
            n = records[f"n{left_number[p]}"].to_numpy()
            words = np.frombuffer(b"".join(records[f"w{left_number[p]}"].to_pylist()), np.uint64).reshape(len(n), -1)
            for at in range(0, len(x), 1 << 15):
                a, b = x[at : at + (1 << 15)], y[at : at + (1 << 15)]
                differ = np.bitwise_count(words[a] ^ words[b]).sum(axis=1, dtype=np.int64)
                keep[at : at + (1 << 15)] &= differ <= n[a] + n[b] - 2 * least_overlap(p, n[a], n[b])
        return cell.select(["id_l", "id_r"]).filter(pa.array(keep))

    left_number = {p: left.number(p) for p in predicates}
    kinds = ", ".join(["id long", *(f"n{j} long" for j in slots), *(f"w{j} binary" for j in slots)])
    records = own.mapInArrow(sketch, kinds).withColumn("to", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).withColumn("at", block("id"))
    records = records.select("*", *cell("at", "to")).drop("at", "to")
    met = pairs.select("id_l", "id_r", *cell(block("id_l"), block("id_r")))
    return met.groupBy("lo", "hi").cogroup(records.groupBy("lo", "hi")).applyInArrow(run, "id_l long, id_r long")


def least_overlap(p: Predicate, n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """``min_overlap`` of each two sizes, computed once for sizes that repeat."""
    both, which = np.unique(np.stack([n, m]), axis=1, return_inverse=True)
    return np.array([min_overlap(p, int(a), int(b)) for a, b in both.T], np.int64)[which.ravel()]


def _places(cell: pa.Table, records: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Where the records of a cell's pairs stand."""
    ids = records["id"].to_numpy()
    order = np.argsort(ids)
    return tuple(order[np.searchsorted(ids, cell[c].to_numpy(), sorter=order)] for c in ("id_l", "id_r"))


def _weight():
    return F.col("size") + F.col("degree") * (PAIR_WEIGHT // 2)


def _blocks(ends: DataFrame) -> DataFrame:
    """(id, block): records of one label share a block, unless they are too many for it."""
    n = max(-(-ends.agg(F.sum(_weight())).first()[0] // BLOCK_ELEMENTS), LEAST_BLOCKS)
    labels = ends.groupBy("label").agg(F.ceil(F.sum(_weight()) / BLOCK_ELEMENTS).alias("parts"))
    own = F.when(F.col("parts") > 1, F.xxhash64("label", F.pmod(F.xxhash64("id"), F.col("parts")))).otherwise(F.pmod(F.xxhash64("label"), F.lit(n)))
    return settle(ends.join(labels, "label").select("id", own.alias("block")), "blocks")


def _counted(pairs: DataFrame, blocks: DataFrame, left: Prepared, slots: list[int]) -> DataFrame:
    """(id_l, id_r, o, a, b for each slot): how many elements the sets share, and how many they have."""
    blocks = maybe_broadcast(blocks, SENT_ROWS)
    for side in ("l", "r"):
        pairs = pairs.join(blocks.select(F.col("id").alias(f"id_{side}"), F.col("block").alias(f"b_{side}")), f"id_{side}")
    pairs = settle(pairs.select("id_l", "id_r", F.least("b_l", "b_r").alias("lo"), F.greatest("b_l", "b_r").alias("hi")), "cells")
    needed = pairs.select(F.explode(F.array("id_l", "id_r")).alias("id"), "lo", "hi").distinct()
    needed = maybe_broadcast(settle(needed, "cell-records"), SENT_ROWS)
    sets = left.df.select("id", *(f"s{j}" for j in slots)).join(needed, "id")

    def run(cell: pa.Table, records: pa.Table) -> pa.Table:
        x, y = _places(cell, records)
        out = [cell["id_l"], cell["id_r"]]
        for j in slots:
            shared, n = shared_elements(records[f"s{j}"], x, y)
            out += [pa.array(shared), pa.array(n[x]), pa.array(n[y])]
        return pa.Table.from_arrays(out, names=names)

    names = ["id_l", "id_r", *(f"{c}{j}" for j in slots for c in "oab")]
    return pairs.groupBy("lo", "hi").cogroup(sets.groupBy("lo", "hi")).applyInArrow(run, ", ".join(f"{c} long" for c in names))


def shared_elements(sets: pa.ChunkedArray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(elements that sets x[k] and y[k] share, for each k; the size of each set)."""
    lists = pa.concat_arrays(sets.chunks)
    n = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    at = np.concatenate([[0], np.cumsum(n)])
    known = lists.flatten().dictionary_encode(null_encoding="encode")
    codes = known.indices.to_numpy(zero_copy_only=False)
    mark = np.zeros(len(known.dictionary), bool)
    shared = np.zeros(len(x), np.int64)
    order = np.argsort(x, kind="stable")
    starts = np.flatnonzero(np.diff(x[order], prepend=-1))
    for a, b in zip(starts, [*starts[1:], len(order)], strict=True):
        i = x[order[a]]
        own = codes[at[i] : at[i + 1]]
        mark[own] = True
        m = max(1, AT_ONCE // max(1, int(n[y[order[a:b]]].max())))
        for some in (order[k : min(k + m, b)] for k in range(a, b, m)):
            hits = np.concatenate([[0], np.cumsum(mark[np.concatenate([codes[at[k] : at[k + 1]] for k in y[some]])])])
            upto = np.concatenate([[0], np.cumsum(n[y[some]])])
            shared[some] = hits[upto[1:]] - hits[upto[:-1]]
        mark[own] = False
    return shared, n
