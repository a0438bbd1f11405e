"""Best-fit packing in bulk-synchronous rounds over runs of equal lengths and equal gaps.

Documents are pieces of 1 to ``capacity`` tokens. Spark counts them by length; sorted, they are
runs of equal length, and the sequences' gaps are runs of equal room, some thousands of both
however many rows there are. A round takes all unplaced pieces of the greatest length at once:

* successor sweep: the gaps from the least one that holds the length on, in ascending order, take
  as many pieces as fit into each (a piece's best gap is the one just filled while it holds
  another), by one prefix sum over the runs;
* conflicts by rank: the sums deal out ranks, so no two pieces claim one place;
* update: what room is left goes back among the sorted gaps; pieces without a gap open sequences.

Rounds of one length keep the outcome that of best-fit decreasing piece by piece, which rounds of
several lengths would not. So the rounds run over runs, in the driver: their state and the plan,
(length, ranks, sequences, offset), are bounded by the capacity. What grows with the input, the rows,
is only counted, ranked inside its length in many small runs (so a length that a third of all
pieces share is spread over tasks) and matched to the plan, in Spark.

Defined cases: a null text counts as empty and is one piece of its end id; a text of any length is
cut into pieces; repeated rows are packed each; an empty table gives no row; columns other than
the id and the text are left out.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import chunks, settle, tidy
from .tokens import coder

CAPACITY, END_ID = 2048, 0
#: Rows of one length that one run of the numbering orders in one task, about, and the runs
#: beyond which they grow with the input instead of becoming more.
RUN_ROWS, RUNS = 500, 200_000


def piece_table(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, end_id: int = END_ID, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32) of every document's ids and end id. A document
    over the capacity is cut into full pieces, with the odd one first."""

    def run(batches):
        code = coder(tokenizer)
        for batch in batches:
            for part in chunks(batch, "text", 1 << 20):
                ids, at = code.encode(part.column(1))
                which, piece, start, length, crc = [], [], [], [], []
                for i in range(part.num_rows):
                    own = np.append(ids[at[i] : at[i + 1]], end_id).astype("<u4")
                    head = len(own) % capacity or capacity
                    cuts = [0, *range(head, len(own), capacity), len(own)]
                    for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
                        which.append(i)
                        piece.append(k)
                        start.append(a)
                        length.append(b - a)
                        crc.append(zlib.crc32(own[a:b].tobytes()))
                cols = [part.column(0).take(pa.array(which, pa.int64())), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc))]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "piece", "start", "length", "ids_crc32"])

    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(tidy(run, "coders"), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, piece int, start long, length long, ids_crc32 long")


@dataclass
class Gaps:
    """Runs of sequences with equal room: the first one's number and how many, by room."""

    room: np.ndarray
    first: np.ndarray
    many: np.ndarray

    @staticmethod
    def of(rows: list[tuple[int, int, int]]) -> Gaps:
        return Gaps(*(np.array([r[k] for r in rows if r[0] and r[2]], np.int64) for k in range(3)))

    def sweep(self, length: int, wanted: int) -> tuple[np.ndarray, np.ndarray]:
        """(runs, pieces that each takes): from the successor of length on, until all wanted
        pieces have a place or the gaps end."""
        k = int(np.searchsorted(self.room, length))
        slots = self.room[k:] // length * self.many[k:]
        given = np.clip(wanted - (np.cumsum(slots) - slots), 0, slots)
        used = np.flatnonzero(given)
        return used + k, given[used]

    def updated(self, gone: np.ndarray, new: Gaps) -> Gaps:
        keep = np.ones(len(self.room), bool)
        keep[gone] = False
        both = [np.concatenate([old[keep], more]) for old, more in ((self.room, new.room), (self.first, new.first), (self.many, new.many))]
        order = np.lexsort((both[1], both[0]))
        return Gaps(*(x[order] for x in both))


def best_fit_plan(counts: dict[int, int], capacity: int = CAPACITY) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """([(length, first rank, how many, first sequence, offset)], sequences) for so many pieces
    of each length, a round for each length."""
    gaps, opened, plan = Gaps.of([]), 0, []
    for length in sorted((k for k, n in counts.items() if n), reverse=True):
        runs, given = gaps.sweep(length, counts[length])
        rows = [(int(gaps.room[r]), int(gaps.first[r]), int(gaps.many[r]), int(g)) for r, g in zip(runs, given, strict=True)]
        left = counts[length] - int(given.sum())
        if left:
            many = -(-left // (capacity // length))
            rows.append((capacity, opened, many, left))
            opened += many
        rank, rest = 0, []
        for room, first, many, taken in rows:
            each = room // length
            full, odd = divmod(taken, each)
            if full:
                plan += [(length, rank + j * full, full, first, capacity - room + j * length) for j in range(each)]
            plan += [(length, rank + full * each + j, 1, first + full, capacity - room + j * length) for j in range(odd)]
            at = first + full + bool(odd)
            rest += [(room - each * length, first, full), (room - odd * length, first + full, int(odd > 0)), (room, at, first + many - at)]
            rank += taken
        gaps = gaps.updated(runs, Gaps.of(rest))
    return plan, opened


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """pieces (a settled table with doc_id, piece and length) with sequence_id and offset."""
    spark = pieces.sparkSession
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    # a length's rows fall into runs by a hash; a run's rank starts where the runs before end
    rows = max(RUN_ROWS, sum(counts.values()) // RUNS)
    spread = F.array(*(F.lit(max(1, -(-counts.get(k, 0) // rows))) for k in range(1, capacity + 1)))
    own = pieces.withColumn("run", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.element_at(spread, F.col("length").cast("int"))))
    sizes = own.groupBy("length", "run").agg(F.count(F.lit(1)).alias("n"))
    sizes = settle(sizes.withColumn("base", F.sum("n").over(Window.partitionBy("length").orderBy("run")) - F.col("n")), "lengths")
    plan, _ = best_fit_plan(counts, capacity)
    key = np.array([p[0] << 44 | p[1] for p in plan], np.int64)
    order = np.argsort(key)
    held = spark.sparkContext.broadcast((key[order], np.array(plan, np.int64).reshape(-1, 5)[order]))
    inside = F.row_number().over(Window.partitionBy("length", "run").orderBy("doc_id", "piece", "ids_crc32")) - 1
    ranked = own.join(sizes.select("length", "run", "base"), ["length", "run"]).withColumn("rank", (F.col("base") + inside).cast("long")).select(*pieces.columns, "rank")

    def run(batches):
        keys, rows = held.value
        for batch in batches:
            if not batch.num_rows:
                continue
            length, rank = (batch.column(batch.schema.get_field_index(c)).to_numpy() for c in ("length", "rank"))
            at = np.searchsorted(keys, (length << 44) | rank, side="right") - 1
            seq = rows[at, 3] + rank - rows[at, 1]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(seq), pa.array(rows[at, 4])], names=[*batch.schema.names[:-1], "sequence_id", "offset"])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema)
    return ranked.mapInArrow(tidy(run), f"{kinds}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    return pack(settle(piece_table(docs, tokenizer, capacity, end_id), "pieces"), capacity)
