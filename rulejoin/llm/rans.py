"""Token ids in files, coded by a static range asymmetric numeral system (rANS).

One frequency table, counted over all documents and scaled to 2^PRECISION, serves every block.
A block holds whole documents in ascending id order; its ids are dealt over LANES interleaved
coders, so numpy codes one id of every lane at a time, and blocks need nothing but the table.
Every CHECKPOINT steps a block notes the coders' states and the place in its word stream: a
reader can start there, or read a block's parts in parallel. Each block carries the checksum
of its coded words and of its ids.

Files are Parquet with one row per block, written by Spark's committed writer (a lost executor
leaves no half file): shard, block, the documents' ids and lengths, and the coded block.

Defined cases: a null text counts as empty and has its end id only; documents with the same id
stand one after another; an empty table writes no block; a text of any length is one document
in one block; columns other than the id and the text are left out.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import maybe_broadcast, new_path, settle, tidy
from .tokens import id_table, id_type

PRECISION, LANES, CHECKPOINT, BLOCK_IDS, END_ID = 20, 1024, 128, 1 << 18, 2
_LOW = np.uint64(1 << 31)
#: Fixed values of a block's head: mark, lanes, ids, words, checkpoint distance, checksums.
_HEAD, _MARK = struct.Struct("<4sIQQIII"), b"RAN1"


class Table:
    """Frequencies scaled to 2^PRECISION, each counted symbol at least 1."""

    def __init__(self, counts: np.ndarray):
        total = int(counts.sum())
        used = counts > 0
        size = 1 << PRECISION
        freq = np.zeros(len(counts), np.int64)
        if total:
            freq[used] = np.maximum(1, counts[used].astype(np.float64) * (size - used.sum()) / total).astype(np.int64)
            freq[int(counts.argmax())] += size - int(freq.sum())
        self.freq = freq.astype(np.uint64)
        self.start = np.concatenate([[0], np.cumsum(freq)[:-1]]).astype(np.uint64)
        self.symbol = np.repeat(np.arange(len(counts), dtype=np.uint32), freq)


def encode_block(ids: np.ndarray, table: Table, lanes: int = LANES) -> bytes:
    """A coded block. Steps are coded last to first, so a reader goes first to last; id i is in
    lane i % lanes of step i // lanes."""
    n = len(ids)
    steps = -(-n // lanes)
    state = np.full(lanes, _LOW, np.uint64)
    words: list[np.ndarray] = []
    states: list[np.ndarray] = []
    shift, mask = np.uint64(PRECISION), np.uint64(0xFFFFFFFF)
    for t in range(steps - 1, -1, -1):
        own = ids[t * lanes : (t + 1) * lanes]
        x = state[: len(own)]
        f = table.freq[own]
        full = x >= f << np.uint64(63 - PRECISION)
        words.append((x[full] & mask).astype("<u4"))
        x = np.where(full, x >> np.uint64(32), x)
        q = x // f
        state[: len(own)] = (q << shift) + (x - q * f) + table.start[own]
        if t % CHECKPOINT == 0:
            states.append(state.copy())
    words.reverse()
    counts = np.array([len(w) for w in words], np.int64)
    place = np.concatenate([[0], np.cumsum(counts)])[: steps : CHECKPOINT].astype("<u8")
    stream = np.concatenate([*words, np.zeros(0, "<u4")]).tobytes()
    marks = np.array(states[::-1], "<u8").tobytes()
    coded = place.tobytes() + marks + stream
    plain = zlib.crc32(ids.astype("<u4").tobytes())
    return _HEAD.pack(_MARK, lanes, n, len(stream) // 4, CHECKPOINT, zlib.crc32(coded), plain) + coded


def decode_block(block: bytes, table: Table, first: int = 0, last: int | None = None) -> np.ndarray:
    """The ids of a block, or those between two of its checkpoints (numbers first to last)."""
    mark, lanes, n, n_words, every, crc, plain = _HEAD.unpack_from(block)
    coded = memoryview(block)[_HEAD.size :]
    if mark != _MARK or zlib.crc32(coded) != crc:
        raise ValueError("damaged block")
    steps = -(-n // lanes)
    marks = -(-steps // every)
    place = np.frombuffer(coded, "<u8", marks)
    states = np.frombuffer(coded, "<u8", marks * lanes, marks * 8).reshape(marks, lanes)
    stream = np.frombuffer(coded, "<u4", n_words, marks * 8 * (1 + lanes))
    last = marks if last is None else min(last, marks)
    out = np.empty(min(n, last * every * lanes) - first * every * lanes if last > first else 0, np.uint32)
    if not len(out):
        return out
    x, at = states[first].astype(np.uint64), int(place[first])
    low_bits, shift = np.uint64((1 << PRECISION) - 1), np.uint64(PRECISION)
    base = first * every * lanes
    for t in range(first * every, min(steps, last * every)):
        lo = t * lanes
        many = min(lanes, n - lo)
        own = x[:many]
        slot = own & low_bits
        s = table.symbol[slot]
        out[lo - base : lo - base + many] = s
        own = table.freq[s] * (own >> shift) + slot - table.start[s]
        need = np.flatnonzero(own < _LOW)
        own[need] = (own[need] << np.uint64(32)) | stream[at : at + len(need)]
        at += len(need)
        x[:many] = own
    if first == 0 and last == marks and zlib.crc32(out.tobytes()) != plain:
        raise ValueError("ids do not match their checksum")
    return out


def token_counts(ids: DataFrame, kind: str) -> np.ndarray:
    """How often each id occurs in a table of ``id_table``."""

    def run(batches):
        total = np.zeros(0, np.int64)
        for batch in batches:
            for blob in batch.column(0):
                own = np.bincount(np.frombuffer(blob.as_buffer(), kind))
                if len(own) > len(total):
                    total = np.append(total, np.zeros(len(own) - len(total), np.int64))
                total[: len(own)] += own
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total))), pa.array(total)], names=["id", "n"])

    rows = ids.select("ids").mapInArrow(tidy(run), "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).where("n > 0").collect()
    out = np.zeros(max((r["id"] for r in rows), default=0) + 1, np.int64)
    for r in rows:
        out[r["id"]] = r["n"]
    return out


BLOCKS = "shard int, block int, doc_ids array<long>, lengths array<long>, n_ids long, coded binary"


def write_ids(docs: DataFrame, path: str, tokenizer: str, end_id: int = END_ID, doc_id: str = "doc_id", text: str = "text") -> Table:
    """Write every document's ids and its end id, by ascending document id, under path. Texts are
    encoded once; the ids, not the texts, are counted and dealt out by document id. Returns the
    shared frequency table, which is written beside the blocks too."""
    spark = docs.sparkSession
    kind = id_type(tokenizer, end_id)
    rows = settle(id_table(docs, tokenizer, end_id, doc_id, text), "token-ids")
    counts = token_counts(rows, kind)
    held = spark.sparkContext.broadcast(Table(counts))

    def run(batches):
        table = held.value
        shard, block = TaskContext.get().partitionId(), 0
        names: list = []
        parts: list[np.ndarray] = []
        size = 0

        def flush():
            ids = np.concatenate(parts)
            return pa.RecordBatch.from_arrays(
                [pa.array([v], t) for v, t in ((shard, pa.int32()), (block, pa.int32()), (names, pa.list_(pa.int64())), ([len(p) for p in parts], pa.list_(pa.int64())), (len(ids), pa.int64()), (encode_block(ids, table), pa.binary()))],
                names=["shard", "block", "doc_ids", "lengths", "n_ids", "coded"],
            )

        for batch in batches:
            for d, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                names.append(d)
                parts.append(np.frombuffer(blob.as_buffer(), kind).astype(np.uint32))
                size += len(parts[-1])
                if size >= BLOCK_IDS:
                    yield flush()
                    block, names, parts, size = block + 1, [], [], 0
        if parts:
            yield flush()

    ordered = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    ordered.mapInArrow(tidy(run), BLOCKS).write.option("compression", "uncompressed").parquet(f"{path}/blocks")
    table = [(i, int(n)) for i, n in enumerate(counts) if n]
    spark.createDataFrame(table, "id long, n long").coalesce(1).write.parquet(f"{path}/table")
    return held.value


def read_table(spark: SparkSession, path: str) -> Table:
    rows = spark.read.parquet(f"{path}/table").collect()
    counts = np.zeros(max((r["id"] for r in rows), default=0) + 1, np.int64)
    for r in rows:
        counts[r["id"]] = r["n"]
    return Table(counts)


def read_ids(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) from the files; start counts the ids before. Shards
    are in id order, so starts come from sums of shards, then of blocks inside a shard."""
    blocks = spark.read.schema(BLOCKS).parquet(f"{path}/blocks")
    held = spark.sparkContext.broadcast(read_table(spark, path))
    sizes = settle(blocks.select("shard", "block", "n_ids"), "blocks")
    shards = sizes.groupBy("shard").agg(F.sum("n_ids").alias("n"))
    shards = shards.select("shard", (F.sum("n").over(Window.partitionBy(F.lit(1)).orderBy("shard")) - F.col("n")).alias("before"))
    inside = F.sum("n_ids").over(Window.partitionBy("shard").orderBy("block")) - F.col("n_ids")
    starts = settle(sizes.withColumn("inside", inside).join(shards, "shard").select("shard", "block", (F.col("before") + F.col("inside")).alias("base")), "starts")

    def run(batches):
        table = held.value
        for batch in batches:
            for shard, block, names, lengths, coded in zip(*(batch.column(k) for k in range(5)), strict=True):
                ids = decode_block(coded.as_buffer(), table)
                cut = np.concatenate([[0], np.cumsum(np.array(lengths.as_py(), np.int64))])
                crc = [zlib.crc32(ids[a:b].astype("<u4").tobytes()) for a, b in zip(cut[:-1], cut[1:], strict=True)]
                n = len(crc)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([shard.as_py()] * n, pa.int32()), pa.array([block.as_py()] * n, pa.int32()), names.values, pa.array(cut[:-1]), pa.array(np.diff(cut)), pa.array(crc, pa.int64())],
                    names=["shard", "block", "doc_id", "at", "n_tokens", "ids_crc32"],
                )

    decoded = blocks.select("shard", "block", "doc_ids", "lengths", "coded").mapInArrow(tidy(run), "shard int, block int, doc_id long, at long, n_tokens long, ids_crc32 long")
    return decoded.join(maybe_broadcast(starts, 500_000), ["shard", "block"]).select("doc_id", (F.col("base") + F.col("at")).alias("start"), "n_tokens", "ids_crc32")


def round_trip(docs: DataFrame, tokenizer: str, end_id: int = END_ID) -> DataFrame:
    path = new_path(docs.sparkSession, "ids")
    write_ids(docs, path, tokenizer, end_id)
    return read_ids(docs.sparkSession, path)
