"""Helpers that the operators of this subpackage share."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

from ..storage import discard, discard_all, maybe_broadcast, new_path, settle, shared_dir

__all__ = ["CHUNK_BYTES", "WORD", "chunks", "discard", "discard_all", "maybe_broadcast", "mix", "new_path", "release", "settle", "shared_dir", "span_hash", "split_words", "tidy", "utf8"]

#: Bytes of text that the numpy kernels look at together.
CHUNK_BYTES = 4 << 20
#: The contracts' word: a run without ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


#: What a Python worker holds beyond a task, by name: how it lets go of it.
_held: dict[str, Callable[[], None]] = {}


def release(*but: str) -> None:
    """Let go of what is held, except what is named, and give freed memory back. It stands in the
    module, as a function that Spark sends to a worker brings copies of the tables it names."""
    _powers.clear()
    for name, forget in _held.items():
        if name not in but:
            forget()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not glibc
        pass


def tidy(run: Callable[[Iterator], Iterator], *holds: str) -> Callable[[Iterator], Iterator]:
    """run for mapInArrow, before and after which the worker lets go of all it holds but what is
    named, as Spark keeps Python workers for later tasks, of other operators too."""

    def kept(batches):
        release(*holds)
        try:
            yield from run(batches)
        finally:
            release(*holds)

    return kept


def utf8(array: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string array, nulls as empty; the offsets start at 0."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    if array.null_count:
        array = array.fill_null("")
    if len(array) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(array.type) or pa.types.is_large_binary(array.type)
    _, offs, data = array.buffers()
    at = np.frombuffer(offs, np.int64 if wide else np.int32)[array.offset : array.offset + len(array) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def chunks(batch: pa.RecordBatch, column: str, most: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of batch of about so many bytes in the column; a longer value stands alone."""
    k = batch.schema.get_field_index(column)
    lens = np.diff(utf8(batch.column(k))[1])
    if not len(lens):
        return
    part = (np.cumsum(lens) - lens) // most
    cuts = np.flatnonzero(np.diff(part)) + 1
    for a, b in zip([0, *cuts], [*cuts, len(lens)], strict=True):
        yield batch.slice(int(a), int(b - a))


def split_words(raw: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, words before each text) of the words of concatenated texts."""
    n = len(raw)
    inside = np.zeros(n + 2, np.int8)
    inside[1:-1] = ~((raw == 32) | ((raw >= 9) & (raw <= 13)))
    first = np.zeros(n + 1, bool)
    first[offs] = True
    start = np.flatnonzero((inside[1:-1] == 1) & ((inside[:-2] == 0) | first[:-1])) if n else np.zeros(0, np.int64)
    end = np.flatnonzero((inside[1:-1] == 1) & ((inside[2:] == 0) | first[1:])) + 1 if n else start
    return start, end, np.searchsorted(start, offs)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: xor-shifts and odd multipliers, each a bijection."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_P = 0x5851F42D4C957F2D
_P_INV = pow(_P, -1, 1 << 64)
_powers: dict[str, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(str(base))
    if have is None or len(have) < n:
        have = np.ones(max(n, (1 << 20) + 1), np.uint64)
        have[1:] = base
        have = np.multiply.accumulate(have)
        if len(have) <= 2 * CHUNK_BYTES:
            _powers[str(base)] = have
    return have


def span_hash(raw: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte spans, all at once: differences of one running polynomial sum
    modulo 2^64 over random byte values, moved to power 0 and mixed with the length."""
    if not len(start):
        return np.zeros(0, np.uint64)
    total = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum(_BYTE[raw] * _power(_P, len(raw))[: len(raw)], out=total[1:])
    own = (total[end] - total[start]) * _power(_P_INV, len(raw) + 1)[start]
    return mix(own ^ ((end - start).astype(np.uint64) * np.uint64(0xA24BAED4963EE407)))
