"""Audio columns: 8-bit WAV storage, and log-mel features with time spans.

Samples are resampled by a polyphase filter, cut into overlapping windows, and turned into the
logarithms of mel band energies. A frame's energy opens a segment above one level and closes it
below a lower one (hysteresis), so a segment does not flicker. The features of a recording are
an Arrow stream of one row per patch: its time span, and a fixed-shape tensor of PATCH frames
by MELS bands in half precision (the last patch is padded with the floor value).

Each recording is computed by itself, in blocks that depend on its own length only, so equal
recordings have equal bits; a block bounds memory for long ones.

Defined cases: a null text counts as empty; an empty payload is stored as silence of the fill
byte; equal rows get equal values; an empty table gives no row; columns of the input but the id
and the text are left out.
"""

from __future__ import annotations

import hashlib
import io
import wave
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunks, settle, tidy

RATE, UP, DOWN = 16_000, 1, 2
WINDOW, HOP, FFT, MELS, PATCH = 200, 80, 256, 24, 32
FILL, UNIT = 0xFF, 576
TAPS = 16
#: Levels of the segmentation relative to the recording's mean log energy, and the floor.
OPEN, CLOSE, FLOOR = 0.1, 0.0, 1e-6
BLOCK_FRAMES = 4096


def pad(payload: bytes) -> bytes:
    """payload up to a positive multiple of UNIT."""
    return payload + bytes([FILL]) * (-len(payload) % UNIT if payload else UNIT)


def write_wav(samples: bytes, rate: int = RATE) -> bytes:
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(1)
        w.setframerate(rate)
        w.writeframes(samples)
    return out.getvalue()


def read_wav(media: bytes) -> tuple[bytes, int]:
    with wave.open(io.BytesIO(media), "rb") as r:
        if (r.getnchannels(), r.getsampwidth()) != (1, 1):
            raise ValueError("one channel of 8-bit samples expected")
        return r.readframes(r.getnframes()), r.getframerate()


@lru_cache
def low_pass(up: int = UP, down: int = DOWN, taps: int = TAPS) -> np.ndarray:
    """Phases of a windowed-sinc filter: row p gives output phase p its taps."""
    n = np.arange(taps * up) - (taps * up - 1) / 2
    h = np.sinc(n / max(up, down)) * np.hamming(taps * up)
    h *= up / h.sum()
    return np.stack([h[p::up][::-1] for p in range(up)]).astype(np.float32)


def resample(x: np.ndarray, up: int = UP, down: int = DOWN) -> np.ndarray:
    """Polyphase rational resampling: output t lies at input t * down / up."""
    phases = low_pass(up, down)
    taps = phases.shape[1]
    padded = np.concatenate([np.zeros(taps // 2, np.float32), x, np.zeros(taps, np.float32)])
    rows = np.lib.stride_tricks.sliding_window_view(padded, taps)
    m = -(-len(x) * up // down)
    out = np.empty(m, np.float32)
    for first in range(min(up, m)):  # outputs of one phase have evenly spaced inputs
        at = np.arange(first, m, up)
        out[at] = rows[at * down // up] @ phases[first * down % up]
    return out


@lru_cache
def mel_bank(rate: int = RATE * UP // DOWN) -> np.ndarray:
    """Triangular filters, evenly spaced on the mel scale, over the FFT's bins."""
    mel = lambda f: 2595 * np.log10(1 + f / 700)
    edges = 700 * (10 ** (np.linspace(mel(0.0), mel(rate / 2), MELS + 2) / 2595) - 1)
    bins = np.linspace(0, rate / 2, FFT // 2 + 1)
    up = (bins[None] - edges[:-2, None]) / np.diff(edges)[:-1, None]
    down = (edges[2:, None] - bins[None]) / np.diff(edges)[1:, None]
    return np.maximum(0, np.minimum(up, down)).T.astype(np.float32)


def log_mel(samples: bytes, up: int = UP, down: int = DOWN) -> np.ndarray:
    """(frames, MELS); samples shorter than a window give one frame."""
    x = (np.frombuffer(samples, np.uint8).astype(np.float32) - 128) / 128
    x = resample(x, up, down)
    if len(x) < WINDOW:
        x = np.concatenate([x, np.zeros(WINDOW - len(x), np.float32)])
    frames = np.lib.stride_tricks.sliding_window_view(x, WINDOW)[::HOP]
    shape = np.hanning(WINDOW).astype(np.float32)
    out = np.empty((len(frames), MELS), np.float32)
    for k in range(0, len(frames), BLOCK_FRAMES):
        power = np.abs(np.fft.rfft(frames[k : k + BLOCK_FRAMES] * shape, FFT)).astype(np.float32) ** 2
        out[k : k + BLOCK_FRAMES] = np.log(np.maximum(power @ mel_bank(), FLOOR))
    return out


def segments(energy: np.ndarray, open_at: float, close_at: float) -> list[tuple[int, int]]:
    """[first, last + 1) frames of stretches that rose above open_at and have not yet fallen
    below close_at."""
    change = np.where(energy > open_at, 1, np.where(energy < close_at, -1, 0))
    at = np.where(change != 0, np.arange(len(change)), -1)
    last = np.maximum.accumulate(at) if len(at) else at
    on = np.where(last >= 0, change[np.maximum(last, 0)] > 0, False)
    edge = np.flatnonzero(np.diff(np.concatenate([[0], on.astype(np.int8), [0]])))
    return list(zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True))


TENSOR = pa.fixed_shape_tensor(pa.float16(), (PATCH, MELS))


def tensor_stream(mel: np.ndarray, rate: int) -> bytes:
    """The patches as an Arrow stream: begin and end in seconds, and the tensor."""
    step = HOP / rate
    n = -(-len(mel) // PATCH)
    full = np.full((n * PATCH, MELS), np.log(FLOOR), np.float32)
    full[: len(mel)] = mel
    cells = pa.FixedSizeListArray.from_arrays(pa.array(full.astype(np.float16).ravel()), PATCH * MELS)
    begin = np.arange(n) * PATCH * step
    end = np.minimum(begin + (PATCH - 1) * step, (len(mel) - 1) * step) + WINDOW / rate
    batch = pa.record_batch([pa.array(begin), pa.array(end), pa.ExtensionArray.from_storage(TENSOR, cells)], names=["begin_s", "end_s", "log_mel"])
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema) as w:
        w.write_batch(batch)
    return sink.getvalue().to_pybytes()


def read_tensors(stream: bytes) -> pa.Table:
    return pa.ipc.open_stream(stream).read_all()


def store_audio(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media): a WAV of each text's padded bytes, as a table in the shared
    folder; what follows reads it from there."""

    def run(batches):
        for batch in batches:
            for part in chunks(batch, "text"):
                raw = [(t or "").encode() for t in part.column(1).to_pylist()]
                media = pa.array([write_wav(pad(r)) for r in raw], pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(r) for r in raw], pa.int64()), media], names=["doc_id", "n_bytes", "media"])

    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    return settle(rows.mapInArrow(tidy(run), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, n_bytes long, media binary"), "media")


FEATURES = "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, frames long, spans array<struct<begin_s:double,end_s:double>>, tensor binary"
_SPANS = pa.list_(pa.struct([("begin_s", pa.float64()), ("end_s", pa.float64())]))


def feature_row(media: bytes) -> dict:
    payload, rate = read_wav(media)
    rate = rate * UP // DOWN
    mel = log_mel(payload)
    energy = mel.mean(1)
    middle = float(energy.mean())
    step = HOP / rate
    spans = [{"begin_s": a * step, "end_s": (b - 1) * step + WINDOW / rate} for a, b in segments(energy, middle + OPEN, middle + CLOSE)]
    return {
        "payload_bytes": len(payload),
        "payload_sha256": hashlib.sha256(payload).hexdigest(),
        "tail_crc32": zlib.crc32(payload[-32:]),
        "media_bytes": len(media),
        "media_sha256": hashlib.sha256(media).hexdigest(),
        "frames": len(mel),
        "spans": spans,
        "tensor": tensor_stream(mel, rate),
    }


def with_features(stored: DataFrame) -> DataFrame:
    """(doc_id, n_bytes) and the columns of FEATURES, from the stored recordings."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                rows = [feature_row(m) for m in part.column(2).to_pylist()]
                cols = [pa.array([r[c] for r in rows], t) for c, t in zip(rows[0], (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int64(), _SPANS, pa.binary()), strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *cols], names=["doc_id", "n_bytes", *rows[0]])

    return stored.mapInArrow(tidy(run), f"doc_id {stored.schema['doc_id'].dataType.simpleString()}, n_bytes long, {FEATURES}")
