"""Language identification by cross-parsing entropy over suffix automata.

For each language a suffix automaton holds a bounded reference text. A text is cut into phrases
from left to right, each the longest that occurs in the reference; fewer phrases mean a
closer language. The count is normalised by the text's length and the logarithm of the
reference's length (bits for a pointer to a phrase), and the least wins.

Texts are lower-cased; letters and the marks on them (by Unicode class) stand as their UTF-8
bytes, all else is a blank. The symbols are the bytes that the references have, so that letters of
any script are told apart, and one for all other bytes, which no phrase goes over.

The automata are completed tables: where a byte has no edge, the entry holds the state that
byte leads to from the root, with a flag that counts a phrase. So a parse is one table look-up a
byte, done for thousands of texts and all languages at once. A text is parsed in segments of
SEGMENT bytes, whose phrases add up (a phrase ends with its segment): whole texts are parsed, and
a long one costs no more steps than a short one.

All languages with a usable labelled row are learned. The tables together stay below TABLE_BYTES,
so that they can be broadcast: the more languages, the shorter each one's reference.

Defined cases: a null text or one without a letter (numbers, emoji, punctuation) is ``und`` with
score 0; rows without language are never learned from; with no labelled row, or an empty table,
nothing is learned and every text is ``und``; ties go to the language first in code-point order;
repeated rows get equal values; other columns are left out, whatever their names.
"""

from __future__ import annotations

import unicodedata
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import chunks, tidy

#: Bounds of what is learned from: bytes of a language's reference, documents drawn for it, the
#: length up to which a document is drawn first (a longer one is cut there), bytes of all tables.
REFERENCE_BYTES, SLOTS, DOCUMENT_CHARS, TABLE_BYTES = 40_000, 128, 5_000, 96 << 20
SEGMENT = 1024
#: Rows (language, hash) of picked documents that may be broadcast.
BROADCAST_PICKS = 500_000
_FLAG = np.int32(1 << 30)
_LETTER, _MARK = 1, 2


@cache
def _kinds() -> np.ndarray:
    """Whether a code point is a letter, or a mark that goes with one."""
    return np.array([_LETTER if c[0] == "L" else _MARK if c[0] == "M" else 0 for c in map(unicodedata.category, map(chr, range(0x110000)))], np.uint8)


def letter_bytes(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes of all texts with 0 for what is no letter, bytes before each text, whether a text
    has a letter)."""
    low = [t.lower() for t in texts]
    cp = code_points("".join(low))
    raw = np.frombuffer("".join(low).encode("utf-8", "surrogatepass"), np.uint8)
    wide = 1 + (cp >= 0x80) + (cp >= 0x800) + (cp >= 0x10000)
    kind = _kinds()[cp]
    points = np.concatenate([[0], np.cumsum([len(t) for t in low])]).astype(np.int64)
    at = np.concatenate([[0], np.cumsum(wide)])[points]
    letters = np.concatenate([[0], np.cumsum(kind == _LETTER)])[points]
    return np.where(np.repeat(kind > 0, wide), raw, 0).astype(np.uint8), at, np.diff(letters) > 0


def held_out(doc_id: Column) -> Column:
    """The contract's evaluation fold."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def suffix_automaton(text: list[int], size: int) -> tuple[np.ndarray, list[int], list[int]]:
    """(edges by state and symbol or -1, suffix link, longest length) of the text's automaton."""
    edges = np.full((2 * len(text) + 2, size), -1, np.int32)
    rows: list[dict[int, int]] = [{}]
    link, longest, last = [-1], [0], 0
    for c in text:
        new = len(rows)
        rows.append({})
        longest.append(longest[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in rows[p]:
            rows[p][c] = new
            p = link[p]
        if p >= 0:
            q = rows[p][c]
            if longest[q] == longest[p] + 1:
                link[new] = q
            else:  # q serves longer words too: the shorter ones move to a copy of it
                copy = len(rows)
                rows.append(dict(rows[q]))
                longest.append(longest[p] + 1)
                link.append(link[q])
                link[q] = link[new] = copy
                while p >= 0 and rows[p].get(c) == q:
                    rows[p][c] = copy
                    p = link[p]
        last = new
    for s, row in enumerate(rows):
        for c, to in row.items():
            edges[s, c] = to
    return edges[: len(rows)], link, longest


class Model:
    """Completed automata of all languages in one table, and the map of bytes to symbols."""

    def __init__(self, references: dict[str, str]):
        self.langs = sorted(references)
        coded = {k: squeeze(letter_bytes([references[k]])[0]) for k in self.langs}
        found = sorted({int(b) for c in coded.values() for b in np.unique(c)} - {0})
        self.symbol = np.ones(256, np.uint8)  # 1: a byte that no reference has
        self.symbol[[b for b in range(128) if not chr(b).isalpha()]] = 0
        self.symbol[found] = np.arange(len(found)) + 2
        self.size = len(found) + 2
        self.chars = min(REFERENCE_BYTES, max(64, TABLE_BYTES // (8 * self.size * max(1, len(self.langs))) - 2))
        tables, roots, bits = [], [], []
        base, size = 0, self.size
        for lang in self.langs:
            codes = self.symbol[coded[lang][: self.chars]]
            edges, _, _ = suffix_automaton(codes.tolist(), size)
            miss = edges < 0
            edges = edges * size + base * size
            again = np.where(miss[0], base * size, edges[0]) | _FLAG
            tables.append(np.where(miss, again[None, :], edges).astype(np.int32))
            roots.append(base * size)
            bits.append(np.log2(len(codes) + 2))
            base += len(tables[-1])
        self.table = np.concatenate(tables).ravel() if tables else np.zeros(0, np.int32)
        self.roots, self.bits = np.array(roots, np.int32), np.array(bits)

    def costs(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(bits a byte by text and language, whether the text has a letter)."""
        raw, at, lettered = letter_bytes(texts)
        codes = self.symbol[raw]
        keep = (codes > 0) | np.concatenate([[True], codes[:-1] > 0])[: len(codes)]
        at = np.concatenate([[0], np.cumsum(keep)])[at]
        codes, lens = codes[keep], np.diff(at)
        pieces = -(-lens // SEGMENT)
        owner = np.repeat(np.arange(len(texts)), pieces)
        begin = at[owner] + (np.arange(len(owner)) - np.repeat(np.cumsum(pieces) - pieces, pieces)) * SEGMENT
        size = np.minimum(SEGMENT, at[owner + 1] - begin)
        order = np.argsort(-size, kind="stable")
        begin, size, who = begin[order], size[order], owner[order]
        n, many = len(begin), len(self.langs)
        state = np.repeat(self.roots[:, None], n, 1)
        phrases = np.ones((many, n), np.int32)
        alive = n
        for t in range(int(size[0]) if n else 0):
            alive = int(np.searchsorted(-size, -t, side="left"))
            got = self.table[state[:, :alive] + codes[begin[:alive] + t]]
            phrases[:, :alive] += got >> 30
            state[:, :alive] = got & ~_FLAG
        total = np.zeros((many, len(texts)))
        for k in range(many):
            total[k] = np.bincount(who, phrases[k], minlength=len(texts)) * self.bits[k]
        return (total / np.maximum(lens, 1)).T, lettered

    def predict(self, texts: list[str]) -> tuple[list[str], np.ndarray]:
        """(language, score): the score is the share of the best two languages' bits that the
        second one needs beyond the first, from 0 (equal) to 1."""
        if not self.langs:
            return ["und"] * len(texts), np.zeros(len(texts))
        cost, ok = self.costs(texts)
        best = cost.argmin(1)
        low = cost[np.arange(len(texts)), best]
        second = np.partition(cost, 1, axis=1)[:, 1] if len(self.langs) > 1 else low * 2
        score = np.where(ok & (second > 0), 1 - low / np.maximum(second, 1e-12), 0.0)
        return [self.langs[b] if o else "und" for b, o in zip(best, ok, strict=True)], np.clip(score, 0, 1)


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def squeeze(codes: np.ndarray) -> np.ndarray:
    """Runs of blanks as one."""
    return codes[(codes > 0) | np.concatenate([[True], codes[:-1] > 0])]


def references(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", lang: str = "lang") -> dict[str, str]:
    """A reference for each language, from the documents outside the held-out fold: in each of
    SLOTS hash slots the text with the least hash, one of DOCUMENT_CHARS or less if there is one,
    till REFERENCE_BYTES are full. The same documents whatever the partitioning."""
    usable = docs.select(F.col(lang).alias("lang"), F.col(text).alias("text"), F.xxhash64(text).alias("h"), held_out(F.col(doc_id)).alias("out"))
    usable = usable.where("lang is not null and text is not null and not out")
    rank = F.struct((F.length("text") > DOCUMENT_CHARS).alias("long"), "h")
    picked = usable.groupBy("lang", F.pmod("h", F.lit(SLOTS)).alias("slot")).agg(F.min(rank).alias("pick")).select("lang", F.col("pick.h").alias("h"))
    own = usable.join(F.broadcast(picked), ["lang", "h"], "left_semi") if picked.limit(BROADCAST_PICKS + 1).count() <= BROADCAST_PICKS else usable.join(picked, ["lang", "h"], "left_semi")
    rows = own.groupBy("lang", "h").agg(F.first(F.substring("text", 1, DOCUMENT_CHARS)).alias("t")).orderBy("lang", "h").toLocalIterator()
    out: dict[str, list[str]] = {}
    for r in rows:
        held = out.setdefault(r["lang"], [])
        if sum(map(len, held)) < REFERENCE_BYTES:
            held.append(r["t"])
    return {k: "\n".join(v) for k, v in out.items()}


def identify(docs: DataFrame, model: Model, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, held_out, lang_pred, score) of every document."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = held.value
        for batch in batches:
            for part in chunks(batch, "text", 1 << 20):
                texts = [t or "" for t in part.column(2).to_pylist()]
                langs, score = m.predict(texts)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(langs), pa.array(score)], names=["doc_id", "held_out", "lang_pred", "score"])

    rows = docs.select(F.col(doc_id).alias("doc_id"), held_out(F.col(doc_id)).alias("held_out"), F.col(text).alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(tidy(run), f"doc_id {kind}, held_out boolean, lang_pred string, score double")
