"""Quality rules as a short-circuit cascade.

A rule has a numpy measure over a block of texts and a verdict on it. On the first texts of its
partition (SAMPLE_BYTES of them, whole) each task takes every rule's time per text and the share
it rejects, then runs the rules on all others in the order of rejections per second; a text that
one rule rejects is not measured by those behind it. The two base rules of the contract, a short
one and the dear one that counts repeated windows, are part of the cascade. The verdict does
not depend on the order, which only decides the work, and no column tells the order.

``keep`` runs the cascade alone and gives the documents it keeps; ``quality`` gives the measures
of every document too, so that there only the method's own rules are saved.

Defined cases: a null text counts as empty and has no word, which the base rule rejects; a text
of any length is measured whole, in a block of its own; equal rows get equal values; an empty
table gives no row; a column of the input with the name of an output column gives way to it.
"""

from __future__ import annotations

import time
import unicodedata
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import chunks, split_words, tidy, utf8

#: The characters that count as symbols, and the base limits of the contract.
SYMBOLS = "#*$%&|<>"
LEAST_WORDS = 50
MOST_REPEATED = 0.5
#: Bytes of whole texts on which a task estimates costs and rejections, and rules' share of rejected
#: texts beyond which the rest is gathered into a block of its own.
SAMPLE_BYTES, GATHER = 1 << 17, 0.3

_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in SYMBOLS]] = True
_MARK = np.zeros(256, bool)
_MARK[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True
#: Code points of scripts that put no blanks between words: Thai to Tibetan, Burmese, Khmer, kana, ideographs.
_UNSPACED = [(0x0E00, 0x1000), (0x1000, 0x10A0), (0x1780, 0x1800), (0x3040, 0x3100), (0x3400, 0x4DC0), (0x4E00, 0xA000), (0xF900, 0xFB00), (0x20000, 0x323B0)]
_LETTER, _CAPITAL, _RUN_ON = 1, 2, 4


@cache
def _kinds() -> np.ndarray:
    """Flags of each code point by its Unicode class; vowel signs and accents count as letters."""
    found = [unicodedata.category(chr(i)) for i in range(0x110000)]
    out = np.array([(_LETTER if c[0] in "LM" else 0) | (_CAPITAL if c == "Lu" else 0) for c in found], np.uint8)
    for a, b in _UNSPACED:
        out[a:b] |= _RUN_ON
    return out


class Block:
    """Texts one after another, with what several measures need computed once, on demand."""

    def __init__(self, texts: pa.Array):
        self.texts = texts
        self.raw, self.offs = utf8(texts)
        self.n = len(self.offs) - 1
        self._words = None
        self._points = None

    @property
    def words(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        if self._words is None:
            self._words = split_words(self.raw, self.offs)
        return self._words

    def take(self, keep: np.ndarray) -> Block:
        return self if keep.all() else Block(self.texts.filter(pa.array(keep)))

    def total(self, flag: np.ndarray) -> np.ndarray:
        """Sum of a value of each byte, by text."""
        run = np.concatenate([[0], np.cumsum(flag, dtype=np.int64)])
        return run[self.offs[1:]] - run[self.offs[:-1]]

    @property
    def points(self) -> tuple[np.ndarray, np.ndarray]:
        """(flags of each code point, code points before each text)."""
        if self._points is None:
            lead = np.flatnonzero((self.raw & 0xC0) != 0x80)
            code = self.raw[lead].astype(np.int32)
            far = np.flatnonzero(code >= 0xC0)
            near = np.concatenate([self.raw, np.zeros(3, np.uint8)])
            b0, (b1, b2, b3) = code[far], (near[lead[far] + k].astype(np.int32) & 0x3F for k in (1, 2, 3))
            two, three = (b0 & 0x1F) << 6 | b1, (b0 & 0x0F) << 12 | b1 << 6 | b2
            four = (b0 & 0x07) << 18 | b1 << 12 | b2 << 6 | b3
            code[far] = np.minimum(np.where(b0 < 0xE0, two, np.where(b0 < 0xF0, three, four)), 0x10FFFF)
            self._points = _kinds()[code], np.searchsorted(lead, self.offs)
        return self._points

    @property
    def n_points(self) -> np.ndarray:
        return np.diff(self.points[1])

    def n_of(self, kind: int) -> np.ndarray:
        """Code points of a kind, by text."""
        kinds, before = self.points
        return np.diff(np.concatenate([[0], np.cumsum((kinds & kind) > 0, dtype=np.int64)])[before])

    @property
    def n_words(self) -> np.ndarray:
        return np.diff(self.words[2])

    def word_chars(self) -> np.ndarray:
        start, end, _ = self.words
        lone = np.concatenate([[0], np.cumsum((self.raw & 0xC0) != 0x80, dtype=np.int64)])
        run = np.concatenate([[0], np.cumsum(lone[end] - lone[start])])
        return np.diff(run[self.words[2]])

    def n_symbols(self) -> np.ndarray:
        return self.total(_SYMBOL[self.raw])

    def n_dup_lines(self) -> np.ndarray:
        """Lines with a word that repeat an earlier line of their text."""
        if not len(self.raw):
            return np.zeros(self.n, np.int64)
        breaks = np.flatnonzero(self.raw == 10)
        begin = np.unique(np.concatenate([self.offs[:-1], breaks + 1]))
        begin = begin[begin < len(self.raw)]
        end = np.concatenate([begin[1:], [len(self.raw)]])
        end = end - (self.raw[end - 1] == 10)
        wstart = self.words[0]
        worded = np.searchsorted(wstart, end) > np.searchsorted(wstart, begin)
        begin, end = begin[worded], end[worded]
        if not len(begin):
            return np.zeros(self.n, np.int64)
        ids = _ids(self.raw, begin, end)
        return np.bincount(np.searchsorted(self.offs, begin, side="right")[_again(ids, np.searchsorted(self.offs, begin, side="right"))] - 1, minlength=self.n)

    def n_repeat_words(self) -> np.ndarray:
        """Words inside three-word windows that occur at least twice in their text."""
        start, end, before = self.words
        if len(start) < 3:
            return np.zeros(self.n, np.int64)
        ids = _ids(self.raw, start, end)
        owner = np.repeat(np.arange(self.n), np.diff(before))
        inside = owner[:-2] == owner[2:]
        # numbers of pairs, then of pairs with their third word: exact, as each fits 64 bits
        many = ids.max() + 1
        pair = pd.factorize(ids[:-1] * many + ids[1:])[0]
        window = pd.factorize(pair[:-1] * many + ids[2:])[0]
        at = np.flatnonzero(inside)
        twice = at[pd.Series(window[at] * self.n + owner[at]).duplicated(keep=False).to_numpy()]
        hit = np.zeros(len(ids) + 2, bool)
        for k in range(3):
            hit[twice + k] = True
        return np.bincount(owner[hit[: len(ids)]], minlength=self.n)


def _ids(raw: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Equal numbers for equal byte spans, exactly: the spans and what lies between become the
    values of one Arrow array, which is then dictionary-encoded."""
    offs = np.empty(2 * len(start) + 1, np.int32)
    offs[:-1:2], offs[1::2], offs[-1] = start, end, end[-1]
    both = pa.BinaryArray.from_buffers(pa.binary(), 2 * len(start), [None, pa.py_buffer(offs), pa.py_buffer(np.ascontiguousarray(raw))])
    return both.take(pa.array(np.arange(0, 2 * len(start), 2))).dictionary_encode().indices.to_numpy().astype(np.int64)


def _again(ids: np.ndarray, owner: np.ndarray) -> np.ndarray:
    """Positions whose id has stood before in the same owner; the owners ascend."""
    order = np.lexsort((owner, ids))
    same = (ids[order][1:] == ids[order][:-1]) & (owner[order][1:] == owner[order][:-1])
    return order[1:][same]


@dataclass(frozen=True)
class Rule:
    """``rejects(block)`` gives a boolean for each text of a block."""

    name: str
    rejects: Callable[[Block], np.ndarray] = field(compare=False)


def _share(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return a / np.maximum(b, 1)


def default_rules() -> list[Rule]:
    """The method's own rules: marks of listings, symbol noise and shouting, not of prose."""
    return [
        Rule("symbols", lambda b: _share(b.n_symbols(), b.n_words) > 0.1),
        Rule("shouting", lambda b: _share(b.n_of(_CAPITAL), b.n_of(_LETTER)) > 0.6),
        Rule("marks", lambda b: _share(b.total(_MARK[b.raw]), b.n_points) > 0.25),
        Rule("few letters", lambda b: _share(b.n_of(_LETTER), b.n_points) < 0.5),
        Rule("word length", lambda b: (_share(b.word_chars(), b.n_words) < 2) | (_share(b.word_chars() - b.n_of(_RUN_ON), b.n_words) > 20)),
        Rule("repeated lines", lambda b: b.n_dup_lines() * 20 > np.maximum(b.total(b.raw == 10) + 1, 20) * 6),
    ]


def base_failed(n_words: np.ndarray, n_repeat: np.ndarray) -> np.ndarray:
    return (n_words < LEAST_WORDS) | (100 * n_repeat > round(100 * MOST_REPEATED) * n_words)


def base_rules() -> list[Rule]:
    """The contract's rules, apart, as one of them is cheap."""
    return [
        Rule("few words", lambda b: b.n_words < LEAST_WORDS),
        Rule("repeated words", lambda b: base_failed(np.maximum(b.n_words, LEAST_WORDS), b.n_repeat_words()) & (b.n_words >= LEAST_WORDS)),
    ]


def estimate(rules: list[Rule], texts: pa.Array) -> list[dict]:
    """Seconds per text and rejected share of each rule on a sample, measured alone."""
    block = Block(texts)
    out = []
    for r in rules:
        began = time.perf_counter()
        no = r.rejects(Block(block.texts))
        out.append({"rule": r.name, "cost": (time.perf_counter() - began) / max(1, block.n), "rejects": float(no.mean()) if block.n else 0.0})
    return out


def order_rules(rules: list[Rule], found: list[dict]) -> list[Rule]:
    """Most rejections per second first; ties by name."""
    worth = {x["rule"]: x["rejects"] / max(x["cost"], 1e-12) for x in found}
    return sorted(rules, key=lambda r: (-worth[r.name], r.name))


def cascade(block: Block, rules: list[Rule], alive: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(kept, number of the rule that rejected it or -1) of each text. Once more than GATHER of
    a block is rejected, what is left goes on in a block of its own."""
    kept = np.ones(block.n, bool) if alive is None else alive.copy()
    by = np.full(block.n, -1)
    at = np.arange(block.n)
    rest = block
    for k, r in enumerate(rules):
        left = kept[at]
        if not left.any():
            break
        if left.mean() < 1 - GATHER:
            rest, at = rest.take(left), at[left]
            left = kept[at]
        no = np.asarray(r.rejects(rest), bool) & left
        by[at[no]] = k
        kept[at[no]] = False
    return kept, by


class Cascade:
    """The rules as one task runs them: in the order given until enough texts were seen to
    estimate, then by worth."""

    def __init__(self, rules: list[Rule]):
        self.rules, self.seen, self.texts = rules, 0, []
        self.ordered: list[Rule] | None = None

    def judge(self, block: Block, alive: np.ndarray | None = None) -> np.ndarray:
        if self.ordered is None:
            self.seen += len(block.raw)
            self.texts.append(block.texts)
            if self.seen >= SAMPLE_BYTES:
                sample = pa.concat_arrays(self.texts)
                many = int(np.searchsorted(utf8(sample)[1], SAMPLE_BYTES)) + 1
                sample = pa.array(sample.slice(0, many).to_pylist(), pa.string())
                self.ordered, self.texts = order_rules(self.rules, estimate(self.rules, sample)), []
        return cascade(block, self.ordered or self.rules, alive)[0]


SCHEMA = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean"


def quality(docs: DataFrame, text: str = "text", rules: list[Rule] | None = None) -> DataFrame:
    """docs with the columns of SCHEMA."""
    rules = default_rules() if rules is None else rules
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    docs = docs.drop(*[c for c in docs.columns if c in names])

    def run(batches):
        own = Cascade(rules)
        for batch in batches:
            for part in chunks(batch, text, 1 << 20):
                b = Block(part.column(part.schema.get_field_index(text)))
                repeat = b.n_repeat_words()
                failed = base_failed(b.n_words, repeat)
                kept = own.judge(b, ~failed)
                values = (b.n_words, b.word_chars(), b.n_symbols(), b.n_dup_lines(), repeat)
                yield pa.RecordBatch.from_arrays([*part.columns, *(pa.array(v.astype(np.int64)) for v in values), pa.array(failed), pa.array(kept)], names=[*part.schema.names, *names])

    return docs.mapInArrow(tidy(run), ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema), SCHEMA]))


def keep(docs: DataFrame, text: str = "text", rules: list[Rule] | None = None) -> DataFrame:
    """The documents that neither a base rule nor one of the method's rejects."""
    rules = [*base_rules(), *(default_rules() if rules is None else rules)]

    def run(batches):
        own = Cascade(rules)
        for batch in batches:
            for part in chunks(batch, text, 1 << 20):
                yield part.filter(pa.array(own.judge(Block(part.column(part.schema.get_field_index(text))))))

    return docs.mapInArrow(tidy(run), docs.schema)
