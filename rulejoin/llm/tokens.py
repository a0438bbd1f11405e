"""Token ids of whole texts, each distinct piece encoded once.

A byte-level BPE never merges across the pieces of its pre-tokenizer, so a text may be cut
wherever such a piece surely ends, each distinct part encoded by the tokenizers library, and
the ids laid one after another. Cuts are only made where the piece ends for certain (see
``_cuts``); a text with white space that the rule cannot judge stays whole.
"""

from __future__ import annotations

import os
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _held, chunks, span_hash, tidy, utf8

_UNSURE, _WS, _SPACE, _LETTER, _PUNCT, _APOSTROPHE = range(6)
#: Words that go through the library in one row.
ROW = 400
#: Pieces that a Python worker remembers, over its tasks (about 32 bytes each, 48 MB in all); when
#: they are full, half of them, by a bit of their hashes, make room.
REMEMBER = 1_500_000


def _classes() -> np.ndarray:
    kind = np.full(256, _UNSURE, np.uint8)
    for b in range(33, 127):
        kind[b] = _LETTER if chr(b).isalnum() else _PUNCT
    kind[9:14] = _WS
    kind[32], kind[39] = _SPACE, _APOSTROPHE
    return kind


def _verdicts() -> tuple[np.ndarray, np.ndarray]:
    """By 36 * kind two back + 6 * kind before + kind here: whether a piece begins here, and
    whether the blank before cannot be judged."""
    here, odd = np.zeros(216, bool), np.zeros(216, bool)
    word, loose = {_LETTER, _PUNCT, _APOSTROPHE}, {_UNSURE, _WS, _SPACE}
    for code in range(216):
        two, one, k = code // 36, code // 6 % 6, code % 6
        here[code] = (
            k == _SPACE
            or (k in (_PUNCT, _APOSTROPHE) and one == _LETTER)
            or (k == _LETTER and one == _PUNCT)
            or (k == _WS and one in word)
            or (k in word and one == _WS and two in word)
        )
        odd[code] = one == _SPACE and two in loose and k in loose
    return here, odd


_KIND = _classes()
_HERE, _ODD = _verdicts()


class Coder:
    """Encodes with one vocabulary file; made once in each Python worker."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        n = self.tok.get_vocab_size()
        self.spaced = np.array([(self.tok.id_to_token(i) or "").startswith("Ġ") for i in range(n)])
        self.kind = np.uint16 if n < 65536 else np.uint32
        self.forget()

    def forget(self) -> None:
        self.tables = [(np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64))] * 2
        self.ids = np.zeros(0, self.kind)
        self.turn = 0

    def _encode_all(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after another, how many of each)."""
        out, many = [np.zeros(0, self.kind)], [np.zeros(0, np.int64)]
        for k in range(0, len(texts), 5000):
            own = [e.ids for e in self.tok.encode_batch(texts[k : k + 5000], add_special_tokens=False)]
            out.append(np.fromiter(chain.from_iterable(own), self.kind))
            many.append(np.fromiter(map(len, own), np.int64, len(own)))
        return np.concatenate(out), np.concatenate(many)

    def _encode_pieces(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids, begin and size of each piece in them). Pieces of one word behind one blank go
        through in long rows, as only the first id of such a word has the blank; the rest go
        one by one, and so do the pieces of a row whose ids do not tell as many words."""
        simple = np.array([p[:1] == b" " and len(p) > 1 and p.isascii() and p[1:].isalnum() for p in pieces], bool)
        begin, size = np.zeros(len(pieces), np.int64), np.zeros(len(pieces), np.int64)
        at = np.flatnonzero(simple)
        ids, many = self._encode_all([b"".join(pieces[i] for i in at[k : k + ROW]).decode() for k in range(0, len(at), ROW)])
        starts = np.flatnonzero(self.spaced[ids])
        ends = np.cumsum(many)
        told = np.searchsorted(starts, ends) - np.searchsorted(starts, ends - many)
        fine = told == np.minimum(ROW, len(at) - np.arange(len(many)) * ROW)
        good = np.repeat(fine, ROW)[: len(at)]
        row = np.searchsorted(ends, starts, side="right")
        spans = np.append(starts[1:], len(ids)) - starts
        begin[at[good]], size[at[good]] = starts[fine[row]], spans[fine[row]]
        odd = np.concatenate([np.flatnonzero(~simple), at[~good]])
        more, sizes = self._encode_all([pieces[i].decode("utf-8", "replace") for i in odd])
        begin[odd], size[odd] = len(ids) + np.cumsum(sizes) - sizes, sizes
        return np.concatenate([ids, more]), begin, size

    def _find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(known, begin, size) of pieces by hash. What is remembered is two sorted tables, the
        second small, so that remembering more does not sort all of it again."""
        known = np.zeros(len(keys), bool)
        begin, size = np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        for have, at, many in self.tables:
            if len(have):
                rest = np.flatnonzero(~known)
                place = np.minimum(np.searchsorted(have, keys[rest]), len(have) - 1)
                hit = have[place] == keys[rest]
                known[rest[hit]] = True
                begin[rest[hit]], size[rest[hit]] = at[place[hit]], many[place[hit]]
        return known, begin, size

    def _remember(self, keys: np.ndarray, begin: np.ndarray, size: np.ndarray) -> None:
        joined = [np.concatenate(x) for x in zip(self.tables[1], (keys, begin, size), strict=True)]
        order = np.argsort(joined[0])
        self.tables[1] = tuple(x[order] for x in joined)
        if len(self.tables[1][0]) * 4 > len(self.tables[0][0]):
            joined = [np.concatenate(x) for x in zip(*self.tables, strict=True)]
            order = np.argsort(joined[0], kind="stable")
            self.tables = [tuple(x[order] for x in joined), tuple(x[:0] for x in joined)]

    def _halve(self) -> None:
        """Forget about half of the pieces, another half each time."""
        keys, begin, size = (np.concatenate(x) for x in zip(*self.tables, strict=True))
        keep = (keys >> np.uint64(self.turn % 64)) & np.uint64(1) == 0
        self.turn += 1
        keys, begin, size = keys[keep], begin[keep], size[keep]
        at = np.cumsum(size) - size
        self.ids = self.ids[np.repeat(begin - at, size) + np.arange(int(size.sum()))]
        order = np.argsort(keys)
        self.tables = [(keys[order], at[order], size[order]), (keys[:0], at[:0], size[:0])]

    def _pieces(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(pool of ids, distinct pieces' begin and size in it, the distinct piece of each piece,
        pieces before each text)."""
        raw, offs = utf8(texts)
        start = _cuts(raw, offs, self.special)
        end = np.append(start[1:], len(raw)) if len(start) else start
        which, keys = pd.factorize(span_hash(raw, start, end))
        known, begin, size = self._find(keys)
        pool = self.ids
        if not known.all():
            new = np.flatnonzero(~known)
            first = np.full(len(keys), -1)
            first[which[::-1]] = np.arange(len(which))[::-1]
            blob = raw.tobytes()
            ids, at, counts = self._encode_pieces([blob[start[i] : end[i]] for i in first[new]])
            begin[new], size[new] = len(pool) + at, counts
            pool = np.concatenate([pool, ids])
            if len(new) <= REMEMBER:
                self._remember(keys[new], begin[new], size[new])
                self.ids = pool
                while sum(len(t[0]) for t in self.tables) > REMEMBER:
                    self._halve()
        return pool, begin, size, which, np.searchsorted(start, offs)

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after another, where each text's ids begin and the last end)."""
        pool, begin, size, which, before = self._pieces(texts)
        per = size[which]
        at = np.concatenate([[0], np.cumsum(per)])
        return pool[np.repeat(begin[which] - at[:-1], per) + np.arange(at[-1])], at[before]

    def count(self, texts: pa.Array, n: int) -> np.ndarray:
        """How often each of n ids occurs in the texts, without laying them out."""
        pool, begin, size, which, _ = self._pieces(texts)
        times = np.bincount(which, minlength=len(size))
        at = np.concatenate([[0], np.cumsum(size)])
        ids = pool[np.repeat(begin - at[:-1], size) + np.arange(at[-1])]
        return np.bincount(ids, np.repeat(times, size), minlength=n).astype(np.int64)


def _cuts(raw: np.ndarray, offs: np.ndarray, special: list[str]) -> np.ndarray:
    """Where pieces begin: at each text's start; before a blank; between a letter or digit and
    ASCII punctuation, both ways (not behind an apostrophe, which may open a contraction);
    around a lone line break. Characters beyond Latin letters count as unsure: no cut beside
    them but before a blank whose other neighbour is sure. A text with a blank between two
    neighbours of white space (or unsure ones, or the end), or with the string of a special
    token, gets no inner cut."""
    n = len(raw)
    if not n:
        return np.zeros(0, np.int64)
    kind = np.zeros(n + 3, np.uint8)
    own = kind[2 : n + 2]
    np.take(_KIND, raw, out=own)
    lead = np.flatnonzero(raw[:-1] == 0xC3)
    lead = lead[(raw[lead + 1] != 0x97) & (raw[lead + 1] != 0xB7)]
    own[lead] = own[lead + 1] = _LETTER
    pair = kind[:-1] * np.uint8(6) + kind[1:]
    code = pair[1:] + kind[:-2] * np.uint8(36)
    # beyond either end of a text all is unsure
    edge = np.unique(offs[(offs > 0) & (offs < n)])
    before = code[: n + 1].copy() if len(edge) else code[: n + 1]
    if len(edge):
        before[edge] = (before[edge] // 6) * 6  # seen from the blank before, nothing follows
        code[edge] %= 6
        second = edge[edge + 1 <= n] + 1
        code[second] %= 36
        before[second] %= 36
        both = second[np.isin(second, edge)]
        before[both] = (code[both - 1] % 6) * 6
        code[both] %= 6
    cut = _HERE[code[:n]]
    odd = np.flatnonzero(_ODD[before]) - 1
    text_of = lambda at: np.searchsorted(offs, at, side="right") - 1
    whole = set(text_of(odd).tolist())
    for s in special:
        blob, word_bytes, at = raw.tobytes(), s.encode(), -1
        while (at := blob.find(word_bytes, at + 1)) >= 0:
            whole.add(int(text_of(at)))
    for i in whole:
        cut[offs[i] : offs[i + 1]] = False
    cut[offs[:-1][offs[:-1] < n]] = True
    return np.flatnonzero(cut)


_coders: dict[str, Coder] = {}
_held["coders"] = _coders.clear


def coder(path: str) -> Coder:
    if path not in _coders:
        _coders[path] = Coder(path)
    return _coders[path]


def id_table(docs: DataFrame, tokenizer: str, end_id: int, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, ids): every document's ids and end id, as little-endian numbers of ``id_type``."""
    kind = id_type(tokenizer, end_id)

    def run(batches):
        code = coder(tokenizer)
        for batch in batches:
            for part in chunks(batch, "text", 1 << 20):
                ids, at = code.encode(part.column(1))
                flat = np.insert(ids.astype(kind), at[1:], end_id)
                offs = (at + np.arange(len(at))) * flat.itemsize
                wide = pa.LargeBinaryArray.from_buffers(pa.large_binary(), part.num_rows, [None, pa.py_buffer(offs.astype(np.int64)), pa.py_buffer(flat)])
                yield pa.RecordBatch.from_arrays([part.column(0), wide.cast(pa.binary())], names=["doc_id", "ids"])

    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(tidy(run, "coders"), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, ids binary")


def id_type(tokenizer: str, end_id: int) -> str:
    """The least of two and four bytes that holds every id."""
    return "<u2" if max(coder(tokenizer).tok.get_vocab_size(), end_id + 1) <= 1 << 16 else "<u4"
