"""Near-duplicates by DartMinHash signatures and a banded join.

A text is the multiset of its five-word shingles: an element is a shingle with the number of
its occurrence, of weight 1, so integer weights become unit regions. Every element owns unit
cells (weight 1 by rank 1), and a hash of element and cell throws a Poisson(1) number of darts
into it; each dart has a rank, and a coordinate of the signature. The earliest dart at each
coordinate is kept: two texts agree there with the probability of their weighted Jaccard
similarity. A text of n elements needs about (k ln k + 4k) / n ranks, so long texts look at
one cell of each element only and drop late darts; coordinates left empty are thrown again
over more ranks, up to MOST_RANKS; one that is empty even then takes the next one's dart.

An element may also have a weight of its own (``signatures(weight=...)``): its last cell is then
a part of a unit, and darts that fall beyond that part are dropped.

Equal texts share one signature. Bands of coordinates propose candidates. In a bucket each text
is first compared with the member that meets most texts in all its buckets (a star, so a group
of n near copies costs n pairs). Texts of buckets that still hold several classes then meet in
an exact prefix join across classes, which finds every pair left without comparing all members.
Every accepted pair passed the exact weighted Jaccard test on its shingles.

Defined cases: equal texts (empty ones too) share a class; each null text is a class of its
own; a text of one to four words is one element; a text of any length is taken whole; repeated
rows are repeated in the result; an empty table gives no row; columns with names of our own stay
as they are. Texts are told apart by 64 bits, and where two different texts agree there (another
64 bits tell), neither links nor loses a document: each is a class with its equals.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.filters import sketch_ok
from ..operators.attribute_join import ALL_FILTERS, meets, salted
from ..operators.clusters import clusters
from ..operators.prepare import sided
from ..plans.rules import Predicate
from .common import chunks, discard, maybe_broadcast, mix, settle, span_hash, split_words, tidy, utf8

WORDS, LEAST, BANDS, ROWS = 5, 0.8, 24, 5
K = BANDS * ROWS
#: Ids of texts that may be broadcast to pick candidates' texts out of the scan (16 MB).
BROADCAST_IDS = 1_000_000
#: Partners of a text beyond which its pairs are dealt over several tasks.
HUB = 1000
#: 64-bit words of a text's parity sketch.
MARKS = 16
#: Whole cells that 12 bits of a rank can number, and cells into which darts are thrown at a time.
MOST_RANKS, CELLS = 4095, 1 << 20
_EMPTY = np.uint64(0xFFFFFFFFFFFFFFFF)
#: Cumulative Poisson(1) probabilities on 32 bits.
_POISSON = np.array([int(math.exp(-1) * sum(1 / math.factorial(i) for i in range(n + 1)) * 2**32) for n in range(12)], np.uint64)
_ODD = np.uint64(0x9E3779B97F4A7C15)


def elements(raw: np.ndarray, offs: np.ndarray, words: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(hash, text number) of the elements of concatenated texts, by text."""
    start, end, before = split_words(raw, offs)
    h = span_hash(raw, start, end)
    owner = np.repeat(np.arange(len(offs) - 1), np.diff(before))
    n = np.diff(before)
    shingle = np.zeros(len(h), np.uint64)
    padded = np.concatenate([h, np.zeros(words, np.uint64)])
    left = np.repeat(before[1:], n) - np.arange(len(h))  # words from here to the text's end
    for k in range(words):
        shingle = mix(shingle * _ODD + np.where(left > k, padded[k : k + len(h)], np.uint64(k + 1)))
    real = (left >= words) | ((np.repeat(n, n) < words) & (left == np.repeat(n, n)))
    shingle, owner = shingle[real], owner[real]
    key = shingle ^ mix(owner.astype(np.uint64) + np.uint64(1))
    again = np.flatnonzero(pd.Series(key).duplicated().to_numpy())  # a first occurrence keeps the shingle's own hash
    if len(again):
        number = pd.Series(key[again]).groupby(key[again]).cumcount().to_numpy().astype(np.uint64) + np.uint64(1)
        shingle[again] = mix(shingle[again] + number * _ODD)
    return shingle, owner


def weighted_cells(item: np.ndarray, owner: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(element, text number, part) of items (64-bit hashes) with weights: an element for each
    begun unit of an item's weight, the part being 1 but for the last."""
    units = np.ceil(weight).astype(np.int64)
    at = np.repeat(np.arange(len(item)), units)
    number = np.arange(len(at)) - np.repeat(np.cumsum(units) - units, units)
    el = np.where(number > 0, mix(item[at] + number.astype(np.uint64) * _ODD), item[at])
    return el, owner[at], np.minimum(1.0, weight[at] - number)


def signatures(el: np.ndarray, owner: np.ndarray, n_texts: int, k: int = K, weight: np.ndarray | None = None) -> np.ndarray:
    """The earliest dart at each coordinate of each text; all ones for a text without elements.
    weight: above 0, at most 1, of each element (see ``weighted_cells``); else all 1."""
    out = np.full(n_texts * k, _EMPTY)
    n = np.bincount(owner, weight, minlength=n_texts)
    need = k * math.log(k) + 4 * k
    total = np.where(n > 0, n, 1)
    ranks = np.clip(np.ceil(need / total), 1, MOST_RANKS).astype(np.int64)
    limit = np.minimum(need / total, ranks)
    todo = n > 0
    while todo.any():
        own = np.flatnonzero(todo[owner])
        part = (np.cumsum(ranks[owner[own]]) - 1) // CELLS
        for some in np.split(own, np.flatnonzero(np.diff(part)) + 1):
            _throw(el[some], owner[some], ranks, limit, k, out, None if weight is None else weight[some])
        empty = (out.reshape(n_texts, k) == _EMPTY).any(1) & todo
        stuck = empty & (limit >= MOST_RANKS)
        _lend(out.reshape(n_texts, k), np.flatnonzero(stuck))
        todo = empty & ~stuck
        ranks = np.where(todo & (limit >= ranks), np.minimum(ranks * 2, MOST_RANKS), ranks)
        limit = np.where(todo, ranks.astype(float), limit)
    return out.reshape(n_texts, k)


def _lend(sig: np.ndarray, rows: np.ndarray) -> None:
    """Each empty coordinate takes the next filled one's dart, in a circle, hashed with the
    distance; it depends on the text's own darts alone, so equal multisets stay equal."""
    k = sig.shape[1]
    for i in rows:
        full, bare = np.flatnonzero(sig[i] != _EMPTY), np.flatnonzero(sig[i] == _EMPTY)
        if len(full):
            lender = full[np.searchsorted(full, bare) % len(full)]
            sig[i, bare] = mix(sig[i, lender] + ((lender - bare) % k).astype(np.uint64) * _ODD)


def _throw(el: np.ndarray, owner: np.ndarray, ranks: np.ndarray, limit: np.ndarray, k: int, out: np.ndarray, weight: np.ndarray | None = None) -> None:
    reps = ranks[owner]
    at = np.repeat(np.arange(len(el)), reps)
    cell = (np.arange(len(at)) - np.repeat(np.cumsum(reps) - reps, reps)).astype(np.uint64)
    seed = mix(el[at] + cell * _ODD)
    darts = np.searchsorted(_POISSON, seed >> np.uint64(32), side="right")
    of = np.repeat(np.arange(len(seed)), darts)
    number = (np.arange(len(of)) - np.repeat(np.cumsum(darts) - darts, darts)).astype(np.uint64)
    h = mix(seed[of] ^ ((number + np.uint64(1)) * np.uint64(0xC2B2AE3D27D4EB4F)))
    rank = (cell[of] << np.uint64(30)) | (h >> np.uint64(34))
    whose = owner[at[of]]
    early = rank < (limit[whose] * 2.0**30).astype(np.uint64)
    if weight is not None:  # where in its unit of weight a dart falls
        early &= (mix(h) >> np.uint64(11)).astype(float) * 2.0**-53 < weight[at[of]]
    rank, h, whose = rank[early], h[early], whose[early]
    low = h & np.uint64(0x3FFFFFFF)
    np.minimum.at(out, whose * k + (low % np.uint64(k)).astype(np.int64), (rank << np.uint64(22)) | (low >> np.uint64(8)))


def band_keys(sig: np.ndarray, bands: int = BANDS) -> np.ndarray:
    """A 64-bit key for each band of each signature; the band's number is part of it."""
    rows = sig.shape[1] // bands
    key = np.repeat(mix(np.arange(1, bands + 1, dtype=np.uint64))[None, :], len(sig), 0)
    for r in range(rows):
        key = mix(key * _ODD + sig[:, r::rows][:, :bands])
    return key.view(np.int64)


def _fresh(tid: np.ndarray, seen: set[int]) -> np.ndarray:
    """Whether each id comes for the first time; seen takes them up."""
    first = ~pd.Series(tid).duplicated().to_numpy() & ~np.array([t in seen for t in tid.tolist()], bool)
    seen.update(tid[first].tolist())
    return first


def sketch_table(texts: DataFrame) -> DataFrame:
    """(tid, n, bands) of texts (tid, text) with elements: their number and the band keys; equal
    texts of a batch once."""

    def run(batches):
        for batch in batches:
            seen: set[int] = set()
            for part in chunks(batch, "text", 1 << 20):
                part = part.filter(pa.array(_fresh(part.column(0).to_numpy(zero_copy_only=False), seen)))
                raw, offs = utf8(part.column(1))
                el, owner = elements(raw, offs)
                n = np.bincount(owner, minlength=part.num_rows)
                keys = band_keys(signatures(el, owner, part.num_rows)[n > 0])
                bands = pa.ListArray.from_arrays(pa.array(np.arange(len(keys) + 1, dtype=np.int32) * BANDS), pa.array(keys.ravel()))
                yield pa.RecordBatch.from_arrays([part.column(0).filter(pa.array(n > 0)), pa.array(n[n > 0].astype(np.int64)), bands], names=["tid", "n", "bands"])

    return texts.mapInArrow(tidy(run), "tid long, n long, bands array<long>")


def element_table(texts: DataFrame) -> DataFrame:
    """(tid, els): sorted 64-bit element hashes of texts (tid, text), as little-endian bytes;
    equal texts of a batch once."""

    def run(batches):
        for batch in batches:
            seen: set[int] = set()
            for part in chunks(batch, "text", 1 << 20):
                part = part.filter(pa.array(_fresh(part.column(0).to_numpy(zero_copy_only=False), seen)))
                raw, offs = utf8(part.column(1))
                el, owner = elements(raw, offs)
                el = el[np.lexsort((el, owner))]
                cut = np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=part.num_rows))]) * 8
                blob = el.astype("<u8").tobytes()
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([blob[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)], pa.binary())], names=["tid", "els"])

    return texts.mapInArrow(tidy(run), "tid long, els binary")


def weighted_jaccard(a: bytes, b: bytes) -> float:
    """Of two element lists; elements are distinct within each."""
    x, y = np.frombuffer(a, "<u8"), np.frombuffer(b, "<u8")
    both = np.concatenate([x, y])
    both.sort()
    shared = int((both[1:] == both[:-1]).sum())
    return shared / max(1, len(both) - shared)


def verified(pairs: DataFrame, els: DataFrame, least: float) -> DataFrame:
    """The pairs (a, b) whose texts reach the similarity. Only elements of texts in a pair move.
    A text b of more than HUB partners is repeated over as many cells as it takes, among which
    its partners are dealt out."""
    pairs = settle(pairs, "asked")
    asked = settle(pairs.select(F.explode(F.array("a", "b")).alias("tid")).distinct(), "asked-ids")
    own = els.join(maybe_broadcast(asked, BROADCAST_IDS), "tid", "left_semi")
    hubs = pairs.groupBy("b").agg(F.ceil(F.count(F.lit(1)) / HUB).cast("int").alias("cells")).where("cells > 1")
    hubs = maybe_broadcast(settle(hubs, "hubs"), BROADCAST_IDS)
    cells = F.coalesce("cells", F.lit(1))
    dealt = pairs.join(hubs, "b", "left").select("a", "b", F.pmod(F.xxhash64("a"), cells).cast("int").alias("cell"))
    right = own.select(F.col("tid").alias("b"), F.col("els").alias("els_b")).join(hubs, "b", "left")
    right = right.select("b", "els_b", F.explode(F.sequence(F.lit(0), cells - 1)).alias("cell"))
    joined = dealt.join(own.select(F.col("tid").alias("a"), F.col("els").alias("els_a")), "a").join(right, ["b", "cell"])

    def run(batches):
        for batch in batches:
            a, b = (batch.column(batch.schema.get_field_index(c)) for c in ("els_a", "els_b"))
            good = np.array([weighted_jaccard(x.as_buffer(), y.as_buffer()) >= least for x, y in zip(a, b, strict=True)], bool)
            yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index(c)).filter(pa.array(good, pa.bool_())) for c in ("a", "b")], names=["a", "b"])

    return joined.select("a", "b", "els_a", "els_b").mapInArrow(tidy(run), "a long, b long")


def _collided(members: DataFrame) -> DataFrame | None:
    """The ids that stand for several texts; None where there are none, as nearly always."""
    odd = members.where("tid is not null").groupBy("tid").agg(F.min("other").alias("lo"), F.max("other").alias("hi")).where("lo <> hi")
    odd = settle(odd.select("tid"), "collided")
    return maybe_broadcast(odd, BROADCAST_IDS) if odd.limit(1).count() else None


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", least: float = LEAST) -> DataFrame:
    """(doc_id, class_id): the least doc_id of each document's class."""
    members, labels = _classes(docs, doc_id, text, least)
    odd = _collided(members)
    alike = members if odd is None else members.join(odd, "tid", "left_anti")
    ids = settle(alike.where("tid is not null").groupBy("tid").agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("n")), "ids")
    lone = ids.join(labels, F.col("tid") == F.col("id"), "left").select("tid", "first", "n", F.coalesce("cluster", "tid").alias("cluster"))
    least_id = lone.groupBy("cluster").agg(F.min("first").alias("class_id"), F.sum("n").alias("n"))
    classes = settle(lone.select("tid", "cluster").join(least_id.where("n > 1"), "cluster").select("tid", "class_id"), "classes")
    out = alike.join(maybe_broadcast(classes, BROADCAST_IDS), "tid", "left").select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"))
    if odd is None:
        return out
    apart = members.join(odd, "tid", "left_semi")
    own = apart.groupBy("tid", "other").agg(F.min("doc_id").alias("class_id"))
    return out.unionByName(apart.join(own, ["tid", "other"]).select("doc_id", "class_id"))


def deduplicate(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", least: float = LEAST) -> DataFrame:
    """docs with one document of each class: the one with the least doc_id (nulls last). Rows
    with null text stay. The rows to drop, not the texts, are moved."""
    members, labels = _classes(docs, doc_id, text, least)
    odd = _collided(members)
    own = members.where("tid is not null")
    own = (own if odd is None else own.join(odd, "tid", "left_anti")).groupBy("doc_id", "tid").agg(F.count(F.lit(1)).alias("n"))
    own = own.join(maybe_broadcast(labels, BROADCAST_IDS), F.col("tid") == F.col("id"), "left").select("doc_id", "tid", "n", F.coalesce("cluster", "tid").alias("cluster"))
    own = settle(own.withColumn("place", F.struct(F.col("doc_id").isNull().alias("no"), "doc_id", "tid")), "members")
    groups = settle(own.groupBy("cluster").agg(F.min("place").alias("best"), F.sum("n").alias("size")).where("size > 1"), "groups")
    found = own.join(maybe_broadcast(groups, BROADCAST_IDS), "cluster").withColumn("keep", F.col("place") == F.col("best"))
    d, t = (next(n for n in (f"{stem}{k}" for k in range(len(docs.columns) + 1)) if n not in docs.columns) for stem in ("_doc", "_text"))
    found = settle(found.where(~F.col("keep") | (F.col("n") > 1)).select(F.col("doc_id").alias("found_doc"), F.col("tid").alias("found_text"), "keep"), "found")
    marked = docs.select("*", F.col(doc_id).alias(d), F.when(F.col(text).isNotNull(), F.xxhash64(text)).alias(t))

    def taken(rows: DataFrame, how: str) -> DataFrame:
        side = rows.select(F.struct("found_doc", "found_text").alias(f"{d}{t}"))
        side = maybe_broadcast(side, BROADCAST_IDS)
        return marked.join(side, marked[d].eqNullSafe(side[f"{d}{t}"]["found_doc"]) & (marked[t] == side[f"{d}{t}"]["found_text"]), how)

    once = taken(found, "left_anti").select(*docs.columns)
    again = found.where("keep")
    if not again.limit(1).count():
        return once
    # repeated rows of a kept document: one of them stays
    extra = taken(again, "left_semi").dropDuplicates([d, t])
    return once.unionByName(extra.select(*docs.columns))


def _classes(docs: DataFrame, doc_id: str, text: str, least: float) -> tuple[DataFrame, DataFrame]:
    """(doc_id, tid, other) of every row, and (id, cluster) of the texts that have a link."""
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), F.xxhash64(text).alias("tid"))
    texts = rows.where("text is not null").select("tid", "text")
    sketches = settle(sketch_table(texts), "bands")
    bands = sketches.select("tid", "n", F.explode("bands").alias("key"))
    shared = bands.groupBy("key").agg(F.min("tid").alias("lo"), F.max("tid").alias("hi"), F.count(F.lit(1)).alias("met")).where("lo < hi")
    shared = settle(shared.select("key", "met"), "buckets")
    members = settle(bands.join(maybe_broadcast(shared, BROADCAST_IDS), "key").distinct(), "members")
    central = settle(members.groupBy("tid").agg(F.sum("met").alias("met")), "central")
    ranked = members.drop("met").join(maybe_broadcast(central, BROADCAST_IDS), "tid")
    reps = settle(ranked.groupBy("key").agg(F.max_by(F.struct("tid", "n"), F.struct("met", "tid")).alias("rep")), "reps")
    in_buckets = settle(members.join(maybe_broadcast(reps, BROADCAST_IDS), "key").select("key", "tid", "n", F.col("rep.tid").alias("rep"), F.col("rep.n").alias("rep_n")), "in-buckets")
    discard(sketches, shared, members, reps)
    sizes = F.least("n", "rep_n") >= F.greatest("n", "rep_n") * least - 1e-9
    star = in_buckets.where((F.col("tid") != F.col("rep")) & sizes).groupBy(F.col("tid").alias("a"), F.col("rep").alias("b")).agg(F.count(F.lit(1)).alias("n"))
    star = settle(star, "stars")
    els = element_table(texts.join(maybe_broadcast(central.select("tid"), BROADCAST_IDS), "tid", "left_semi"))
    els = settle(els.dropDuplicates(["tid"]), "elements")

    # the likeliest partner first; then whatever that has not joined yet
    first = star.groupBy("a").agg(F.max_by("b", F.struct("n", F.negative("b"))).alias("b"))
    links = settle(verified(first, els, least), "links")
    labels = clusters(links, "a", "b")
    named = lambda t, c, out: t.join(labels.select(F.col("id").alias(c), F.col("cluster").alias(out)), c, "left").withColumn(out, F.coalesce(out, c))
    rest = star.join(first, ["a", "b"], "left_anti").select("a", "b")
    apart = named(named(rest, "a", "ca"), "b", "cb").where("ca <> cb").select("a", "b")
    links = settle(links.unionByName(verified(apart, els, least)), "links")
    labels = clusters(links, "a", "b")
    links = settle(links.unionByName(verified(_across(in_buckets.select("key", "tid"), labels, els, least), els, least)), "links")
    labels = settle(clusters(links, "a", "b"), "labels")
    discard(els, in_buckets, star, central)

    every = rows.select("doc_id", F.when(F.col("text").isNotNull(), F.col("tid")).alias("tid"), F.xxhash64(F.lit(1), "text").alias("other"))
    return every, labels


def _flat(els: DataFrame) -> DataFrame:
    """(tid, el): one row for each element."""

    def run(batches):
        for batch in batches:
            for tid, blob in zip(batch.column(0), batch.column(1), strict=True):
                own = np.frombuffer(blob.as_buffer(), "<i8")
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), tid.as_py())), pa.array(own)], names=["tid", "el"])

    return els.select("tid", "els").mapInArrow(tidy(run), "tid long, el long")


def _marks(els: DataFrame) -> DataFrame:
    """(id, w0, w1, …): the parity sketch of each text's elements, a bit flipped by each."""

    def run(batches):
        for batch in batches:
            rows = [np.packbits(np.bincount((np.frombuffer(b.as_buffer(), "<u8") & np.uint64(64 * MARKS - 1)).astype(np.int64), minlength=64 * MARKS).astype(np.uint8) & 1) for b in batch.column(1)]
            words = np.array(rows, np.uint8).reshape(-1, 8 * MARKS).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(np.ascontiguousarray(words[:, k])) for k in range(MARKS))], names=["id", *(f"w{k}" for k in range(MARKS))])

    return els.select("tid", "els").mapInArrow(tidy(run), ", ".join(["id long", *(f"w{k} long" for k in range(MARKS))]))


def _across(in_buckets: DataFrame, labels: DataFrame, els: DataFrame, least: float) -> DataFrame:
    """Pairs that may be similar enough among texts whose buckets hold several classes, the two
    of different classes. An exact prefix join: elements in rarest-first order, each text under
    the few first ones (elements of one text alone stand in front and need no entry), a pair kept if
    enough elements can follow one that it shares and their sketches allow it. Under an element its largest class only
    meets the others, so a class of very many copies is not paired with itself."""
    own = in_buckets.join(maybe_broadcast(labels.withColumnRenamed("id", "tid"), BROADCAST_IDS), "tid", "left").withColumn("cluster", F.coalesce("cluster", "tid"))
    mixed = own.groupBy("key").agg(F.min("cluster").alias("lo"), F.max("cluster").alias("hi")).where("lo < hi").select("key")
    texts = settle(own.join(mixed, "key", "left_semi").select("tid", "cluster").distinct(), "mixed")
    # an element of one text alone cannot be shared: texts with too many of those are out
    own = els.join(maybe_broadcast(texts, BROADCAST_IDS), "tid", "left_semi")
    lone = _flat(own).groupBy("el").agg(F.count(F.lit(1)).alias("df"), F.first("tid").alias("tid")).where("df = 1").groupBy("tid").agg(F.count(F.lit(1)).alias("lone"))
    need = lambda n: F.ceil(n * least - 1e-9)
    size = (F.octet_length("els") / 8).cast("long")
    can = own.select("tid", size.alias("n")).join(lone, "tid", "left").where(F.col("n") - F.coalesce("lone", F.lit(0)) >= need(F.col("n")))
    able = settle(can.select("tid", "n").join(maybe_broadcast(texts, BROADCAST_IDS), "tid"), "able")
    flat = settle(_flat(els.join(maybe_broadcast(able, BROADCAST_IDS), "tid", "left_semi")), "flat")
    often = flat.groupBy("el").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    listed = flat.join(often, "el").groupBy("tid").agg(F.array_sort(F.collect_list(F.struct("df", "el"))).alias("x")).join(maybe_broadcast(able, BROADCAST_IDS), "tid")
    n, alone = F.col("n"), (F.col("n") - F.size("x")).cast("int")
    first = F.slice("x", 1, F.greatest(n - need(n) + 1 - alone, F.lit(0)).cast("int"))
    rows = listed.select("tid", "cluster", "n", alone.alias("alone"), F.posexplode(first).alias("at", "e"))
    rows = settle(rows.select(F.col("e.el").alias("key"), F.col("tid").alias("id"), "cluster", "n", (F.col("alone") + F.col("at")).alias("pos")), "prefixes")
    per = rows.groupBy("key", "cluster").agg(F.count(F.lit(1)).alias("rows"))
    keys = per.groupBy("key").agg(F.max_by("cluster", F.struct("rows", "cluster")).alias("major"), F.count(F.lit(1)).alias("several")).where("several > 1")
    marks = settle(_marks(els.join(maybe_broadcast(able, BROADCAST_IDS), "tid", "left_semi")), "marks")
    index = rows.join(keys, "key").select("key", "id", "cluster", "n", "pos", (F.col("cluster") != F.col("major")).alias("minor"))
    index = settle(index.join(maybe_broadcast(marks, BROADCAST_IDS // 8), "id"), "index")
    p = Predicate("text", "jaccard", least)
    left, right = (sided(t, side) for t, side in zip(salted(index, index.where("minor")), "lr", strict=True))
    on = F.lit(True)
    for k in ("key", "cell_l", "cell_r"):
        on = on & (F.col(f"l_{k}") == F.col(f"r_{k}"))
    close = sketch_ok(p, F.col("l_n"), F.col("r_n"), *([F.col(f"{side}_w{k}") for k in range(MARKS)] for side in "lr"))
    near = left.join(right, on & (F.col("l_cluster") != F.col("r_cluster")) & meets(p, "late", ALL_FILTERS) & close)
    pairs = settle(near.select(F.least("l_id", "r_id").alias("a"), F.greatest("l_id", "r_id").alias("b")).distinct(), "across")
    discard(texts, able, flat, rows, marks, index)
    return pairs
