"""Mixing sources to target weights by Pareto order sampling, in DataFrame functions only.

Each source gets a target in words: its weight's share of the whole, but no more than
max_repeat times what it holds; what is over goes to the others by weight (a water level).
Inside a source the documents' expected copies follow their appeal the same way. The whole
part of the expected copies is certain. The rest is an unequal-probability sample: a document
with inclusion probability p and a fixed uniform u has the rank (u / (1 - u)) / (p / (1 - p)),
and documents enter by rank until one would pass the words still wanted. That one is passed over,
and if that misses the target by more than TOLERANCE, as taking it does, a further round takes the documents behind
it of less than twice what is missing, again by rank. In the end a source takes that one of
the documents it passed over, in place of all behind it, which brings it nearest to its
target, if one does. Every round at least halves what is missing, or ends the source.

No source's documents meet in one task: ranks fall into 2^20 bins, the bins are summed in two
steps of 1024, and only the bin in which a round ends is ordered row by row.

Defined cases: a null text has no words and is never short of its (zero) share; a null source
is a source of its own, last in order; rows with equal id and rank stand or fall together;
an empty table gives no row; a table without words takes none; a text of any length counts
whole; columns of the input other than id, text and source do not matter, and those that have
names of our own stay as they are.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, maybe_broadcast, settle

MAX_REPEAT = 3
BINS = 1024
#: Share of its target that a source may miss before another round, and rounds (each halves it).
TOLERANCE, ROUNDS = 0.001, 5
SHORT_WORDS, SHORT_APPEAL = 50, 0.5
#: Rows of the table of sources and appeals that may be broadcast.
BROADCAST_CLASSES = 50_000


def word_count(text: str) -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def default_appeal(size: Column) -> Column:
    """Relative worth of a document: very short ones count half."""
    return F.when(size < SHORT_WORDS, SHORT_APPEAL).otherwise(1.0)


def water_level(df: DataFrame, parts: list[str], weight: str, cap: str, total: str, out: str) -> DataFrame:
    """Adds out = least(cap, level * weight), with the level at which out sums to total in each
    part. Rows are one per source or class; caps sum to total at least."""
    safe = F.when(F.col(weight) > 0, F.col(cap) / F.col(weight)).otherwise(0.0)
    by = Window.partitionBy(*(F.col(c) for c in parts)) if parts else Window.partitionBy(F.lit(1))
    order = by.orderBy("_ratio", cap, weight)
    df = df.withColumn("_ratio", safe).withColumn("_n", F.row_number().over(order))
    seq = by.orderBy("_n")
    df = df.withColumn("_before", F.coalesce(F.sum(cap).over(seq.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
    df = df.withColumn("_rest", F.sum(weight).over(seq.rowsBetween(0, Window.unboundedFollowing)))
    df = df.withColumn("_lv", F.when(F.col("_rest") > 0, F.greatest(F.lit(0.0), F.col(total) - F.col("_before")) / F.col("_rest")).otherwise(0.0))
    first = F.min(F.when(F.col("_ratio") >= F.col("_lv"), F.struct("_n", "_lv"))).over(by)
    level = F.coalesce(first["_lv"], F.max("_ratio").over(by))
    return df.withColumn(out, F.least(F.col(cap).cast("double"), level * F.col(weight))).drop("_ratio", "_n", "_before", "_rest", "_lv")


def _uniform(doc_id: Column, seed: int) -> Column:
    """A fixed number above 0 and below 1 for each id, from 52 bits of an MD5."""
    text = F.concat(F.coalesce(doc_id.cast("string"), F.lit("null")), F.lit(f"#{seed}"))
    return (F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("double") + 0.5) / F.lit(float(1 << 52))


def plan(docs: DataFrame, seed: int = 7, max_repeat: int = MAX_REPEAT, text: str = "text", weights: Column | None = None, appeal=default_appeal) -> tuple[DataFrame, DataFrame]:
    """(sized, classes): the rows (doc_id, source, size, appeal, u) and, for each source and
    appeal, its target, expected copies and where its sample ends. weights is a Column over
    ``rank`` (the source's place in code-point order, null last, from 1)."""
    sized = docs.select("doc_id", "source", word_count(text).alias("size")).withColumn("appeal", appeal(F.col("size"))).withColumn("u", _uniform(F.col("doc_id"), seed))
    sized = settle(sized, "sized")
    classes = sized.groupBy("source", "appeal").agg(F.sum("size").cast("double").alias("csize"))
    classes = settle(classes.withColumn("source_size", F.sum("csize").over(Window.partitionBy("source"))), "classes")
    sources = classes.groupBy("source").agg(F.max("source_size").alias("source_size"))
    every = Window.partitionBy(F.lit(1))
    sources = sources.withColumn("rank", F.row_number().over(every.orderBy(F.col("source").asc_nulls_last())))
    weights = (F.col("rank") - 1) % 3 + 1 if weights is None else weights
    sources = sources.select("source", weights.cast("double").alias("w"), F.sum("source_size").over(every).alias("total"), (F.col("source_size") * max_repeat).alias("cap"))
    sources = water_level(sources, [], "w", "cap", "total", "target").select("source", "target")
    by_source = classes.alias("c").join(sources.alias("s"), F.col("c.source").eqNullSafe(F.col("s.source"))).select("c.*", "target")
    by_source = by_source.withColumn("pull", F.col("appeal") * F.col("csize")).withColumn("most", F.col("csize") * max_repeat)
    by_source = water_level(by_source, ["source"], "pull", "most", "target", "words")
    copies = F.when(F.col("csize") > 0, F.round(F.col("words") / F.col("csize"), 9)).otherwise(0.0)
    by_source = by_source.withColumn("copies", copies).withColumn("whole", F.floor("copies")).withColumn("p", F.col("copies") - F.col("whole"))
    wanted = F.col("target") - F.sum(F.col("whole") * F.col("csize")).over(Window.partitionBy("source"))
    by_source = settle(by_source.select("source", "appeal", "source_size", "target", "whole", "p", wanted.alias("wanted")), "targets")
    return sized, _endings(sized, by_source)


def _ranked(sized: DataFrame, classes: DataFrame) -> DataFrame:
    """sized with its class's columns, the Pareto rank q and its bin; q is null without a chance."""
    held = maybe_broadcast(classes, BROADCAST_CLASSES).alias("k")
    out = sized.alias("d").join(held, F.col("d.source").eqNullSafe(F.col("k.source")) & (F.col("d.appeal") == F.col("k.appeal")))
    out = out.select("d.*", *(f"k.{c}" for c in classes.columns if c not in ("source", "appeal")))
    odds = (F.col("u") / (1 - F.col("u"))) / (F.col("p") / (1 - F.col("p")))
    out = out.withColumn("q", F.when(F.col("p") > 0, odds))
    return out.withColumn("bin", F.floor(F.col("q") / (1 + F.col("q")) * (BINS * BINS)).cast("long"))


STEP = "array<struct<after:struct<q:double,doc_id:{id}>,at:struct<q:double,doc_id:{id}>,under:double,over:double>>"


def _place() -> Column:
    return F.struct("q", "doc_id")


def _endings(sized: DataFrame, by_source: DataFrame) -> DataFrame:
    """by_source with steps, one for each round of the source's sample: it takes documents whose
    (rank, id) is beyond ``after`` and below ``at`` and whose size is below ``under``. The last
    step may take the document at ``at`` too (``over`` is not null then), or have no end."""
    kind = STEP.format(id=sized.schema["doc_id"].dataType.simpleString())
    state = by_source.select("source", "target", F.col("wanted").alias("gap"), F.lit(None).cast(kind.split("after:")[1].split(",at:")[0]).alias("after"), F.array().cast(kind).alias("steps"))
    state = settle(state.dropDuplicates(["source"]), "state")
    ended = []
    for k in range(ROUNDS):
        found = settle(_crossings(sized, by_source, state), "crossings")
        every = state.alias("s").join(maybe_broadcast(found, BROADCAST_CLASSES).alias("f"), F.col("s.source").eqNullSafe(F.col("f.source")), "left")
        under = F.lit(float("inf")) if k == 0 else F.col("s.gap") * 2
        left = F.col("s.gap") - F.coalesce("f.have", F.lit(0.0))
        step = F.struct(F.col("s.after").alias("after"), F.col("f.at").alias("at"), under.alias("under"), (F.col("f.size") - left).alias("over"))
        more = F.when(F.col("f.source_found"), F.array_append("s.steps", step)).otherwise(F.col("s.steps"))
        state = settle(every.select("s.source", "s.target", left.alias("gap"), F.col("f.at").alias("after"), more.cast(kind).alias("steps")), "state")
        least = F.least("gap", F.array_min(F.transform("steps", lambda x: x["over"])))
        again = F.col("after").isNotNull() & (least >= 1) & (least > F.col("target") * TOLERANCE)
        again = again if k + 1 < ROUNDS else F.lit(False)
        ended.append(state.where(~again))
        state = state.where(again)
        if not state.limit(1).count():
            break
    # the passed-over document that comes nearer than what the last round reached, if there is one
    done = reduce(DataFrame.unionByName, ended)
    best = F.array_min(F.transform(F.filter("steps", lambda x: x["over"].isNotNull()), lambda x, i: F.struct(x["over"].alias("over"), i.alias("i"))))
    cut = F.transform(F.slice("steps", 1, best["i"] + 1), lambda x, i: x.withField("over", F.when(i == best["i"], x["over"])))
    bare = F.transform("steps", lambda x: x.withField("over", F.lit(None).cast("double")))
    done = done.select("source", F.when(best["over"] < F.col("gap"), cut).otherwise(bare).alias("steps"))
    out = by_source.alias("a").join(done.alias("c"), F.col("a.source").eqNullSafe(F.col("c.source")), "left")
    return settle(out.select(*(f"a.{c}" for c in by_source.columns), "c.steps"), "endings")


def _crossings(sized: DataFrame, by_source: DataFrame, state: DataFrame) -> DataFrame:
    """For each source of state: whether a document is left to its round, have (words taken in
    it) and, if one passes what is missing, its place ``at`` and size. have stops before it."""
    ask = by_source.alias("b").join(state.alias("s"), F.col("b.source").eqNullSafe(F.col("s.source"))).select("b.*", "s.gap", "s.after")
    rows = _ranked(sized, ask).where(F.col("q").isNotNull()).where(F.col("after").isNull() | ((_place() > F.col("after")) & (F.col("size") < F.col("gap") * 2)))
    by, run = Window.partitionBy("source"), Window.partitionBy("source").orderBy("b")
    at = whole = None
    for width in (BINS, 1):
        part = rows
        if at is not None:
            low = maybe_broadcast(at, BROADCAST_CLASSES).alias("e")
            part = rows.alias("r").join(low, F.col("r.source").eqNullSafe(F.col("e.source")) & (F.floor(F.col("r.bin") / BINS) == F.col("e.b"))).select("r.*", F.col("e.have"))
        else:
            part = part.withColumn("have", F.lit(0.0))
        sums = part.groupBy("source", F.floor(F.col("bin") / width).alias("b")).agg(F.sum("size").cast("double").alias("s"), F.max("gap").alias("gap"), F.max("have").alias("have"))
        sums = sums.withColumn("upto", F.sum("s").over(run) + F.col("have"))
        first = F.min(F.when(F.col("upto") > F.col("gap"), F.struct("b", (F.col("upto") - F.col("s")).alias("have"))))
        sums = sums.withColumn("x", first.over(by)).groupBy("source").agg(F.max("x").alias("x"), F.max("upto").alias("all"))
        sums = settle(sums, "bins")
        whole = sums.where("x is null").select("source", "all") if at is None else whole
        at = sums.where("x is not null").select("source", "x.b", "x.have")
    last = rows.alias("r").join(maybe_broadcast(at, BROADCAST_CLASSES).alias("e"), F.col("r.source").eqNullSafe(F.col("e.source")) & (F.col("r.bin") == F.col("e.b")))
    last = last.select("r.source", "r.q", "r.doc_id", "r.size", "r.gap", "e.have").groupBy("source", "q", "doc_id").agg(F.sum("size").cast("double").alias("size"), F.max("gap").alias("gap"), F.max("have").alias("have"))
    order = Window.partitionBy("source").orderBy("q", "doc_id")
    last = last.withColumn("upto", F.col("have") + F.sum("size").over(order)).where(F.col("upto") > F.col("gap"))
    last = last.groupBy("source").agg(F.min(F.struct("q", "doc_id", "size", (F.col("upto") - F.col("size")).alias("have"))).alias("x"))
    crossed = last.select("source", F.lit(True).alias("source_found"), F.struct("x.q", "x.doc_id").alias("at"), "x.size", "x.have")
    rest = whole.select("source", F.lit(True).alias("source_found"), F.lit(None).cast(crossed.schema["at"].dataType).alias("at"), F.lit(None).cast("double").alias("size"), F.col("all").alias("have"))
    return crossed.unionByName(rest)


def copies(sized: DataFrame, classes: DataFrame) -> DataFrame:
    """sized with source_size, target and copies."""
    rows = _ranked(sized, classes)
    place = _place()
    inside = lambda x: (x["after"].isNull() | (place > x["after"])) & (x["at"].isNull() | (place < x["at"])) & (F.col("size") < x["under"])
    sampled = F.exists("steps", lambda x: inside(x) | F.coalesce(x["over"].isNotNull() & (place == x["at"]), F.lit(False)))
    extra = F.when(F.col("q").isNull(), 0).when(F.coalesce(sampled, F.lit(False)), 1).otherwise(0)
    return rows.withColumn("copies", (F.col("whole") + extra).cast("int"))


def mix_table(docs: DataFrame, **options) -> DataFrame:
    """One row for each document: doc_id, source, size, source_size, target, copies, taken."""
    rows = copies(*plan(docs, **options))
    return rows.select("doc_id", "source", "size", F.col("source_size").cast("long").alias("source_size"), "target", "copies", (F.col("copies") * F.col("size")).cast("long").alias("taken"))


def mixed_documents(docs: DataFrame, text: str = "text", **options) -> DataFrame:
    """docs, each row as often as the mix takes it. The choice is made row by row from the small
    table of endings, so the texts are not shuffled."""
    _, classes = plan(docs, text=text, **options)
    seed = options.get("seed", 7)
    own = docs.withColumn("_row", F.struct(*docs.columns)).select("doc_id", "source", word_count(text).alias("size"), "_row")
    own = own.withColumn("appeal", options.get("appeal", default_appeal)(F.col("size"))).withColumn("u", _uniform(F.col("doc_id"), seed))
    taken = copies(own, classes).where("copies > 0").withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies"))))
    return taken.select("_row.*")
