"""Mixing sources to target weights by a low-discrepancy schedule (DataFrame functions only).

The rows of a source are shuffled by a hash and laid end to end; the stream, walked round at most
``max_repeats`` times, is cut into blocks of ``block`` words.  Slot t of the mix belongs to the source in whose
interval of cumulative targets the t-th golden-ratio point falls; the slots of a source are ranked, and its slot of
rank k is joined with block k of its stream.  Any stretch of the mix thus holds the sources close to their weights.
A source takes just as many blocks as its target needs: slots beyond are left empty, a source that got too few (or,
being tiny, none) gets the rest at the end, and the last block is cut, so every source gets its target to the word.

Points are integers of 52 bits, so the schedule is the same at any length.  Prefix sums and ranks are kept in cells
(hash ranges of a source; stretches of slots), so a source that holds a third of all rows is never sorted by one
task; the table of the sources themselves, one row each, is.

Defined results: a null text has size 0 and a row of size 0 takes part with nothing taken; a null source is a
source of its own and comes last; a very long text spans many blocks; ties in the shuffle go by id and size; repeated
rows each have a place in the stream; an empty table gives an empty result; input columns that clash are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, few, materialise, numbered, row_uid, text_or_empty

#: Points are multiples of 1 / 2 ** 52; a step of the golden ratio, in two halves.
POINTS, HALF, GRID = 1 << 52, 1 << 26, 4096
STEP = int(0.6180339887498949 * POINTS) | 1


def sized(docs: DataFrame, cells: int = 1024, seed: int = 7) -> DataFrame:
    """doc_id, uid, source, skey (sorts nulls last), size, h (shuffle order), cell."""
    body = text_or_empty()
    h = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.md5(body))), 1, 13), 16, 10).cast("long")
    skey = F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("z"))
    rows = docs.select("doc_id", row_uid("doc_id", "text", "source").alias("uid"), "source", skey.alias("skey"), F.regexp_count(body, F.lit(WORD)).cast("long").alias("size"), h.alias("h"))
    return rows.withColumn("cell", (F.col("h") / F.lit(2**52 // cells)).cast("int"))


def targets(rows: DataFrame, weights: tuple[float, ...] = (3.0, 1.0, 2.0), share: float = 1.5, max_repeats: float = 2.0) -> DataFrame:
    """skey, source_size, target.  The table has a row for each source.

    Weights repeat over the sources in order.  Water is filled by weight: sources are met in order of cap to
    weight; those whose cap is under the level stop at it, and the rest share what is left.
    """
    sources = rows.groupBy("skey").agg(F.sum("size").alias("source_size"))
    nth, all_ = Window.orderBy("skey"), Window.partitionBy()
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod(F.row_number().over(nth) - 1, F.lit(len(weights))) + 1).cast("int"))
    capped = sources.select("skey", "source_size", w.alias("w"), (F.lit(max_repeats) * F.col("source_size")).alias("cap"))
    by_ratio = Window.orderBy((F.col("cap") / F.col("w")).asc(), "skey").rowsBetween(Window.unboundedPreceding, -1)
    level = (F.lit(share) * F.sum("source_size").over(all_) - F.coalesce(F.sum("cap").over(by_ratio), F.lit(0.0))) / (F.sum("w").over(all_) - F.coalesce(F.sum("w").over(by_ratio), F.lit(0.0)))
    open_ = capped.withColumn("level", level).withColumn("open", F.col("level") <= F.col("cap") / F.col("w"))
    final = F.max(F.when(F.col("open"), F.col("level"))).over(all_)
    return open_.withColumn("final", final).select("skey", "source_size", F.when(F.col("open"), F.least("cap", F.col("final") * F.col("w"))).otherwise(F.col("cap")).alias("target"))


def _point(slot: Column) -> Column:
    """``slot * STEP`` modulo ``POINTS``, without an overflow of 64 bits."""
    low, high = slot % HALF, F.floor(slot / F.lit(float(HALF))).cast("long") % HALF
    middle = (low * (STEP // HALF) + high * (STEP % HALF)) % HALF
    return (low * (STEP % HALF) + middle * HALF) % POINTS


def schedule(goals: DataFrame, block: int = 128, stretch: int = 65536) -> DataFrame:
    """slot, skey, rank: the source of every slot and the slot's rank in its source (= the block that it takes).

    Cells of a grid over the cumulative targets turn the look-up of a point into an equi-join.  ``goals``: skey,
    target, reach (the words that a source gives).
    """
    spark = goals.sparkSession
    run = Window.orderBy("skey").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    total = F.sum("target").over(Window.partitionBy())
    ends = goals.where("target > 0").select("skey", F.sum("target").over(run).alias("hi"), total.alias("total"), F.ceil(F.col("reach") / F.lit(block)).cast("long").alias("need"))
    shares = ends.select("skey", "need", F.lag("hi", 1, 0.0).over(Window.orderBy("skey")).alias("lo"), "hi", "total")
    last = F.col("hi") == F.max("hi").over(Window.partitionBy())
    at = lambda c: F.floor(F.col(c) / F.col("total") * F.lit(float(POINTS))).cast("long")
    shares = materialise(shares.select("skey", "need", at("lo").alias("lo"), F.when(last, POINTS).otherwise(at("hi")).alias("hi")), "shares")
    cell = POINTS // GRID
    div = lambda c: F.floor(F.col(c) / F.lit(float(cell))).cast("int")
    grid = shares.where("hi > lo").withColumn("grid", F.explode(F.sequence(div("lo"), F.least(F.lit(GRID - 1), div("hi")))))
    words = goals.agg(F.sum("target")).first()[0] or 0.0
    points = spark.range(int(-(-words // block))).select(F.col("id").alias("slot"), _point(F.col("id")).alias("point")).withColumn("grid", div("point"))
    placed = points.join(few(grid), "grid").where("point >= lo AND point < hi").select("slot", "skey", "need", F.floor(F.col("slot") / stretch).alias("stretch"))
    inside = Window.partitionBy("skey", "stretch").orderBy("slot")
    before = Window.partitionBy("skey").orderBy("stretch").rowsBetween(Window.unboundedPreceding, -1)
    counts = materialise(placed.groupBy("skey", "stretch").count(), "stretches")
    offsets = counts.select("skey", "stretch", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("offset"))
    ranked = placed.withColumn("n", F.row_number().over(inside) - 1).join(few(offsets), ["skey", "stretch"]).withColumn("rank", F.col("n") + F.col("offset"))
    # What the points left out stands at the end, source by source.
    got = shares.join(counts.groupBy("skey").agg(F.sum("count").alias("got")), "skey", "left").withColumn("got", F.coalesce("got", F.lit(0)))
    lacking = got.where("got < need").withColumn("slot", F.coalesce(F.sum(F.col("need") - F.col("got")).over(Window.orderBy("skey").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)) + int(-(-words // block)))
    tail = lacking.select("skey", "got", "slot", F.explode(F.sequence("got", F.col("need") - 1)).alias("rank")).select((F.col("slot") + F.col("rank") - F.col("got")).alias("slot"), "skey", "rank")
    return ranked.where("rank < need").select("slot", "skey", "rank").unionByName(tail)


def streams(docs: DataFrame, weights: tuple[float, ...] = (3.0, 1.0, 2.0), share: float = 1.5, max_repeats: int = 2) -> tuple[DataFrame, DataFrame]:
    """(rows with start, their place in the source's stream, source_size, target and reach; skey, source_size, target, reach)."""
    rows = materialise(sized(docs), "sized")
    goals = targets(rows, weights, share, float(max_repeats)).withColumn("reach", F.least(F.round("target").cast("long"), F.col("source_size") * max_repeats))
    goals = materialise(goals, "targets")
    before = Window.partitionBy("skey").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    offsets = rows.groupBy("skey", "cell").agg(F.sum("size").alias("n")).select("skey", "cell", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset")).join(goals, "skey")
    inside = Window.partitionBy("skey", "cell").orderBy("h", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = rows.withColumn("start", F.coalesce(F.sum("size").over(inside), F.lit(0))).join(offsets, ["skey", "cell"]).withColumn("start", F.col("start") + F.col("offset"))
    return materialise(placed.drop("h", "cell", "offset"), "streams"), goals


def blocks(rows: DataFrame, goals: DataFrame, max_repeats: int = 2, block: int = 128) -> DataFrame:
    """The mix: slot, skey, doc_id, uid, start, turn (the walk round the stream), first and last word taken (end exclusive).

    Slots meet the blocks of their source by source and rank.  A slot holds a piece of each document in its block.
    """
    walked = rows.where("size > 0").withColumn("turn", F.explode(F.array(*[F.lit(p) for p in range(max_repeats)]))).withColumn("at", F.col("start") + F.col("turn") * F.col("source_size"))
    taken = walked.where("at < reach").withColumn("end", F.least(F.col("at") + F.col("size"), F.col("reach")))
    div = lambda c: F.floor(c / F.lit(block)).cast("long")
    cut = taken.withColumn("rank", F.explode(F.sequence(div(F.col("at")), div(F.col("end") - 1))))
    pieces = cut.select("skey", "rank", "doc_id", "uid", "start", "turn", (F.greatest("at", F.col("rank") * block) - F.col("at")).alias("first"), (F.least("end", (F.col("rank") + 1) * block) - F.col("at")).alias("last"))
    return pieces.join(schedule(goals, block), ["skey", "rank"]).drop("rank")


def plan(docs: DataFrame, weights: tuple[float, ...] = (3.0, 1.0, 2.0), share: float = 1.5, max_repeats: int = 2, block: int = 128) -> DataFrame:
    """The rows with what the mix takes of them, from its blocks."""
    rows, goals = streams(docs, weights, share, max_repeats)
    taken = blocks(rows, goals, max_repeats, block).groupBy("skey", "start").agg(F.sum(F.col("last") - F.col("first")).alias("taken"))
    # Only one row of a source with words starts at a place.
    full = rows.where("size > 0").join(taken, ["skey", "start"], "left").withColumn("taken", F.coalesce("taken", F.lit(0)).cast("long"))
    return full.unionByName(rows.where("size = 0").withColumn("taken", F.lit(0).cast("long")))


def mix(docs: DataFrame, **options) -> DataFrame:
    """doc_id, size, source_size, target, taken: one row for each row of ``docs``."""
    return plan(docs, **options).select("doc_id", "size", "source_size", "target", "taken")


def mixed(docs: DataFrame, weights: tuple[float, ...] = (3.0, 1.0, 2.0), share: float = 1.5, max_repeats: int = 2, block: int = 128) -> DataFrame:
    """The mix as whole documents, in its order: a document stands where a walk round its source takes its first word.

    Parts of the result follow each other by slot, and rows by slot inside them.
    """
    uid, nth, slot = "__uid", "__nth", "__slot"
    rows, goals = streams(docs, weights, share, max_repeats)
    starts = blocks(rows, goals, max_repeats, block).where("first = 0").groupBy("skey", "start").agg(F.collect_list("slot").alias(slot))
    turns = rows.where("size > 0").select("skey", "start", "uid").join(starts, ["skey", "start"])
    repeated = materialise(rows.groupBy("uid").count().where("count > 1").select("uid"), "repeated")
    turns = numbered(turns.select(F.col("uid").alias(uid), slot), repeated, uid, nth)
    named = numbered(docs.withColumn(uid, row_uid("doc_id", "text", "source")), repeated, uid, nth)
    # Rows that are equal in id, text and source stand for each other.
    joined = named.join(materialise(turns, "turns").hint("shuffle_hash"), [uid, nth]).withColumn(slot, F.explode(slot))
    return joined.repartitionByRange(slot).sortWithinPartitions(slot).drop(uid, nth, slot)
