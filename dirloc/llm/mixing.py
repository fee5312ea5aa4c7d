"""Mixing sources to target weights by a low-discrepancy schedule. Built-in functions only.

Targets: the sources' weights share out as many words as there are; what exceeds 3 times a source's own words is shared
out again by weight. The schedule has equal slots. Slot n stands at the fractional part of n times the golden ratio,
and the source whose stretch of the cumulated targets holds that point gets the slot, so after any number of slots
every source has its share to within a few slots. A source's documents, in the order of hashes of their ids, lie end
to end on an axis of words cut into blocks of a slot's size; the source's r-th slot takes block r of the axis, which
begins again when it ends, up to three times. The axis ends at the source's target, rounded to a word: the last block
is short, slots beyond it stay empty, and blocks that the schedule has no slot for get slots after the last, in turns.

A source may hold most rows: its axis is laid in 1024 stretches by the upper bits of the hashes, each summed by itself, then the stretches in
order. The number of slots is bounded (their size grows instead), so the schedule costs the same for any input; that
bears on the order only, not on how many words a source gets.

Defined results: null and blank texts have size 0 and take 0 words; very long texts may fill many slots; null sources are
one source, the last; equal hashes are ordered by id and size; repeated rows each have their own place on the axis;
sources without words have target 0; an empty table gives an empty result; further columns, whatever their names, travel
in a struct and come back as they were.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dirloc.llm import common
from dirloc.plans.lineage import cut, stage

WEIGHTS, MOST_REPEATS = (1.0, 2.0, 3.0), 3
#: Least words of a slot, most slots.
LEAST_SLOT, MOST_SLOTS = 16, 1 << 22
#: Bytes of the table of sources up to which it is broadcast; a larger one is joined by shuffle.
BROADCAST_BYTES = 8 << 20
#: Column of the rows' numbers.
ROW = "_mixing_row_of_this_stage"
GOLDEN = (math.sqrt(5) - 1) / 2


@dataclass
class Mix:
    sized: DataFrame  # doc_id, source, size, row
    sources: DataFrame  # source, number, source_size, target, low, high
    slot_words: int
    n_slots: int
    n_sources: int
    cells: int
    few: bool  # whether the sources' names and numbers are within BROADCAST_BYTES

    def side(self, table: DataFrame) -> DataFrame:
        """A table of a row for each source as a join's other side, so that a large source's rows stay where they are."""
        return F.broadcast(table) if self.few else table


def sizes(docs: DataFrame, *, doc_id: str = "doc_id", source: str = "source", text: str = "text") -> DataFrame:
    row = F.col(ROW) if ROW in docs.columns else F.monotonically_increasing_id()
    return docs.select(F.col(doc_id).alias("doc_id"), F.col(source).alias("source"), F.size(common.words(F.col(text))).cast("long").alias("size"), row.alias("row"))


def with_row(docs: DataFrame) -> DataFrame:
    """With a number for each row, so that rows of one id, and those without one, are told apart; to be staged."""
    return docs.withColumn(ROW, F.monotonically_increasing_id())


def targets(sized: DataFrame, weights: tuple[float, ...] = WEIGHTS) -> DataFrame:
    """A row for each source: source, number (from 1), source_size, target, and its stretch low to high of [0, 1).

    A source's target is the lesser of 3 times its size and its weight times a level; with the sources in the order of
    the level at which they stop, the level is what is left of all words over the weights that are left, at the first
    source that does not stop below it. The windows run over a row for each source.
    """
    sums = cut(sized.groupBy("source").agg(F.sum("size").alias("source_size")))
    number = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    weight = F.get(F.array(*map(F.lit, weights)), ((F.col("number") - 1) % len(weights)).cast("int"))
    s = sums.withColumn("number", number).withColumn("w", weight).withColumn("most", (MOST_REPEATS * F.col("source_size")).cast("double"))
    before = Window.orderBy(F.col("most") / F.col("w"), "number").rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.orderBy(F.col("most") / F.col("w"), "number").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    left = F.sum("source_size").over(everything) - F.coalesce(F.sum("most").over(before), F.lit(0.0))
    s = s.withColumn("level", left / (F.sum("w").over(everything) - F.coalesce(F.sum("w").over(before), F.lit(0.0))))
    level = F.first(F.when(F.col("level") * F.col("w") <= F.col("most"), F.col("level")), ignorenulls=True).over(everything)
    s = s.withColumn("target", F.coalesce(F.least("most", level * F.col("w")), F.col("most")))
    upto = Window.orderBy("number").rowsBetween(Window.unboundedPreceding, 0)
    total = F.sum("target").over(Window.orderBy("number").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    s = s.withColumn("high", F.sum("target").over(upto) / total)
    low = F.coalesce(F.lag("high").over(Window.orderBy("number")), F.lit(0.0))
    return cut(s.select("source", "number", "source_size", "target", low.alias("low"), "high"))


def prepare(docs: DataFrame) -> Mix:
    sized = cut(sizes(docs))
    sources = targets(sized)
    names = F.coalesce(F.sum(F.octet_length("source")), F.lit(0))
    total, n, n_bytes = sources.agg(F.coalesce(F.sum("source_size"), F.lit(0)), F.count("*"), names + 64 * F.count("*")).first()
    slot = max(LEAST_SLOT, -(-total // MOST_SLOTS))
    return Mix(sized, sources, slot, -(-total // slot), n, 1 << max(10, (4 * n).bit_length()), n_bytes <= BROADCAST_BYTES)


def schedule(spark: SparkSession, mix: Mix) -> DataFrame:
    """(slot, number): which source each slot goes to. Points meet stretches in cells of equal width."""
    point = F.col("slot") * F.lit(GOLDEN)
    slots = spark.range(mix.n_slots).withColumnRenamed("id", "slot").withColumn("u", point - F.floor(point)).withColumn("cell", F.floor(F.col("u") * mix.cells))
    high = F.when(F.col("high") >= F.max("high").over(Window.orderBy("number").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)), F.lit(2.0)).otherwise(F.col("high"))
    stretches = mix.sources.select("number", "target", "low", high.alias("high")).where("target > 0")
    last = F.least(F.floor(F.col("high") * mix.cells), F.lit(mix.cells - 1))
    cells = stretches.select("number", "low", "high", F.explode(F.sequence(F.floor(F.col("low") * mix.cells), last)).alias("cell"))
    return slots.join(cells, "cell").where("u >= low and u < high").select("slot", "number")


def ranked(slots: DataFrame, span: int = 1 << 16) -> DataFrame:
    """(slot, number, rank): the rank of each slot among its source's, from 0; counted within spans, then over spans."""
    s = slots.withColumn("span", F.floor(F.col("slot") / span))
    within = F.row_number().over(Window.partitionBy("number", "span").orderBy("slot")) - 1
    counts = s.groupBy("number", "span").count()
    before = F.coalesce(F.sum("count").over(Window.partitionBy("number").orderBy("span").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return s.withColumn("within", within).join(counts.select("number", "span", before.alias("before")), ["number", "span"]).select("slot", "number", (F.col("before") + F.col("within")).alias("rank"))


def axis(mix: Mix) -> DataFrame:
    """(doc_id, row, number, source_size, target, size, at): where each document begins on its source's axis."""
    named = mix.sources.select(F.col("source").alias("_source"), "number", "source_size", "target")
    d = mix.sized.join(mix.side(named), F.col("source").eqNullSafe(F.col("_source"))).select("doc_id", "row", "number", "source_size", "target", "size", F.conv(F.substring(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), 1, 15), 16, 10).cast("long").alias("h"))
    d = d.withColumn("stretch", F.shiftright("h", 50))
    own = F.sum("size").over(Window.partitionBy("number", "stretch").orderBy("h", "doc_id", "size", "row").rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    sums = d.groupBy("number", "stretch").agg(F.sum("size").alias("words"))
    before = F.coalesce(F.sum("words").over(Window.partitionBy("number").orderBy("stretch").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return d.withColumn("own", own).join(sums.select("number", "stretch", before.alias("before")), ["number", "stretch"]).select("doc_id", "row", "number", "source_size", "target", "size", (F.col("before") + F.col("own")).alias("at"))


def quotas(mix: Mix) -> DataFrame:
    """(number, quota): the words of a source's blocks: its target, rounded, at most three times its own."""
    return mix.sources.select("number", F.least(F.round("target").cast("long"), MOST_REPEATS * F.col("source_size")).alias("quota"))


def seats(spark: SparkSession, mix: Mix) -> DataFrame:
    """(slot, number, rank): the slot of each block; blocks without one come after the last slot, a source at a time."""
    won = cut(ranked(schedule(spark, mix)))
    have = won.groupBy("number").agg(F.count("*").alias("have"))
    lack = quotas(mix).join(have, "number", "left").select("number", F.coalesce("have", F.lit(0)).alias("have"), F.expr(f"(quota + {mix.slot_words - 1}) div {mix.slot_words}").alias("blocks")).where("have < blocks")
    more = lack.select("number", "have", F.explode(F.sequence("have", F.col("blocks") - 1)).alias("rank"))
    late = F.lit(mix.n_slots) + (F.col("rank") - F.col("have")) * mix.n_sources + F.col("number") - 1
    return won.unionByName(more.select(late.alias("slot"), "number", "rank"))


def blocks(mix: Mix, place: DataFrame) -> DataFrame:
    """(doc_id, row, number, turn, rank, first, end) of a table as of axis(): which words of a document each block has."""
    b = mix.slot_words
    turn = F.explode(F.sequence(F.lit(0), F.lit(MOST_REPEATS - 1))).alias("turn")
    there = place.where("size > 0").join(mix.side(quotas(mix)), "number").select("*", turn).withColumn("at", F.col("at") + F.col("turn") * F.col("source_size"))
    there = there.withColumn("size", F.least("size", F.col("quota") - F.col("at"))).where("size > 0")
    parts = there.select("doc_id", "row", "number", "turn", "at", "size", F.explode(F.sequence(F.floor(F.col("at") / b), F.floor((F.col("at") + F.col("size") - 1) / b))).alias("rank"))
    first = F.greatest(F.lit(0), F.col("rank") * b - F.col("at"))
    end = F.least("size", (F.col("rank") + 1) * b - F.col("at"))
    return parts.select("doc_id", "row", "number", "turn", "rank", first.alias("first"), end.alias("end"))


def seated(spark: SparkSession, mix: Mix, place: DataFrame) -> DataFrame:
    """(slot, number, rank, doc_id, row, turn, first, end): the words of documents that each slot takes."""
    return seats(spark, mix).join(blocks(mix, place), ["number", "rank"]).select("slot", "number", "rank", "doc_id", "row", "turn", "first", "end")


def judge(docs: DataFrame) -> DataFrame:
    """doc_id, size, source_size, target, taken of each document; taken adds up what the slots take of it."""
    mix = prepare(docs)
    place = cut(axis(mix))
    took = seated(docs.sparkSession, mix, place).groupBy("row").agg(F.sum(F.col("end") - F.col("first")).alias("taken"))
    return place.join(took, "row", "left").select("doc_id", "size", "source_size", F.col("target").cast("double").alias("target"), F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))


def assemble(docs: DataFrame) -> DataFrame:
    """(slot, number, rank, doc_id, first, end): the words of documents that each slot takes, in the schedule's order."""
    mix = prepare(docs)
    return seated(docs.sparkSession, mix, cut(axis(mix))).select("slot", "number", "rank", "doc_id", "first", "end")


def _first_words(text: Column, n: Column) -> Column:
    """The beginning of a text up to the end of its n-th word and what follows it before the next."""
    parts = F.split(text, rf"(?<={common.SEPARATORS[:-1]})(?=[^\x20\x09-\x0D])", -1)
    lead = text.rlike(rf"^{common.SEPARATORS}").cast("int")
    return F.array_join(F.slice(parts, F.lit(1), (n + lead).cast("int")), "")


def mixed(docs: DataFrame, *, text: str = "text", n_chars: str = "n_chars") -> DataFrame:
    """The documents with their own columns, each as often as the mix takes it.

    Rows come in the order of the slots in which they begin, so that the repeats of a document lie apart. A source's
    target ends inside a document at most once; that row's text ends there, and `n_chars`, if there is such a column,
    counts it.
    """
    keyed = stage(with_row(docs), "mix")
    mix = prepare(keyed)
    place = cut(axis(mix))
    turns = seated(docs.sparkSession, mix, place).groupBy("row", "turn").agg(F.sum(F.col("end") - F.col("first")).alias("taken"), F.min("slot").alias("slot"))
    took = turns.join(place.select("row", "size"), "row").select(F.struct("row", "slot", "taken", "size").alias("_m"))
    met = keyed.select(F.struct(*docs.columns).alias("_d"), F.col(ROW).alias("_r")).join(took, F.col("_r") == F.col("_m.row")).orderBy("_m.slot", "_r")
    part = F.col("_m.taken") < F.col("_m.size")
    met = met.withColumn("_t", F.when(part, _first_words(F.col("_d")[text], F.col("_m.taken"))).otherwise(F.col("_d")[text]))
    kind = dict(docs.dtypes)
    own = lambda c: F.col("_t") if c == text else F.when(part, F.length("_t").cast(kind[c])).otherwise(F.col("_d")[c]) if c == n_chars else F.col("_d")[c]
    return met.select(*[own(c).alias(c) for c in docs.columns])
