"""Mixing sources to target weights with a low-discrepancy source schedule.

The shares of the sources cut [0, 1) into intervals. Slot i of the schedule falls on a golden-ratio (or van der Corput)
point and belongs to the source whose interval holds it, so every stretch of the schedule is close to the shares. A
source's documents, in an order shuffled by hash, form a tape that is cut into blocks of equal word counts and may be
read up to ``epochs`` times; its k-th slot takes its k-th block. After the schedule each source is settled at its target:
the last block ends there, and missing ones are added. A document's share of the mix is what the joined blocks cover of it.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goodcrawl.llm.common import WORD, bounded, documents, numbered, running_total, scratch, settled, stored

GOLDEN = (math.sqrt(5) - 1) / 2
#: Cells of the grid that brings a point to its interval by an equality join.
CELLS = 4096
#: Slots that are ranked together.
SLOT_CHUNK = 4096
#: Documents of a chunk of the tape, about.
TAPE_CHUNK = 4096


def point(i, kind: str = "golden"):
    """The i-th point of the sequence in [0, 1)."""
    if kind == "golden":
        x = (i + F.lit(0.5)) * F.lit(GOLDEN)
        return x - F.floor(x)
    if kind == "van_der_corput":  # the bits of i + 1 mirrored at the binary point
        bits = F.lpad(F.conv((i + 1).cast("string"), 10, 2), 62, "0")
        return F.conv(F.reverse(bits), 2, 10).cast("double") / F.lit(2.0**62)
    raise ValueError(kind)


def source_targets(sizes: DataFrame, weights=(1, 2, 3), epochs: int = 3) -> DataFrame:
    """sizes: source, source_size -> and weight, target.

    Sources by code point, null last, weigh ``weights``, repeating. Targets share the sum of all sizes by weight and stop
    at ``epochs`` times their source's size; the excess goes to the others by weight. That is one water level: with the
    sources by ascending limit a unit of weight, the level is the first one that doesn't exceed the next limit.
    One row a source: this table has the size of the source list, not of the data.
    """
    ranked = sizes.withColumn("i", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.col("i") % len(weights) + 1).cast("int"))
    ranked = ranked.withColumns({"weight": w, "cap": F.col("source_size").cast("double") * epochs})
    ranked = ranked.withColumn("limit", F.col("cap") / F.col("weight"))
    below = Window.orderBy("limit", "i").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy()
    spare = F.sum("source_size").over(whole) - F.coalesce(F.sum("cap").over(below), F.lit(0.0))
    left = F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(below), F.lit(0.0))
    levels = ranked.withColumn("level", F.greatest(spare, F.lit(0.0)) / left)
    level = F.min(F.when(F.col("level") <= F.col("limit"), F.struct("limit", "i", "level"))).over(whole)
    return levels.withColumn("target", F.least("cap", F.col("weight") * F.coalesce(level["level"], F.lit(0.0)))).select("source", "source_size", "weight", "target", F.col("i").alias("sid"))


def schedule(spark: SparkSession, targets: DataFrame, slots: int, kind: str = "golden") -> DataFrame:
    """Slots (slot, sid, rank): which source each slot draws from and the how many-th slot of that source it is."""
    all_ = Window.orderBy("sid")
    share = F.col("target") / F.sum("target").over(Window.partitionBy())
    cut = targets.where("target > 0").withColumn("share", share)
    cut = cut.withColumns({"hi": F.sum("share").over(all_.rowsBetween(Window.unboundedPreceding, 0)), "lo": F.coalesce(F.sum("share").over(all_.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))})
    cut = cut.withColumn("hi", F.when(F.col("sid") == F.max("sid").over(Window.partitionBy()), F.lit(2.0)).otherwise(F.col("hi")))
    at = lambda x: F.least(F.floor(x * CELLS), F.lit(CELLS - 1))
    cells = cut.select("sid", "lo", "hi", F.explode(F.sequence(at(F.col("lo")), at(F.col("hi")))).alias("cell"))
    points = spark.range(slots).select(F.col("id").alias("slot"), point(F.col("id"), kind).alias("x")).withColumn("cell", at(F.col("x")))
    drawn = points.join(cells, "cell").where("x >= lo AND x < hi").select("slot", "sid", F.floor(F.col("slot") / SLOT_CHUNK).alias("chunk"), F.lit(1).alias("one"))
    return running_total(drawn, ["sid"], "chunk", ["slot"], "one", "rank").select("slot", "sid", "rank")


def closed(slots: DataFrame, targets: DataFrame, block: int) -> DataFrame:
    """sid, rank, end: the blocks each source gives and where they end, so that its target is met to the word.

    What the schedule draws beyond a source's target ends at it; what it leaves is drawn after it.
    """
    goal = targets.where("target > 0").select("sid", F.round("target").cast("long").alias("goal"))
    drawn = slots.groupBy("sid").agg(F.count("*").alias("drawn"))
    short = goal.join(drawn, "sid", "left").select("sid", F.coalesce("drawn", F.lit(0)).alias("drawn"), F.ceil(F.col("goal") / block).alias("needed")).where("drawn < needed")
    closing = short.select("sid", F.explode(F.sequence(F.col("drawn"), F.col("needed") - 1)).alias("rank"))
    ends = slots.select("sid", F.col("rank").cast("long").alias("rank")).unionByName(closing.select("sid", F.col("rank").cast("long").alias("rank"))).join(bounded(goal), "sid")
    return ends.select("sid", "rank", F.least((F.col("rank") + 1) * block, "goal").alias("end")).where(F.col("end") > F.col("rank") * block)


def mix(rows: DataFrame, weights=(1, 2, 3), epochs: int = 3, block: int | None = None, kind: str = "golden", seed: int = 7) -> DataFrame:
    """rows: a stored table of rid, doc_id, source, size -> and source_size, target, taken.

    block: words of a block; by default about a thousandth of a mean source's words, 4096 at most. Documents of no words
    take part with nothing. A source of no words has target 0. An empty table gives an empty result. Rows of equal
    doc_id, source and size are interchangeable; otherwise the result depends on the rows alone, so reruns agree.
    """
    spark = rows.sparkSession
    targets = stored(source_targets(rows.groupBy("source").agg(F.sum("size").alias("source_size")), weights, epochs), "mix-targets")
    words, sources = targets.agg(F.sum("source_size"), F.count("*")).first()
    words, n = words or 0, rows.count()
    block = block or max(1, min(4096, words // (1000 * max(1, sources))))
    # the tape
    h = F.xxhash64(F.lit(seed), "doc_id", "size")
    bits = max(1, math.ceil(math.log2(max(2, n / TAPE_CHUNK))))
    tape = rows.join(targets.withColumnRenamed("source", "_s"), F.col("source").eqNullSafe(F.col("_s"))).drop("_s", "weight")
    tape = tape.withColumns({"h": h, "chunk": F.shiftrightunsigned(h, 64 - bits)})
    tape = stored(running_total(tape, ["sid"], "chunk", ["h", "doc_id", "size", "rid"], "size", "at"), "mix-tape")
    # blocks, and the slots that take them
    passes = tape.where("size > 0 AND target > 0").select("rid", "sid", "size", "source_size", "at", F.explode(F.sequence(F.lit(0), F.lit(epochs - 1))).alias("epoch"))
    passes = passes.select("rid", "sid", "size", (F.col("epoch") * F.col("source_size") + F.col("at")).alias("from_"))
    to = F.col("from_") + F.col("size")
    parts = passes.select("rid", "sid", "from_", to.alias("to_"), F.explode(F.sequence(F.floor(F.col("from_") / block), F.floor((to - 1) / block))).alias("rank"))
    slots = closed(stored(schedule(spark, targets, math.ceil(words / block), kind), "mix-slots"), targets, block)
    parts = parts.join(slots, ["sid", "rank"]).withColumn("words", F.least("to_", "end") - F.greatest("from_", F.col("rank") * block))
    taken = parts.where("words > 0").groupBy("rid").agg(F.sum("words").alias("taken"))
    return tape.join(taken, "rid", "left").select("rid", "doc_id", "source", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))


def word_count(text):
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def op3_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, size, source_size, target, taken of every row of ``documents``; see ``mix``. Null and empty texts have size 0."""
    docs = documents(spark, sf_dir)
    with scratch() as own:
        rows = numbered(docs, {"doc_id": "doc_id", "source": "source", "size": word_count(docs["text"])}, "mix")
        return settled(mix(rows).select("doc_id", "size", "source_size", "target", "taken"), "mix-result", own)


def mixed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **options) -> DataFrame:
    """``docs`` as the mix has them: each row as often as the words taken go into its size, to the nearest whole number.

    A row that the mix doesn't reach goes; at most one row a source is taken in part. Rows of no words stay once. Columns
    stay as they are, whatever their names; an empty table stays empty.
    """
    with scratch() as own:
        rows = numbered(docs, {"row": F.struct(*[docs[c] for c in docs.columns]), "size": word_count(docs[text_col])}, "mix-rows")
        plan = mix(rows.select("rid", F.col(f"row.`{id_col}`").alias("doc_id"), F.col(f"row.`{source_col}`").alias("source"), "size"), **options)
        times = F.when(F.col("size") == 0, 1).otherwise(F.floor(F.col("taken") / F.col("size") + 0.5)).cast("int")
        plan = stored(plan.select("rid", times.alias("times")), "mix-plan")
        own.drop(rows, plan)
    return rows.join(bounded(plan), "rid").where("times > 0").select("row", F.explode(F.sequence(F.lit(1), F.col("times"))).alias("_")).select("row.*")
