"""Filtering finished crawls by page score. Traces carry score and quality (null for unjudged sites)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from goodcrawl.operators.ranking import numbered


def filter_sweep(trace: DataFrame, steps: int = 20, low: float = 0.0, high: float = 1.0) -> DataFrame:
    """crawl, theta, kept, judged, total: what stays of a crawl with score >= theta, for an even grid of thresholds.

    Pages fall into the grid's cells first; the sums from the top down then serve every threshold.
    """
    width = (high - low) / steps
    cell = F.floor(F.round((F.col("score") - low) / width, 9)).cast("long")
    cell = F.when(F.col("score") < low, -1).otherwise(F.least(cell, F.lit(steps)))
    cells = trace.withColumn("cell", cell).groupBy("crawl", "cell").agg(F.count("*").alias("n"), F.count("quality").alias("j"), F.coalesce(F.sum("quality"), F.lit(0.0)).alias("q"))
    grid = trace.select("crawl").distinct().withColumn("cell", F.explode(F.sequence(F.lit(-1).cast("long"), F.lit(steps).cast("long"))))
    rows = grid.join(cells, ["crawl", "cell"], "left").na.fill(0, ["n", "j"]).na.fill(0.0, ["q"])
    down = Window.partitionBy("crawl").orderBy(F.desc("cell")).rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.select("crawl", "cell", F.sum("n").over(down).alias("kept"), F.sum("j").over(down).alias("judged"), F.sum("q").over(down).alias("total"))
    return rows.where("cell >= 0").select("crawl", (F.lit(low) + F.col("cell") * width).alias("theta"), "kept", "judged", "total")


def best_threshold(sweep: DataFrame) -> DataFrame:
    """crawl, theta, total at the threshold of largest total (the least such)."""
    order = Window.partitionBy("crawl").orderBy(F.desc(F.round("total", 6)), "theta")
    return sweep.withColumn("_r", F.row_number().over(order)).where("_r = 1").select("crawl", "theta", "total")


def filter_to_judged_count(trace: DataFrame, judged_pages: int, key: str = "page_id") -> DataFrame:
    """crawl, judged, unjudged, total, theta: the best pages by score such that exactly so many judged ones stay (fewer, if there are fewer).

    Judged pages are numbered by score, in cells of like score; the last one that stays is the cut.
    """
    place = F.struct("score", (-F.col(key)).alias("k"))
    judged = numbered(trace.where("quality IS NOT NULL").select("crawl", "score", key), F.floor(-F.col("score") * 64), [F.desc("score"), key], "_r", ["crawl"])
    last = judged.where(F.col("_r") <= judged_pages).groupBy("crawl").agg(F.min(place).alias("last"))
    rows = trace.join(F.broadcast(last), "crawl").where(place >= F.col("last"))
    return rows.groupBy("crawl").agg(F.count("quality").alias("judged"), (F.count("*") - F.count("quality")).alias("unjudged"), F.sum("quality").alias("total"), F.min("score").alias("theta"))


def prefixes(trace: DataFrame, sizes: list[int], name: str = "fifo") -> DataFrame:
    """Prefixes of one crawl as crawls of their own; a shorter crawl is the beginning of a longer one."""
    held = F.filter(F.array(*[F.lit(s) for s in sizes]), lambda s: s >= F.col("step"))
    return trace.withColumn("size", F.explode(held)).withColumn("crawl", F.concat(F.lit(name), F.col("size").cast("string")))


def crossover(filtered: DataFrame, reference_total: float) -> DataFrame:
    """filtered prefixes (crawl named by size) with whether they pass the reference, and whether they are the first to."""
    size = F.regexp_extract("crawl", r"(\d+)$", 1).cast("long")
    rows = filtered.withColumn("size", size).withColumn("passes", F.round(F.col("total") - F.lit(reference_total), 6) > 0)
    first = F.min(F.when(F.col("passes"), F.col("size"))).over(Window.partitionBy())
    return rows.withColumn("first_to_pass", F.coalesce(F.col("size") == first, F.lit(False)))
