"""Row numbers and running sums without a task for a whole group."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def running_sum(df: DataFrame, keys: list[str], chunk: Column, order: list, value: str, out: str) -> DataFrame:
    """Inclusive running sum of ``value`` within ``keys``, in the order of (``chunk``, ``order``).

    ``chunk`` must not decrease along the order. Chunks are summed first and accumulated, rows only inside their chunk.
    """
    df = df.withColumn("_chunk", chunk)
    sums = df.groupBy(*keys, "_chunk").agg(F.sum(value).alias("_part"))
    before = Window.partitionBy(*keys).orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select(*keys, "_chunk", F.coalesce(F.sum("_part").over(before), F.lit(0)).alias("_before"))
    inside = Window.partitionBy(*keys, "_chunk").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    rows = df.withColumn("_inside", F.sum(value).over(inside))
    return rows.join(sums, [*keys, "_chunk"]).withColumn(out, F.col("_before") + F.col("_inside")).drop("_chunk", "_before", "_inside")


def percent_rank(df: DataFrame, value: str, out: str) -> DataFrame:
    """``df`` with the share of rows (less one) whose ``value`` is smaller; equal values share it; nulls are smallest.

    Equal values are counted first, the counts summed in cells of like value.
    """
    cells = df.groupBy(F.col(value).alias("_v")).agg(F.count("*").alias("_n")).withColumn("_all", F.lit(0))
    upto = running_sum(cells, ["_all"], F.coalesce(F.floor(F.col("_v") * 256), F.lit(-(2**62))), [F.col("_v").asc_nulls_first()], "_n", "_upto")
    total = cells.agg(F.sum("_n").alias("_total"))
    ranks = upto.crossJoin(F.broadcast(total)).select("_v", F.when(F.col("_total") > 1, (F.col("_upto") - F.col("_n")) / (F.col("_total") - 1)).otherwise(F.lit(0.0)).alias(out))
    return df.join(ranks, df[value].eqNullSafe(ranks["_v"])).drop("_v")


def numbered(df: DataFrame, chunk: Column, order: list, out: str, keys: list[str] | None = None) -> DataFrame:
    """Row numbers from 1, as ``running_sum`` of ones."""
    keys = keys or []
    own = ["_all"] if not keys else keys
    df = df.withColumn("_all", F.lit(0)) if not keys else df
    out_df = running_sum(df.withColumn("_one", F.lit(1).cast("long")), own, chunk, order, "_one", out).drop("_one")
    return out_df.drop("_all") if not keys else out_df
