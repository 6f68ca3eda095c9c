"""The crawl log and the frontier as streams; every function takes a batch or a stream."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def crawl_log(events: DataFrame) -> DataFrame:
    """site, outcome, score, ts (timestamp) of log rows."""
    return events.select("event_id", F.col("user_id").alias("site"), F.col("event_type").alias("outcome"), F.col("value").alias("score"), F.col("ts").cast("timestamp").alias("ts"))


def _late(log: DataFrame, delay: str) -> DataFrame:
    return log.withWatermark("ts", delay) if log.isStreaming else log


def harvest_by_hour(log: DataFrame, delay: str = "1 hour", width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """hour, n, mean_value, hits: outcomes in tumbling (or, with ``slide``, sliding) windows."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    out = _late(log, delay).groupBy(w).agg(F.count("*").alias("n"), F.avg("score").alias("mean_value"), F.sum((F.col("outcome") == "purchase").cast("int")).alias("hits"))
    return out.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("hour"), "n", "mean_value", "hits")


def site_sessions(log: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """user_id, start, n of visits with no longer pause than ``gap``."""
    out = _late(log, delay).groupBy("site", F.session_window("ts", gap)).agg(F.count("*").alias("n"))
    return out.select(F.col("site").alias("user_id"), F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def first_seen(links: DataFrame, delay: str = "1 day") -> DataFrame:
    """url, ts: each URL once; in a stream, once within the delay, so that its state is bounded."""
    if links.isStreaming:
        return links.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["url"])
    return links.groupBy("url").agg(F.min("ts").alias("ts"))


def fetched_after(found: DataFrame, fetched: DataFrame, within: str = "1 hour") -> DataFrame:
    """Discoveries (url, found_at) joined with fetches (url, fetched_at) that follow in time."""
    a, b = found, fetched.select(F.col("url").alias("f_url"), "fetched_at")
    if found.isStreaming:
        a, b = a.withWatermark("found_at", within), b.withWatermark("fetched_at", within)
    cond = (F.col("url") == F.col("f_url")) & (F.col("fetched_at") >= F.col("found_at")) & (F.col("fetched_at") <= F.col("found_at") + F.expr(f"INTERVAL {within}"))
    return a.join(b, cond).drop("f_url")


def with_ratings(log: DataFrame, centred: DataFrame) -> DataFrame:
    """Log rows with their site's rating: a stream joined with a table."""
    return log.join(centred.select("site", "centred"), "site", "left")


def frontier(links: DataFrame) -> DataFrame:
    """url, q_sum, m, mask, q_mean: what is known of each URL from arriving links (url, score, mask).

    In a stream this is update mode: an URL's row comes out anew whenever a link to it arrives.
    """
    out = links.groupBy("url").agg(F.sum("score").alias("q_sum"), F.count("*").alias("m"), F.bit_or("mask").alias("mask"))
    return out.withColumn("q_mean", F.col("q_sum") / F.col("m"))


FRONTIER_OUT = "url string, q_sum double, m long, mask long, q_mean double"
FRONTIER_STATE = "q_sum double, m long, mask long"


def stateful_frontier(links: DataFrame) -> DataFrame:
    """The same as ``frontier`` with state of its own for each URL, for stores that need more than sums."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def update(key, frames, state):
        q, m, mask = state.get if state.exists else (0.0, 0, 0)
        for pdf in frames:
            q, m = q + float(pdf["score"].sum()), m + len(pdf)
            for x in pdf["mask"]:
                mask |= int(x)
        state.update((q, m, mask))
        yield pd.DataFrame({"url": [key[0]], "q_sum": [q], "m": [m], "mask": [mask], "q_mean": [q / m]})

    return links.groupBy("url").applyInPandasWithState(update, FRONTIER_OUT, FRONTIER_STATE, "update", GroupStateTimeout.NoTimeout)


def upsert_into(path: str):
    """A batch writer that keeps the latest row of each URL: for foreachBatch."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("batch", F.lit(batch_id)).write.mode("append").parquet(path)

    return write


def latest(rows: DataFrame) -> DataFrame:
    """The last version of each URL's row."""
    names = [c for c in rows.columns if c not in ("url", "batch")]
    return rows.groupBy("url").agg(F.max_by(F.struct(*names), "batch").alias("r")).select("url", "r.*")


def late_rows(query) -> int:
    """Rows that a stream's stateful operators have dropped as later than the watermark, over the progress it still keeps."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])


def late_of(log: DataFrame, delay_seconds: int, order="event_id") -> DataFrame:
    """site, n_late of a stored log: rows that came, in the order of ``order`` (a column), further behind their site's latest time."""
    before = Window.partitionBy("site").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    at = F.unix_micros("ts")
    rows = log.withColumn("_seen", F.max(at).over(before)).where(at < F.col("_seen") - delay_seconds * 1_000_000)
    return rows.groupBy("site").agg(F.count("*").alias("n_late"))
