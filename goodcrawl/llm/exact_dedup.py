"""Exact deduplication by distributed most-significant-digit radix partitioning.

A level cuts the next run of bytes (a digit) from each text that is still open and splits its group by (digit, ended here).
A group of one row is done; a group whose texts ended together holds equal texts; the rest goes to the next level with
what is left of its texts. Digits widen from level to level, so that most rows leave at the first level, by a few bytes,
and long copies need few levels. Equality is decided by bytes alone; no digest is compared.

Counts of a level are aggregated before the shuffle, and the joins that hand them back have one row per group on one
side, so a group that holds a third of all rows is split between tasks by the adaptive skew join.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from goodcrawl.llm.common import SPACE, documents, numbered, scratch, settled, stored, without

#: Bytes of the digit at each level; later levels take the last width.
WIDTHS = (64, 1 << 10, 1 << 14, 1 << 18, 1 << 22)


def squeezed(text):
    """The text that is compared: all white space deleted, null as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE + "+", "")


def _split(rows: DataFrame, width: int) -> DataFrame:
    """One level. rows: rid, gid, rest (binary) and carried columns. Adds state: single, equal or open; gid: least rid of the group."""
    cut = rows.withColumns({"digit": F.substring("rest", 1, width), "ended": F.length("rest") <= width})
    groups = cut.groupBy("gid", "digit", "ended").agg(F.min("rid").alias("head"), F.count("*").alias("_n")).where("_n > 1").drop("_n")
    state = F.when(F.col("head").isNull(), "single").when(F.col("ended"), "equal").otherwise("open")
    tail = F.substring(F.col("rest"), width + 1, 2**31 - 1)
    return (
        cut.join(groups, ["gid", "digit", "ended"], "left")
        .withColumns({"state": state, "gid": F.coalesce("head", "rid")})
        .withColumn("rest", F.when(F.col("state") == "open", tail))
        .drop("digit", "ended", "head")
    )


def radix_groups(rows: DataFrame, widths=WIDTHS) -> DataFrame:
    """rows: rid, rest (binary) and carried columns -> the carried columns, rid and gid; rows of equal ``rest`` share a gid."""
    open_rows, done, level = rows.withColumn("gid", F.lit(0).cast("long")), [], 0
    while True:
        out = stored(_split(open_rows, widths[min(level, len(widths) - 1)]), f"radix{level}")
        done.append(out.where("state != 'open'").drop("state", "rest"))
        open_rows = out.where("state = 'open'").drop("state")
        level += 1
        if open_rows.isEmpty():
            return reduce(DataFrame.unionByName, done)


def exact_groups(numbered_docs: DataFrame) -> DataFrame:
    """Decision for each row of a numbered table (rid, doc_id, text).

    Returns rid, doc_id, keep_id, keep_rid, group_size, stays, text_sha256. Of equal texts the row with the most code points
    in its original text stays, then the smallest doc_id (null last), then the smallest rid: exactly one row a group, also
    when rows repeat. Null and empty texts, and texts of white space only, are all equal to each other.
    """
    norm = squeezed(F.col("text"))
    rows = numbered_docs.select("rid", "doc_id", F.coalesce(F.length("text"), F.lit(0)).alias("points"), norm.alias("norm"))
    rows = rows.select("rid", "doc_id", "points", F.sha2(F.col("norm").cast("binary"), 256).alias("text_sha256"), F.col("norm").cast("binary").alias("rest"))
    grouped = radix_groups(rows)
    best = F.min(F.struct((-F.col("points")).alias("p"), F.col("doc_id").isNull().alias("none"), "doc_id", "rid"))
    summary = stored(grouped.groupBy("gid").agg(F.count("*").alias("group_size"), best.alias("best")), "exact-groups")  # stored, so that the join can split a hot group
    return grouped.join(summary, "gid").select(
        "rid", "doc_id", F.col("best.doc_id").alias("keep_id"), F.col("best.rid").alias("keep_rid"), "group_size", (F.col("rid") == F.col("best.rid")).alias("stays"), "text_sha256"
    )


def op5_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 of every row of ``documents``; see ``exact_groups``. No rows without rows."""
    docs = documents(spark, sf_dir)
    with scratch() as own:
        found = exact_groups(numbered(docs, {"doc_id": "doc_id", "text": "text"}, "exact"))
        return settled(found.select("doc_id", "keep_id", "group_size", F.col("stays").alias("kept"), "text_sha256"), "exact-result", own)


def keep_first_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each group of equal texts; columns as they are, whatever their names. An empty table stays empty."""
    with scratch() as own:
        rows = numbered(docs, {"row": F.struct(*[docs[c] for c in docs.columns])}, "exact-rows")
        found = exact_groups(rows.select("rid", F.col(f"row.`{id_col}`").alias("doc_id"), F.col(f"row.`{text_col}`").alias("text")))
        gone = stored(found.where(~F.col("stays")).select("rid"), "exact-gone")
        own.drop(rows, gone)
    return without(rows, gone).select("row.*")


ORACLE = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', '', 'g') AS n FROM documents)
SELECT doc_id, first_value(doc_id) OVER w AS keep_id, count(*) OVER (PARTITION BY n) AS group_size,
       row_number() OVER w = 1 AS kept, sha256(n) AS text_sha256
FROM d WINDOW w AS (PARTITION BY n ORDER BY length(t) DESC, doc_id NULLS LAST)
"""
