"""Inclusion and exclusion rules on URLs, the hand-made alternative."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def url_rules(pages: DataFrame, include: list[str], exclude: list[str], url: str = "url", key: str = "page_id") -> DataFrame:
    """pages kept by prefix rules (host and path without scheme): the longest rule that fits decides, exclusion on equal length.

    Pages that no rule fits are left out. Rules are few and written by hand; every page meets each of them.
    """
    spark = pages.sparkSession
    rows = [(p, 1) for p in include] + [(p, 0) for p in exclude]
    if not rows:
        return pages.limit(0)
    rules = F.broadcast(spark.createDataFrame(rows, "prefix string, keep int"))
    plain = F.regexp_replace(F.lower(F.col(url)), r"^[a-z][a-z0-9+.-]*://", "")
    hits = pages.select(key, plain.alias("_u")).join(rules, F.expr("startswith(_u, prefix)"))
    best = Window.partitionBy(key).orderBy(F.desc(F.length("prefix")), "keep")
    kept = hits.withColumn("_r", F.row_number().over(best)).where("_r = 1 AND keep = 1").select(key)
    return pages.join(kept, key, "left_semi")


def url_patterns(pages: DataFrame, include: list[str], exclude: list[str], url: str = "url") -> DataFrame:
    """pages whose URL matches an inclusion expression and no exclusion expression."""
    any_ = lambda ps: F.lit(False) if not ps else F.col(url).rlike("|".join(f"(?:{p})" for p in ps))
    return pages.where(any_(include) & ~any_(exclude))
