"""Source quality of URLs, and the ways to join it with link confidence."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from goodcrawl.functions.urls import host_of
from goodcrawl.operators.ranking import percent_rank

POLICIES = ("fifo", "confidence", "quality_only", "product", "geometric", "ranksum", "min", "site", "site_sum", "random")


def mean_source_quality(links: DataFrame, page_scores: DataFrame, target: str = "dst_url") -> DataFrame:
    """target, q_sum, m, q_mean over the known pages that link to it; a page counts once, however many links it has."""
    pairs = links.select("src", target).distinct()
    scored = pairs.join(page_scores.select(F.col("page_id").alias("src"), "score"), "src")
    return scored.groupBy(target).agg(F.sum("score").alias("q_sum"), F.count("*").alias("m")).withColumn("q_mean", F.col("q_sum") / F.col("m"))


def combined(mode: str, conf: Column, quality: Column, alpha: float = 0.5) -> Column:
    """Priority of an URL by a row-wise mode. A zero factor makes product and geometric mean zero: such URLs come last."""
    return {
        "confidence": conf,
        "quality_only": quality,
        "product": conf * quality,
        "geometric": F.pow(conf, F.lit(alpha)) * F.pow(F.greatest(quality, F.lit(0.0)), F.lit(1 - alpha)),
        "min": F.least(conf, quality),
        "site": conf * quality,
        "site_sum": conf * quality,
    }[mode]


def with_rank_sum(urls: DataFrame, alpha: float = 0.5) -> DataFrame:
    """urls with the weighted sum of both percentile ranks."""
    rows = percent_rank(percent_rank(urls, "conf", "_c"), "q_mean", "_q")
    return rows.withColumn("ranksum", F.lit(alpha) * F.col("_c") + F.lit(1 - alpha) * F.col("_q")).drop("_c", "_q")


def site_quality(fetched: DataFrame) -> DataFrame:
    """host, q_host, n: mean score of all fetched pages of a site (columns url, score)."""
    return fetched.groupBy(host_of(F.col("url")).alias("host")).agg(F.avg("score").alias("q_host"), F.count("*").alias("n"))
