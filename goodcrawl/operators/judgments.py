"""Judged pages, site ratings and quality classes, with stand-ins for human judgments."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from goodcrawl.functions.text import fold
from goodcrawl.functions.urls import host_of

TOPIC = "de"


def topic_judgments(documents: DataFrame, topic: str = TOPIC) -> DataFrame:
    """doc_id, y, fold: y = 1 for documents of the topic's language."""
    return documents.select("doc_id", F.coalesce((F.col("lang") == topic).cast("int"), F.lit(0)).alias("y"), fold(F.col("doc_id")).alias("fold"))


def quality_judgments(documents: DataFrame, labels: DataFrame, topic: str = TOPIC) -> DataFrame:
    """doc_id, y, fold of the labelled documents: y = 1 if on topic, good and not toxic; so its positives lie in the topic's."""
    good = (F.col("lang") == topic) & (F.col("quality") == 1) & (F.col("toxic") == 0)
    return documents.select("doc_id", "lang").join(labels, "doc_id").select("doc_id", F.coalesce(good.cast("int"), F.lit(0)).alias("y"), fold(F.col("doc_id")).alias("fold"))


def page_truth(pages: DataFrame, documents: DataFrame, labels: DataFrame) -> DataFrame:
    """page_id, doc_id, host, lang, quality, toxic: what is known of the document that a page's address names."""
    doc = F.expr("try_cast(nullif(regexp_extract(url, '/([a-z]{2})/([0-9]+)', 2), '') AS BIGINT)")
    rows = pages.select("page_id", doc.alias("doc_id"), host_of(F.col("url")).alias("host"))
    return rows.join(documents.select("doc_id", "lang"), "doc_id", "left").join(labels, "doc_id", "left").select("page_id", "doc_id", "host", "lang", "quality", "toxic")


def site_ratings(truth: DataFrame, min_pages: int = 6, site: str = "host") -> DataFrame:
    """site, n_pages, score in 0..20 of sites with enough pages and a judged one."""
    rows = truth.groupBy(F.col(site).alias("site")).agg(F.count("*").alias("n_pages"), F.avg(F.col("quality") * (1 - F.col("toxic"))).alias("share"))
    return rows.where((F.col("n_pages") >= min_pages) & F.col("share").isNotNull() & F.col("site").isNotNull()).select("site", "n_pages", (F.col("share") * 20).alias("score"))


def supplier_ratings(suppliers: DataFrame) -> DataFrame:
    """site, score: account balances brought to 0..20."""
    low, high = F.min("s_acctbal").over(Window.partitionBy()), F.max("s_acctbal").over(Window.partitionBy())
    return suppliers.select(F.col("s_suppkey").alias("site"), ((F.col("s_acctbal") - low) / F.nullif(high - low, F.lit(0.0)) * 20).alias("score"))


def centre_ratings(ratings: DataFrame) -> DataFrame:
    """site, score, centred: the score less the mean over sites, each counted once."""
    mean = ratings.agg(F.avg("score").alias("mean"))
    return ratings.crossJoin(F.broadcast(mean)).select("site", "score", (F.col("score") - F.col("mean")).alias("centred"))


def site_classes(ratings: DataFrame, high: float = 0.25, low: float = 0.25) -> DataFrame:
    """site, score, class: AAQ for the best quarter of sites (rounded down), BAQ for the worst, AQ between; ties by site."""
    order = Window.orderBy(F.desc("score"), "site")
    n = F.count("*").over(Window.partitionBy())
    ranked = ratings.select("site", "score", F.row_number().over(order).alias("rank"), n.alias("n"))
    kind = F.when(F.col("rank") <= F.floor(F.col("n") * high), "AAQ").when(F.col("rank") > F.col("n") - F.floor(F.col("n") * low), "BAQ").otherwise("AQ")
    return ranked.select("site", "score", kind.alias("class"))
