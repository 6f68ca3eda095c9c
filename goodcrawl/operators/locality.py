"""Quality locality of links between sites."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CLASSES = ("AAQ", "AQ", "BAQ")


def site_links(links: DataFrame, inter_site_only: bool = True) -> DataFrame:
    """Distinct (src_site, dst_site) of links that carry both; links within a site go."""
    pairs = links.select("src_site", "dst_site").where("src_site IS NOT NULL AND dst_site IS NOT NULL").distinct()
    return pairs.where("src_site != dst_site") if inter_site_only else pairs


def _judged(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    s, t = classes.select(F.col("site").alias("src_site"), F.col("class").alias("src_class")), classes.select(F.col("site").alias("dst_site"), F.col("class").alias("dst_class"))
    return pairs.join(s, "src_site").join(t, "dst_site")


def locality_matrix(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """target_class, sites, from_aaq, from_aq, from_baq: mean number of linking sites of each class; a site without links counts 0."""
    hits = _judged(pairs, classes)
    n = hits.groupBy("dst_site").agg(*[F.count_if(F.col("src_class") == c).alias(c) for c in CLASSES])
    rows = classes.select(F.col("site").alias("dst_site"), "class").join(n, "dst_site", "left")
    return rows.groupBy(F.col("class").alias("target_class")).agg(F.count("*").alias("sites"), *[F.avg(F.coalesce(F.col(c), F.lit(0))).alias(f"from_{c.lower()}") for c in CLASSES])


def site_degree(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """class, sites, mean links out and in, and out to judged sites."""
    out = pairs.groupBy(F.col("src_site").alias("site")).agg(F.count("*").alias("o"))
    in_ = pairs.groupBy(F.col("dst_site").alias("site")).agg(F.count("*").alias("i"))
    out_j = _judged(pairs, classes).groupBy(F.col("src_site").alias("site")).agg(F.count("*").alias("j"))
    rows = classes.select("site", "class").join(out, "site", "left").join(in_, "site", "left").join(out_j, "site", "left")
    mean = lambda c: F.avg(F.coalesce(F.col(c), F.lit(0)))
    return rows.groupBy("class").agg(F.count("*").alias("sites"), mean("o").alias("mean_out"), mean("i").alias("mean_in"), mean("j").alias("mean_out_judged"))


def locality_share(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """src_class, links, to_best: how much of a class's links between judged sites goes to the best class."""
    return _judged(pairs, classes).groupBy("src_class").agg(F.count("*").alias("links"), F.avg((F.col("dst_class") == "AAQ").cast("int")).alias("to_best"))


def page_locality(links: DataFrame, labels: DataFrame, key: str = "doc_id") -> DataFrame:
    """src_quality, links, dst_good: share of good targets from good and from bad sources."""
    s, t = labels.select(F.col(key).alias("src"), F.col("quality").alias("src_quality")), labels.select(F.col(key).alias("dst"), F.col("quality").alias("dst_quality"))
    rows = links.select("src", "dst").join(s, "src").join(t, "dst")
    return rows.groupBy("src_quality").agg(F.count("*").alias("links"), F.avg("dst_quality").alias("dst_good"))
