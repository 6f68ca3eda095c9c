"""Measures of crawls: relevance along the crawl, label accuracy, site-rating totals, class counts, cost.

A trace has columns crawl, step (from 1), page_id, host, and what a measure names. Running sums go through chunks of
steps, so a crawl of any length never meets in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from goodcrawl.operators.ranking import running_sum

CHUNK = 4096


def _running(trace: DataFrame, value, out: str) -> DataFrame:
    rows = trace.withColumn("_v", value)
    return running_sum(rows, ["crawl"], F.floor(F.col("step") / CHUNK), ["step"], "_v", out).drop("_v")


def harvest_curve(trace: DataFrame, every: int = 1, frame: str | int = "prefix") -> DataFrame:
    """crawl, step, level: share of relevant pages (column label) among the first ``step`` pages, or among the last ``frame``."""
    if frame == "prefix":
        rows = _running(trace, F.col("label").cast("long"), "_n").withColumn("level", F.col("_n") / F.col("step"))
    else:
        w = Window.partitionBy("crawl").orderBy("step").rowsBetween(-int(frame) + 1, 0)
        rows = trace.withColumn("level", F.avg("label").over(w))
    return rows.where(F.col("step") % every == 0).select("crawl", "step", "level")


def relevance_gain(traces: DataFrame, base: str = "fifo") -> DataFrame:
    """crawl, relevant, ratio to the base crawl's relevant pages."""
    n = traces.groupBy("crawl").agg(F.sum("label").cast("long").alias("relevant"))
    b = n.where(F.col("crawl") == base).select(F.col("relevant").alias("_b"))
    return n.crossJoin(F.broadcast(b)).select("crawl", "relevant", (F.col("relevant") / F.nullif("_b", F.lit(0))).alias("ratio"))


def agreement(judged: DataFrame) -> DataFrame:
    """page_id, rater, verdict -> pages judged twice, share of equal verdicts, and kappa."""
    a = judged.where("rater = 1").select("page_id", F.col("verdict").alias("a"))
    b = judged.where("rater = 2").select("page_id", F.col("verdict").alias("b"))
    both = a.join(b, "page_id").agg(F.count("*").alias("n"), F.avg((F.col("a") == F.col("b")).cast("int")).alias("same"), F.avg("a").alias("pa"), F.avg("b").alias("pb"))
    chance = F.col("pa") * F.col("pb") + (1 - F.col("pa")) * (1 - F.col("pb"))
    return both.select("n", F.col("same").alias("agreement"), ((F.col("same") - chance) / F.nullif(1 - chance, F.lit(0.0))).alias("kappa"))


def confusion(rows: DataFrame) -> DataFrame:
    """label, truth -> counts of the four cells, accuracy, and for each class how often its prediction and its truth are met."""
    c = lambda label, truth: F.count_if((F.col("label") == label) & (F.col("truth") == truth))
    cells = rows.agg(c(1, 1).alias("tp"), c(1, 0).alias("fp"), c(0, 1).alias("fn"), c(0, 0).alias("tn"))
    ratio = lambda a, b: F.try_divide(a.cast("double"), b.cast("double"))
    tp, fp, fn, tn = (F.col(x) for x in ("tp", "fp", "fn", "tn"))
    return cells.select(
        "tp", "fp", "fn", "tn", ratio(tp + tn, tp + fp + fn + tn).alias("accuracy"), ratio(tp, tp + fp).alias("success_relevant"), ratio(tn, tn + fn).alias("success_irrelevant"), ratio(tp, tp + fn).alias("recall_relevant"), ratio(tn, tn + fp).alias("recall_irrelevant")
    )


def stratified_sample(rows: DataFrame, sizes: dict[int, int], key: str = "page_id", label: str = "label", salt: str = "sample") -> DataFrame:
    """Exactly so many rows of each class (all, if there are fewer), by md5 of the key."""
    order = Window.partitionBy(label).orderBy(F.md5(F.concat(F.lit(salt), F.col(key).cast("string")).cast("binary")), key)
    size = F.lit(0)
    for value, n in sizes.items():
        size = F.when(F.col(label) == value, n).otherwise(size)
    return rows.withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= max(sizes.values(), default=0)).where(F.col("_r") <= size).drop("_r")


def judged_sites(traces: DataFrame, min_pages: int = 6, how: str = "pooled") -> DataFrame:
    """host, pages of sites with enough crawled pages: over all crawls (each page once), in each crawl, or in any."""
    if how == "pooled":
        return traces.select("page_id", "host").distinct().groupBy("host").agg(F.count("*").alias("pages")).where(F.col("pages") >= min_pages)
    each = traces.groupBy("crawl", "host").agg(F.count("*").alias("pages")).where(F.col("pages") >= min_pages)
    crawls = traces.select("crawl").distinct().count() if how == "each" else 1
    return each.groupBy("host").agg(F.count("*").alias("_c"), F.max("pages").alias("pages")).where(F.col("_c") >= crawls).select("host", "pages")


def page_quality(trace: DataFrame, centred: DataFrame) -> DataFrame:
    """trace with ``quality``: the centred score of a page's site; null for unjudged sites."""
    return trace.join(centred.select(F.col("site").alias("host"), F.col("centred").alias("quality")), "host", "left")


def quality_total(trace: DataFrame, only_relevant: bool = False) -> DataFrame:
    """crawl, judged pages, total of their quality; of relevant pages only, if asked for."""
    rows = trace.where("quality IS NOT NULL")
    rows = rows.where("label = 1") if only_relevant else rows
    sums = rows.groupBy("crawl").agg(F.count("*").alias("judged"), F.sum("quality").alias("total"))
    return trace.select("crawl").distinct().join(sums, "crawl", "left").select("crawl", F.coalesce("judged", F.lit(0)).alias("judged"), F.coalesce("total", F.lit(0.0)).alias("total"))


def quality_curve(trace: DataFrame, every: int = 1, only_relevant: bool = False) -> DataFrame:
    value = F.coalesce("quality", F.lit(0.0))
    value = F.when(F.col("label") == 1, value).otherwise(F.lit(0.0)) if only_relevant else value
    return _running(trace, value, "total").where(F.col("step") % every == 0).select("crawl", "step", "total")


def class_curve(trace: DataFrame, classes: DataFrame, kind: str, only_relevant: bool = False, every: int = 1) -> DataFrame:
    """crawl, step, pages: how many of the first ``step`` pages are of sites of the class."""
    rows = trace.join(classes.select(F.col("site").alias("host"), "class"), "host", "left")
    hit = F.coalesce(F.col("class") == kind, F.lit(False)) & (F.col("label") == 1 if only_relevant else F.lit(True))
    return _running(rows, hit.cast("long"), "pages").where(F.col("step") % every == 0).select("crawl", "step", "pages")


def class_mix(trace: DataFrame, classes: DataFrame) -> DataFrame:
    """crawl, class, pages, relevant, share of each class and of unjudged sites, with totals (class 'all')."""
    rows = trace.join(classes.select(F.col("site").alias("host"), "class"), "host", "left").withColumn("class", F.coalesce("class", F.lit("unjudged")))
    counts = rows.rollup("crawl", "class").agg(F.count("*").alias("pages"), F.sum("label").cast("long").alias("relevant")).where("crawl IS NOT NULL")
    counts = counts.withColumn("class", F.coalesce("class", F.lit("all")))
    return counts.withColumn("share", F.col("pages") / F.max("pages").over(Window.partitionBy("crawl")))


def quality_gain(totals: DataFrame, base: str) -> DataFrame:
    b = totals.where(F.col("crawl") == base).select(F.col("total").alias("_b"))
    return totals.crossJoin(F.broadcast(b)).select("crawl", "total", F.try_divide("total", "_b").alias("ratio"))


def filter_effect(trace: DataFrame) -> DataFrame:
    """crawl: total of relevant pages less total of all pages."""
    a = quality_total(trace).select("crawl", F.col("total").alias("all_pages"))
    b = quality_total(trace, only_relevant=True).select("crawl", F.col("total").alias("relevant_pages"))
    return a.join(b, "crawl").withColumn("effect", F.col("relevant_pages") - F.col("all_pages"))


def crawl_cost(trace: DataFrame, pages: DataFrame, judged: DataFrame | None = None, hours_per_site: float = 4.0) -> DataFrame:
    """crawl, pages, bytes of HTML, and hours of judging its judged sites."""
    sizes = pages.select("page_id", F.octet_length("html").cast("long").alias("_b"))
    rows = trace.join(sizes, "page_id", "left").groupBy("crawl").agg(F.count("*").alias("pages"), F.coalesce(F.sum("_b"), F.lit(0)).alias("bytes"))
    if judged is None:
        return rows
    sites = trace.select("crawl", "host").distinct().join(judged.select("host"), "host", "left_semi").groupBy("crawl").agg((F.count("*") * hours_per_site).alias("hours"))
    return rows.join(sites, "crawl", "left").withColumn("hours", F.coalesce("hours", F.lit(0.0)))


def site_sizes(pages_by_site: DataFrame, classes: DataFrame, sample: int = 10) -> DataFrame:
    """class, sites, mean_pages of up to ``sample`` sites of the best and worst class, drawn by md5."""
    size = pages_by_site.groupBy("host").agg(F.count("*").alias("pages"))
    order = Window.partitionBy("class").orderBy(F.md5(F.col("site").cast("string").cast("binary")), "site")
    drawn = classes.where("class IN ('AAQ', 'BAQ')").withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= sample)
    return drawn.join(size, F.col("site") == F.col("host")).groupBy("class").agg(F.count("*").alias("sites"), F.avg("pages").alias("mean_pages"))


def seed_classes(seeds: DataFrame, classes: DataFrame) -> DataFrame:
    """class, seeds: how the seed pages (page_id, host) spread over the classes."""
    rows = seeds.join(classes.select(F.col("site").alias("host"), "class"), "host", "left")
    return rows.groupBy(F.coalesce("class", F.lit("unjudged")).alias("class")).agg(F.count("*").alias("seeds"))


def crawl_overlap(traces: DataFrame) -> DataFrame:
    """first, second, common, jaccard for each pair of crawls; through the pages they share."""
    pages = traces.select("crawl", "page_id").distinct()
    n = pages.groupBy("crawl").agg(F.count("*").alias("n"))
    a, b = pages.withColumnRenamed("crawl", "first"), pages.withColumnRenamed("crawl", "second")
    common = a.join(b, "page_id").where("first < second").groupBy("first", "second").agg(F.count("*").alias("common"))
    na, nb = n.select(F.col("crawl").alias("first"), F.col("n").alias("na")), n.select(F.col("crawl").alias("second"), F.col("n").alias("nb"))
    return common.join(na, "first").join(nb, "second").select("first", "second", "common", (F.col("common") / (F.col("na") + F.col("nb") - F.col("common"))).alias("jaccard"))
