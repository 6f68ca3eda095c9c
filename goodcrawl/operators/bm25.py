"""Scores of documents against weighted queries; thresholds and labels; ad-hoc search."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from goodcrawl.functions.formulas import inverse_frequency, term_weight
from goodcrawl.functions.termblocks import counting, occurring
from goodcrawl.functions.text import all_prepositions, doc_length, words
from goodcrawl.operators.ranking import numbered


@dataclass(frozen=True)
class CollectionStats:
    """Number of documents, mean length and the frequency of each query term; from a collection or given."""

    n: float
    avdl: float
    df: DataFrame

    @classmethod
    def given(cls, n: float, avdl: float, df: DataFrame) -> CollectionStats:
        """df: term, kind, nt."""
        return cls(float(n), float(avdl), df)

    @classmethod
    def from_corpus(cls, docs: DataFrame, query: DataFrame, text: str = "text", unit: str = "chars") -> CollectionStats:
        counts = docs.select(F.lit(0).alias("y"), words(F.col(text)).alias("words")).mapInArrow(counting(list(all_prepositions()), _terms_of(query)), "term string, kind string, r long, n long")
        kinds = F.broadcast(query.select("term", "kind").distinct())
        df = counts.groupBy("term").agg(F.sum("n").alias("nt")).join(kinds, "term").select("term", "kind", "nt")
        return cls.of_counts(docs, df, text, unit)

    @classmethod
    def of_counts(cls, docs: DataFrame, df: DataFrame, text: str = "text", unit: str = "chars") -> CollectionStats:
        """From terms' counts (term, kind, nt) in the documents, made before."""
        row = docs.agg(F.count("*").alias("n"), F.avg(doc_length(F.col(text), unit)).alias("avdl")).first()
        return cls(float(row.n), float(row.avdl or 1.0), df)


def _terms_of(query: DataFrame) -> list[str]:
    """A query's terms on the driver: some dozen to some thousand."""
    return sorted(r.term for r in query.select("term").distinct().collect())


def _occurrences(docs: DataFrame, query: DataFrame, key: str, text: str) -> DataFrame:
    """key, dl, term, tf of the query's terms in each text, and a row with a null term for a text that holds none."""
    rows = docs.select(key, doc_length(F.col(text)).alias("dl"), words(F.col(text)).alias("words"))
    schema = StructType([rows.schema[key], rows.schema["dl"], StructField("term", StringType()), StructField("tf", LongType())])
    return rows.mapInArrow(occurring(list(all_prepositions()), _terms_of(query), key), schema)


def term_counts(docs: DataFrame, query: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, term, kind, tf of the query's terms."""
    counts = _occurrences(docs, query, key, text).where("term IS NOT NULL").groupBy(key, "term").agg(F.sum("tf").alias("tf"))
    return counts.join(F.broadcast(query.select("term", "kind").distinct()), "term").select(key, "term", "kind", "tf")


def counted_terms(docs: DataFrame, query: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, dl, term, tf: what scores by any part of the query take; a text without its terms has a row without a term."""
    return _occurrences(docs, query, key, text).groupBy(key, "dl", "term").agg(F.sum("tf").alias("tf"))


def _weighed(counts: DataFrame, query: DataFrame, stats: CollectionStats, key: str, floor: float | None) -> DataFrame:
    """key, term, kind, tf, dl, qt, w of counted terms; nulls for a text without query terms."""
    known = query.select("term", "kind", "qt").join(F.broadcast(stats.df.select("term", "kind", "nt")), ["term", "kind"], "left")
    rows = counts.join(F.broadcast(known), "term", "left")
    w = term_weight(F.col("tf"), F.col("dl"), F.coalesce("nt", F.lit(0)), F.lit(stats.n), F.lit(stats.avdl), floor=floor)
    return rows.select(key, "term", "kind", "tf", "dl", "qt", F.when(F.col("qt").isNotNull(), w).alias("w"))


def term_weights(docs: DataFrame, query: DataFrame, stats: CollectionStats, key: str = "doc_id", text: str = "text", floor: float | None = None) -> DataFrame:
    """key, term, kind, tf, dl, qt, w."""
    return _weighed(counted_terms(docs, query, key, text), query, stats, key, floor).where("term IS NOT NULL")


def score_pages(docs: DataFrame, query: DataFrame, stats: CollectionStats, key: str = "doc_id", text: str = "text", floor: float | None = None) -> DataFrame:
    """key, score: the sum of query weight times term weight; 0 for a document without query terms. One row for each key."""
    return score_counted(counted_terms(docs, query, key, text), query, stats, key, floor)


def score_counted(counts: DataFrame, query: DataFrame, stats: CollectionStats, key: str = "doc_id", floor: float | None = None) -> DataFrame:
    """``score_pages`` of terms counted before, of this query and perhaps of others."""
    sums = _weighed(counts, query, stats, key, floor).groupBy(key).agg(F.sum(F.col("qt") * F.col("w")).alias("score"))
    return sums.select(key, F.coalesce("score", F.lit(0.0)).alias("score"))


def max_score(query: DataFrame, stats: CollectionStats) -> DataFrame:
    """The score's limit for endless repetition of every term that adds to it."""
    rows = query.join(F.broadcast(stats.df), ["term", "kind"], "left")
    idf = inverse_frequency(F.coalesce("nt", F.lit(0)), F.lit(stats.n))
    return rows.agg(F.coalesce(F.sum(F.when((idf > 0) & (F.col("qt") > 0), F.col("qt") * idf)), F.lit(0.0)).alias("max_score"))


def label_by_threshold(scores: DataFrame, fraction: float, maximum: DataFrame) -> DataFrame:
    """scores with ``label``: above that fraction of the maximum."""
    return scores.crossJoin(F.broadcast(maximum)).withColumn("label", (F.col("score") > F.lit(fraction) * F.col("max_score")).cast("int")).drop("max_score")


def balanced(judged: DataFrame, key: str = "doc_id") -> DataFrame:
    """As many rows of the larger class as of the smaller, the first by md5."""
    least = judged.groupBy("y").agg(F.count("*").alias("n")).agg(F.min("n").alias("n_each"))
    h = F.md5(F.col(key).cast("string").cast("binary"))
    rows = numbered(judged.withColumn("_h", h), F.substring("_h", 1, 3), ["_h", key], "_r", ["y"])
    return rows.crossJoin(F.broadcast(least)).where("_r <= n_each").drop("_r", "n_each", "_h")


def fit_threshold(scored: DataFrame, maximum: DataFrame, steps: int = 100) -> DataFrame:
    """scored: score, y -> fraction, false_pos, false_neg, errors for each of ``steps`` fractions of the maximum, and best.

    Scores fall into the steps' cells first; the sums along the cells then give every fraction's errors. best marks the
    least fraction of fewest errors.
    """
    cell = F.when(F.col("score") <= 0, 0).otherwise(F.least(F.ceil(F.round(F.col("score") / F.col("max_score") * steps, 9)), F.lit(steps + 1)).cast("int"))
    cells = scored.crossJoin(F.broadcast(maximum)).select(cell.alias("cell"), "y").groupBy("cell").agg(F.sum("y").alias("pos"), F.sum(1 - F.col("y")).alias("neg"))
    grid = scored.sparkSession.range(steps + 1).select(F.col("id").cast("int").alias("i"))
    rows = grid.join(cells, F.col("i") == F.col("cell"), "left").select("i", F.coalesce("pos", F.lit(0)).alias("pos"), F.coalesce("neg", F.lit(0)).alias("neg"))
    upto = Window.orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    total = scored.agg(F.sum(1 - F.col("y")).alias("all_neg"))
    rows = rows.withColumns({"fn": F.sum("pos").over(upto), "below": F.sum("neg").over(upto)}).crossJoin(F.broadcast(total))
    rows = rows.select((F.col("i") / steps).alias("fraction"), (F.col("all_neg") - F.col("below")).cast("long").alias("false_pos"), F.col("fn").cast("long").alias("false_neg"))
    rows = rows.withColumn("errors", F.col("false_pos") + F.col("false_neg"))
    first = F.row_number().over(Window.orderBy("errors", "fraction"))
    return rows.withColumn("best", first == 1)


def search(docs: DataFrame, query: DataFrame, stats: CollectionStats, k: int = 20, quality: DataFrame | None = None, alpha: float = 0.0, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, score of the k best documents; with ``quality`` (key, score), mixed in with weight ``alpha``."""
    found = score_pages(docs, query, stats, key, text)
    if quality is not None and alpha:
        q = quality.select(key, F.col("score").alias("_q"))
        found = found.join(q, key, "left").select(key, ((1 - alpha) * F.col("score") + alpha * F.coalesce("_q", F.lit(0.0))).alias("score"))
    return found.select(key, F.round("score", 6).alias("score")).where("score > 0").orderBy(F.desc("score"), key).limit(k)


def rerank(found: DataFrame, weights: dict[str, float], key: str = "doc_id") -> DataFrame:
    """Search results by a linear mix of several ratings, each brought to its percentile among the results."""
    total: Column = F.lit(0.0)
    for name, w in weights.items():
        total = total + F.lit(w) * F.percent_rank().over(Window.orderBy(name))
    return found.withColumn("mixed", total).orderBy(F.desc("mixed"), key)
