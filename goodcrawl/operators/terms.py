"""Term selection: incidence counts, selection values, fixed and curated cuts, weighted queries."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goodcrawl.functions.formulas import selection_value
from goodcrawl.functions.termblocks import counting, frequent, word_set
from goodcrawl.functions.text import all_prepositions, phrases, words
from goodcrawl.sources.tables import stored

#: Judged rows (a key and three numbers) that are broadcast, at most; beyond it the same join shuffles.
BROADCAST_JUDGED = 1_000_000
#: Terms found in less than this share of the positives aren't counted for a query, unless it turns out that they may matter;
#: and counted terms, at most.
RARE_SHARE, MOST_TERMS = 0.04, 300_000


def doc_terms(docs: DataFrame, key: str = "doc_id", text: str = "text", distinct: bool = True, keep: tuple[str, ...] = ()) -> DataFrame:
    """key, the columns to ``keep``, term, kind: the words and phrases of each document; each once if ``distinct``."""
    rows = docs.select(key, *keep, words(F.col(text)).alias("_w")).select(key, *keep, "_w", phrases(F.col("_w")).alias("_p"))
    pick = F.array_distinct if distinct else (lambda c: c)
    one = lambda c, kind: F.transform(pick(c), lambda t: F.struct(t.alias("term"), F.lit(kind).alias("kind")))
    # outer, as else the optimizer makes the arrays a second time to filter by their size
    return rows.select(key, *keep, F.explode_outer(F.concat(one(F.col("_w"), "word"), one(F.col("_p"), "phrase"))).alias("t")).where("t IS NOT NULL").select(key, *keep, "t.term", "t.kind")


def term_stats(docs: DataFrame, judgments: DataFrame, key: str = "doc_id", text: str = "text", from_positive: bool = True) -> DataFrame:
    """term, kind, r, n, big_r, big_n: judged positives and judged documents holding a term, and of all.

    Candidates come from positive documents only, unless ``from_positive`` is off.
    """
    judged = docs.select(key, text).join(judgments.select(key, "y"), key)
    counts = _counted(judged, text, from_positive)
    whole = judged.agg(F.coalesce(F.sum("y"), F.lit(0)).cast("long").alias("big_r"), F.count("*").alias("big_n"))
    return counts.crossJoin(F.broadcast(whole))


def _counted(judged: DataFrame, text: str, from_positive: bool, more: tuple[str, ...] = ()) -> DataFrame:
    """term, kind, r, n and the sums of ``more`` over the rows (y, ``more``, text) that hold a term."""
    rows, among = judged.select("y", *more, words(F.col(text)).alias("words")), None
    if from_positive:  # a phrase of a positive document is made of words of positive documents: other phrases needn't be shuffled
        among = word_set(rows.where("y > 0").select(F.explode_outer(F.array_distinct("words")).alias("w")).where("w IS NOT NULL"))
    counts = rows.mapInArrow(counting(list(all_prepositions()), among=among, more=more), "term string, kind string, r long, n long" + "".join(f", {c} long" for c in more))
    counts = counts.groupBy("term", "kind").agg(*[F.sum(c).alias(c) for c in ("r", "n", *more)])
    return counts.where("r > 0") if from_positive else counts


def term_stats_of_two(docs: DataFrame, first: DataFrame, second: DataFrame, key: str = "doc_id", text: str = "text") -> tuple[DataFrame, DataFrame]:
    """``term_stats`` by two judgments from one scan of the documents, for a second judgment of documents that the first judges, too.

    The second's positives must be among the first's, so that they hold no other terms.
    """
    narrow = _judged_twice(first, second, key)
    both = stored(_counted(docs.select(key, text).join(narrow, key), text, True, ("in_1", "y_2", "in_2")), "two-stats")
    return _of_each(both, _sums(docs.select(key).join(narrow, key)))


def _judged_twice(first: DataFrame, second: DataFrame, key: str) -> DataFrame:
    """key, y, in_1, y_2, in_2, broadcast up to a bound."""
    each = lambda rows, y, n: rows.groupBy(key).agg(F.sum("y").alias(y), F.count("*").alias(n))
    mine = stored(each(first, "y", "in_1").join(each(second, "y_2", "in_2"), key, "left"), "two-judgments")
    return F.broadcast(mine) if mine.limit(BROADCAST_JUDGED + 1).count() <= BROADCAST_JUDGED else mine


def _sums(judged: DataFrame):
    """Positives and judged documents by both judgments, and how often a document is judged at most."""
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c)
    return judged.agg(*[total(c) for c in ("y", "in_1", "y_2", "in_2")], F.max(F.greatest("in_1", "in_2")).alias("most"), F.count("*").alias("rows")).first()


def _of_each(both: DataFrame, whole) -> tuple[DataFrame, DataFrame]:
    """``term_stats`` of both judgments from term, kind, r, in_1, y_2, in_2."""
    big = lambda r, n: (F.lit(whole[r]).cast("long").alias("big_r"), F.lit(whole[n]).cast("long").alias("big_n"))
    of_second = both.where("y_2 > 0").select("term", "kind", F.col("y_2").alias("r"), F.col("in_2").alias("n"), *big("y_2", "in_2"))
    return both.select("term", "kind", "r", F.col("in_1").alias("n"), *big("y", "in_1")), of_second


def two_queries(docs: DataFrame, first: DataFrame, second: DataFrame, curated_terms: DataFrame, key: str = "doc_id", text: str = "text") -> tuple[DataFrame, DataFrame, DataFrame] | None:
    """``select_top`` by the first judgment, ``select_by_curated_cutoff`` by the second (as in ``term_stats_of_two``), and term,
    kind, nt: how many of all documents hold a term of theirs; exact, without counting every term.

    A first scan of the judged documents drops terms that few of them hold. A second scan, of all documents, counts the
    others and the curated terms. A term that was dropped is held by less than a known number of judged documents, which
    bounds its weight: if that isn't below the weights of both queries, or little could be dropped, the result is None.
    """
    narrow = _judged_twice(first, second, key)
    judged = docs.select(key, text).join(narrow, key)
    whole = _sums(judged.select("y", "in_1", "y_2", "in_2"))
    least = int(RARE_SHARE * min(whole.y, whole.y_2) / max(1, docs.select(key, text).rdd.getNumPartitions()))
    if least < 2 or whole.most > 1:
        return None
    bridges = list(all_prepositions())
    found = judged.select(words(F.col(text)).alias("words")).mapInArrow(frequent(bridges, least), "term string, kind string, portions long")
    found = stored(found.groupBy("term", "kind").agg(F.sum("portions").alias("portions")), "frequent-terms")
    below = (found.agg(F.sum("portions").alias("n")).first().n or 0) * (least - 1) + 1  # a term of so many texts has been found
    if found.limit(MOST_TERMS + 2).count() > MOST_TERMS + 1:
        return None
    names = sorted({r.term for r in found.where("term IS NOT NULL").select("term").collect()} | {r.term for r in curated_terms.select("term").collect()})
    rows = docs.select(key, text).join(narrow, key, "left").select("y", "in_1", "y_2", "in_2", words(F.col(text)).alias("words"))
    more = ("in_1", "y_2", "in_2")
    counts = rows.mapInArrow(counting(bridges, names, more=more), "term string, kind string, r long, n long" + "".join(f", {c} long" for c in more))
    counts = stored(counts.groupBy("term", "kind").agg(*[F.sum(c).alias(c) for c in ("r", "n", *more)]), "query-counts")
    of_first, of_second = _of_each(counts.where("r > 0"), whole)
    chosen = stored(select_top(weighted(of_first)), "top"), stored(select_by_curated_cutoff(weighted(of_second), curated_terms), "cut")
    for query, y, n in zip(chosen, ("y", "y_2"), ("in_1", "in_2"), strict=True):
        limit = weight_below(below, whole[y], whole[n]) + 1e-6
        last = {r.kind: r for r in query.join(F.broadcast(curated_terms.withColumn("_c", F.lit(1))), ["term", "kind"], "left").groupBy("kind").agg(F.min("qt").alias("qt"), F.count("*").alias("n"), F.count("_c").alias("c")).collect()}
        if not all(k in last and last[k].qt > limit and (last[k].n >= 20 or query is chosen[1] and last[k].c) for k in ("word", "phrase")):
            return None
    of_both = F.broadcast(chosen[0].select("term", "kind").unionByName(chosen[1].select("term", "kind")).distinct())
    return *chosen, counts.join(of_both, ["term", "kind"], "left_semi").select("term", "kind", F.col("n").alias("nt"))


def weight_below(n: int, big_r: int, big_n: int) -> float:
    """No ``psv`` of a term that a positive and less than ``n`` judged documents hold is larger."""
    others = big_n - big_r
    if n >= min(big_r, others):
        return math.inf
    of_positives = n / big_r * math.log((n + 0.5) * (others + 0.5) / (0.5 * (big_r - n + 0.5)))
    of_others = n / others * max(0.0, math.log((n + 0.5) * (big_r + 0.5) / (1.5 * (others - n + 0.5))))
    return max(of_positives, of_others)


def weighted(stats: DataFrame, form: str = "psv") -> DataFrame:
    return stats.withColumn("qt", selection_value("r", "n", "big_r", "big_n", form))


def ranked(weights: DataFrame) -> DataFrame:
    """Terms of each kind numbered by weight, ties by term; weights are compared to 9 digits."""
    return weights.withColumn("rank", F.row_number().over(Window.partitionBy("kind").orderBy(F.desc(F.round("qt", 9)), "term")))


def select_top(weights: DataFrame, n_words: int = 20, n_phrases: int = 20) -> DataFrame:
    """term, kind, rank, qt of the best words and phrases. The literal bound lets each task drop what can't be among them."""
    best = ranked(weights).where(F.col("rank") <= max(n_words, n_phrases))
    return best.where(F.col("rank") <= F.when(F.col("kind") == "word", n_words).otherwise(n_phrases)).select("term", "kind", "rank", "qt")


def split_multiword(curated: DataFrame) -> DataFrame:
    """phrase -> term, kind: one-word entries are words, longer ones give their pairs of neighbours."""
    w = F.split(F.lower(F.trim("phrase")), r"\s+")
    pairs = F.transform(F.sequence(F.lit(1), F.size("w") - 1), lambda i: F.concat_ws(" ", F.get("w", i - 1), F.get("w", i)))
    rows = curated.select(w.alias("w")).where("w[0] != ''")
    rows = rows.select(F.when(F.size("w") == 1, F.col("w")).otherwise(pairs).alias("t"), F.when(F.size("w") == 1, "word").otherwise("phrase").alias("kind"))
    return rows.select(F.explode("t").alias("term"), "kind").distinct()


def select_by_curated_cutoff(weights: DataFrame, curated_terms: DataFrame, fallback: int = 20) -> DataFrame:
    """Each ranked list down to its lowest-ranked curated term; ``fallback`` terms where a list holds none of them.

    The curated terms are looked up first, so only the terms above the cut are ranked, not the whole vocabulary.
    """
    place = F.struct((-F.round("qt", 9)).alias("q"), "term")
    last = weights.join(F.broadcast(curated_terms), ["term", "kind"], "left_semi").groupBy("kind").agg(F.max(place).alias("last"))
    cut = weights.join(F.broadcast(last), "kind", "left")
    held = ranked(cut.where(place <= F.col("last")).drop("last"))
    other = ranked(cut.where("last IS NULL").drop("last")).where(F.col("rank") <= fallback)
    return held.unionByName(other).select("term", "kind", "rank", "qt")


def query_of(docs: DataFrame, judgments: DataFrame, n_words: int = 20, n_phrases: int = 20, form: str = "psv") -> DataFrame:
    """A weighted query from judged documents."""
    return select_top(weighted(term_stats(docs, judgments), form), n_words, n_phrases)


def curated_query(docs: DataFrame, judgments: DataFrame, curated: DataFrame, form: str = "psv") -> DataFrame:
    return select_by_curated_cutoff(weighted(term_stats(docs, judgments), form), split_multiword(curated))


def literal_query(spark: SparkSession, rows: list[tuple[str, str, float]]) -> DataFrame:
    return spark.createDataFrame(rows, "term string, kind string, qt double")


def query_overlap(first: DataFrame, second: DataFrame) -> DataFrame:
    """term, kind, in_first, in_second, and both ranks."""
    a = first.select("term", "kind", F.col("rank").alias("rank_first"))
    b = second.select("term", "kind", F.col("rank").alias("rank_second"))
    return a.join(b, ["term", "kind"], "full").select("term", "kind", F.col("rank_first").isNotNull().alias("in_first"), F.col("rank_second").isNotNull().alias("in_second"), "rank_first", "rank_second")


def nesting_check(relevance: DataFrame, quality: DataFrame) -> DataFrame:
    """Positives of both judgments, and quality positives that aren't relevant (none, by construction)."""
    a, b = relevance.where("y = 1").select("doc_id"), quality.where("y = 1").select("doc_id")
    outside = b.join(a, "doc_id", "left_anti").agg(F.count("*").alias("outside"))
    return a.agg(F.count("*").alias("relevant")).crossJoin(b.agg(F.count("*").alias("quality"))).crossJoin(outside)
