"""The query registry: each entry is a DataFrame over a data folder and, where SQL can express it, DuckDB SQL of the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goodcrawl.functions import formulas, text, urls
from goodcrawl.operators import bm25, judgments, learners, linkgraph, locality, measures, postfilter, priority, rules, terms
from goodcrawl.operators.gaintree import fit_tree, prune_pessimistic
from goodcrawl.plans import crawl, oracle
from goodcrawl.plans.workload import Workload
from goodcrawl.sources.tables import stored, together

QUERIES: dict[str, Callable[[Workload], DataFrame]] = {}
SQL: dict[str, str] = {}


def entry(sql: str | None = None):
    def add(f: Callable[[Workload], DataFrame]):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return add


def r6(*names: str) -> dict:
    """Columns rounded to six digits, without a negative zero."""
    return {n: F.round(F.col(n), 6) + F.lit(0.0) for n in names}


#: Tenths of all pages that the first-in-first-out crawl is cut at; the least is the focused crawls' budget.
TENTHS = (4, 6, 8, 10)
FIRST = "SELECT (count(*) * 4 + 9) // 10 AS n FROM pages"


def _share(w: Workload, tenths: int) -> int:
    return (w.page_count() * tenths + 9) // 10


# --- terms and queries


@entry("SELECT term, count(*) AS n, count(DISTINCT doc_id) AS df FROM (SELECT doc_id, unnest(w) AS term FROM docw) GROUP BY term ORDER BY n DESC, term LIMIT 50")
def words_topn(w: Workload) -> DataFrame:
    rows = w.table("documents").select("doc_id", F.explode_outer(text.words(F.col("text"))).alias("term")).where("term IS NOT NULL")
    per = rows.groupBy("term", "doc_id").agg(F.count("*").alias("tf"))
    return per.groupBy("term").agg(F.sum("tf").alias("n"), F.count("*").alias("df")).orderBy(F.desc("n"), "term").limit(50)


@entry("SELECT term, count(*) AS n FROM (SELECT unnest(p) AS term FROM docp) GROUP BY term ORDER BY n DESC, term LIMIT 50")
def phrase_counts(w: Workload) -> DataFrame:
    rows = w.table("documents").select(text.words(F.col("text")).alias("w")).select(F.explode_outer(text.phrases(F.col("w"))).alias("term")).where("term IS NOT NULL")
    return rows.groupBy("term").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "term").limit(50)


@entry("SELECT term, kind, r, n, big_r, big_n FROM st")
def term_stats(w: Workload) -> DataFrame:
    return w.term_stats()


@entry(f"SELECT term, kind, round({oracle.psv()}, 6) AS psv, round({oracle.psv(form='rsj')}, 6) AS rsj, round({oracle.psv(form='offer')}, 6) AS offer FROM st WHERE r >= 3")
def selection_values(w: Workload) -> DataFrame:
    value = lambda form: formulas.selection_value("r", "n", "big_r", "big_n", form).alias(form)
    return w.term_stats().where("r >= 3").select("term", "kind", *[value(f) for f in ("psv", "rsj", "offer")]).withColumns(r6("psv", "rsj", "offer"))


@entry("SELECT term, kind, rank, round(qt, 6) AS qt FROM relq")
def relevance_query(w: Workload) -> DataFrame:
    return w.relevance_query().withColumns(r6("qt"))


@entry("SELECT term, kind, rank, round(qt, 6) AS qt FROM qualq")
def quality_query(w: Workload) -> DataFrame:
    return w.quality_query().withColumns(r6("qt"))


@entry(r"SELECT DISTINCT term, kind FROM (SELECT w[1] AS term, 'word' AS kind FROM (SELECT string_split_regex(lower(trim(p_name)), '\s+') AS w FROM part) WHERE len(w) = 1 AND w[1] != '' UNION ALL SELECT unnest(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])), 'phrase' FROM (SELECT string_split_regex(lower(trim(p_name)), '\s+') AS w FROM part) WHERE len(w) > 1 AND w[1] != '')")
def curated_bigrams(w: Workload) -> DataFrame:
    """Words and pairs of neighbours of the names of parts, the given tables' own multi-word terms."""
    return terms.split_multiword(w.table("part").select(F.col("p_name").alias("phrase")))


@entry("SELECT term, kind, a.rank IS NOT NULL AS in_first, b.rank IS NOT NULL AS in_second, a.rank AS rank_first, b.rank AS rank_second FROM relq a FULL JOIN qualq b USING (term, kind)")
def query_overlap(w: Workload) -> DataFrame:
    return terms.query_overlap(w.relevance_query(), w.quality_query())


@entry("SELECT (SELECT count(*) FROM jt WHERE y = 1) AS relevant, (SELECT count(*) FROM jq WHERE y = 1) AS quality, (SELECT count(*) FROM jq WHERE y = 1 AND doc_id NOT IN (SELECT doc_id FROM jt WHERE y = 1)) AS outside")
def nesting_check(w: Workload) -> DataFrame:
    return terms.nesting_check(w.topic_judged(), w.quality_judged())


@entry("SELECT count(*) AS n, round(avg(length(coalesce(text, ''))), 6) AS avdl_chars, round(avg(len(w)), 6) AS avdl_words FROM docw")
def collection_stats(w: Workload) -> DataFrame:
    length = lambda unit: F.round(F.avg(text.doc_length(F.col("text"), unit)), 6)
    return w.table("documents").agg(F.count("*").alias("n"), length("chars").alias("avdl_chars"), length("words").alias("avdl_words"))


@entry("SELECT role, term, kind, r, n FROM (SELECT 'assistant' AS role, term, 'word' AS kind, sum(y)::BIGINT AS r, count(*) AS n FROM (SELECT DISTINCT conv_id, turn, (role = 'assistant')::INT AS y, unnest(regexp_extract_all(lower(coalesce(text, '')), '\\p{L}+')) AS term FROM conversations) GROUP BY term HAVING sum(y) >= 5)")
def conversation_terms(w: Workload) -> DataFrame:
    turns = w.table("conversations").select(F.concat_ws("-", "conv_id", "turn").alias("doc_id"), "text", (F.col("role") == "assistant").cast("int").alias("y"))
    stats = terms.term_stats(turns.select("doc_id", "text"), turns.select("doc_id", "y")).where("kind = 'word' AND r >= 5")
    return stats.select(F.lit("assistant").alias("role"), "term", "kind", "r", "n")


# --- scores


@entry("SELECT doc_id, term, kind, tf, dl, round(tf * ln((big_n - nt + 0.5) / (nt + 0.5)) / (2 * (0.25 + 0.75 * dl / avdl) + tf), 6) AS w FROM (SELECT doc_id, term, count(*) AS tf FROM dterm GROUP BY ALL) JOIN relq USING (term) JOIN df USING (term, kind) JOIN (SELECT doc_id, length(text) AS dl FROM documents) USING (doc_id), coll")
def bm25_weights(w: Workload) -> DataFrame:
    return bm25.term_weights(w.table("documents"), w.relevance_query(), w.stats("relevance")).select("doc_id", "term", "kind", "tf", "dl", "w").withColumns(r6("w"))


@entry("SELECT doc_id, round(score, 4) AS score FROM ds_rel")
def page_scores_relevance(w: Workload) -> DataFrame:
    return w.doc_scores("relevance").select("doc_id", F.round("score", 4).alias("score"))


@entry("SELECT doc_id, round(score, 4) AS score FROM ds_qual")
def page_scores_quality(w: Workload) -> DataFrame:
    return w.doc_scores("quality").select("doc_id", F.round("score", 4).alias("score"))


@entry("SELECT page_id, round(r.score, 4) AS relevance, round(q.score, 4) AS quality FROM ps_rel r JOIN ps_qual q USING (page_id)")
def page_scores_html(w: Workload) -> DataFrame:
    r, q = (w.page_scores(x).select("page_id", F.round("score", 4).alias(x)) for x in ("relevance", "quality"))
    return r.join(q, "page_id")


#: Constants of a general collection, as published: documents and mean length.
GENERAL_N, GENERAL_AVDL = 2_376_673, 15_036
GIVEN = f"round(sum(qt * tf * ln(({GENERAL_N} - nt * m + 0.5::DOUBLE) / (nt * m + 0.5::DOUBLE)) / (2 * (0.25 + 0.75 * dl / {GENERAL_AVDL}::DOUBLE) + tf)), 4)"


@entry(f"SELECT doc_id, coalesce(score, 0) AS score FROM documents LEFT JOIN (SELECT doc_id, {GIVEN} AS score FROM (SELECT doc_id, term, count(*) AS tf FROM dterm GROUP BY ALL) JOIN relq USING (term) JOIN df USING (term, kind) JOIN (SELECT doc_id, length(text) AS dl FROM documents) USING (doc_id), (SELECT {GENERAL_N} // (4 * count(*)) AS m FROM documents) GROUP BY doc_id) USING (doc_id)")
def page_scores_given(w: Workload) -> DataFrame:
    """Relevance scores with the constants of a general collection, in which the topic is a quarter as dense as here."""
    own, n = w.stats("relevance"), w.table("documents").count()
    df = own.df.withColumn("nt", F.col("nt") * F.lit(GENERAL_N // (4 * n) if n else 0))
    given = bm25.CollectionStats.given(GENERAL_N, GENERAL_AVDL, df)
    return bm25.score_pages(w.table("documents"), w.relevance_query(), given).select("doc_id", F.round("score", 4).alias("score"))


@entry("SELECT 'relevance' AS query, round(max_score, 4) AS max_score FROM mx_rel UNION ALL SELECT 'quality', round(max_score, 4) FROM mx_qual")
def max_score(w: Workload) -> DataFrame:
    one = lambda x: w.maximum(x).select(F.lit(x).alias("query"), F.round("max_score", 4).alias("max_score"))
    return one("relevance").unionByName(one("quality"))


@entry("SELECT doc_id, (score > 0.25 * max_score)::INT AS label FROM ds_rel, mx_rel")
def rf_labels(w: Workload) -> DataFrame:
    return bm25.label_by_threshold(w.doc_scores("relevance"), 0.25, w.maximum()).select("doc_id", "label")


@entry("SELECT fraction, false_pos, false_neg, false_pos + false_neg AS errors, row_number() OVER (ORDER BY false_pos + false_neg, fraction) = 1 AS best FROM (SELECT i / 100.0::DOUBLE AS fraction, count(*) FILTER (y = 0 AND NOT under) AS false_pos, count(*) FILTER (y = 1 AND under) AS false_neg FROM (SELECT i, y, score <= 0 OR ceil(round(score / max_score * 100, 9)) <= i AS under FROM (SELECT score, y FROM (SELECT doc_id, y, row_number() OVER (PARTITION BY y ORDER BY md5(doc_id::VARCHAR), doc_id) AS r FROM jt WHERE fold = 2) JOIN ds_rel USING (doc_id) WHERE r <= (SELECT min(n) FROM (SELECT count(*) AS n FROM jt WHERE fold = 2 GROUP BY y))), mx_rel, (SELECT unnest(range(0, 101)) AS i)) GROUP BY i)")
def threshold_search(w: Workload) -> DataFrame:
    judged = bm25.balanced(w.topic_judged().where("fold = 2"))
    return bm25.fit_threshold(judged.join(w.doc_scores("relevance"), "doc_id").select("score", "y"), w.maximum())


@entry("SELECT doc_id, round(0.7 * r.score + 0.3 * q.score, 6) AS score FROM ds_rel r JOIN ds_qual q USING (doc_id) WHERE 0.7 * r.score + 0.3 * q.score > 0 ORDER BY score DESC, doc_id LIMIT 20")
def search_topk(w: Workload) -> DataFrame:
    return bm25.search(w.table("documents"), w.relevance_query(), w.stats("relevance"), 20, w.doc_scores("quality"), 0.3)


@entry("SELECT doc_id, score, quality, length, round(0.6 * percent_rank() OVER (ORDER BY score) + 0.3 * percent_rank() OVER (ORDER BY quality) + 0.1 * percent_rank() OVER (ORDER BY length), 6) AS mixed FROM (SELECT doc_id, round(score, 6) AS score FROM ds_rel WHERE round(score, 6) > 0 ORDER BY round(score, 6) DESC, doc_id LIMIT 50) JOIN (SELECT doc_id, round(score, 6) AS quality FROM ds_qual) USING (doc_id) JOIN (SELECT doc_id, n_chars AS length FROM documents) USING (doc_id)")
def search_reranked(w: Workload) -> DataFrame:
    found = bm25.search(w.table("documents"), w.relevance_query(), w.stats("relevance"), 50)
    more = w.table("documents").select("doc_id", F.col("n_chars").alias("length")).join(w.doc_scores("quality").select("doc_id", F.round("score", 6).alias("quality")), "doc_id")
    return bm25.rerank(found.join(more, "doc_id"), {"score": 0.6, "quality": 0.3, "length": 0.1}).withColumns(r6("score", "quality", "mixed"))


# --- links


@entry("SELECT src AS page_id, pos, href, anchor FROM nav")
def page_links(w: Workload) -> DataFrame:
    return w.nav().select(F.col("src").alias("page_id"), "pos", "href", "anchor")


@entry(rf"SELECT page_id, regexp_replace(regexp_replace(regexp_replace(lower(regexp_extract(c, '^([A-Za-z][A-Za-z0-9+.-]*://[^/?#]*)', 1)), '^(http://[^/]*):80$', '\1'), '^(https://[^/]*):443$', '\1') || regexp_replace(substr(c, length(regexp_extract(c, '^([A-Za-z][A-Za-z0-9+.-]*://[^/?#]*)', 1)) + 1), '/$', ''), ' ', ' ') AS canon, {oracle.host('url')} AS host FROM (SELECT page_id, url, {oracle.canonical('url')} AS c FROM pages)")
def canonical_urls(w: Workload) -> DataFrame:
    return w.table("pages").select("page_id", urls.canonical_url(F.col("url")).alias("canon"), urls.host_of(F.col("url")).alias("host"))


@entry("SELECT src AS page_id, pos, ctx AS context FROM ctx")
def link_contexts(w: Workload) -> DataFrame:
    from goodcrawl.functions.html import link_context

    return w.resolved().select(F.col("src").alias("page_id"), "pos", link_context(F.col("before"), F.col("after")).alias("context"))


@entry("SELECT dst, array_to_string(features, ' ') AS features, y, fold FROM ex")
def link_evidence(w: Workload) -> DataFrame:
    return w.examples().select("dst", F.array_join("features", " ").alias("features"), "y", "fold")


@entry("SELECT feature, df FROM voc")
def feature_vocabulary(w: Workload) -> DataFrame:
    return w.vocabulary().select("feature", "df")


def _ent(a: str, b: str) -> str:
    part = lambda x: f"CASE WHEN {x} > 0 THEN -({x})::DOUBLE / (({a}) + ({b})) * log2(({x})::DOUBLE / (({a}) + ({b}))) ELSE 0 END"
    return f"(CASE WHEN ({a}) + ({b}) > 0 THEN {part(a)} + {part(b)} ELSE 0 END)"


SPLIT = "SELECT feature, sum(y)::BIGINT AS p1, sum(1 - y)::BIGINT AS p0, (SELECT sum(y)::BIGINT FROM ex WHERE fold < 2) AS n1, (SELECT sum(1 - y)::BIGINT FROM ex WHERE fold < 2) AS n0 FROM exf JOIN voc USING (feature) WHERE fold < 2 GROUP BY feature"
GAIN = f"{_ent('n1', 'n0')} - (p1 + p0)::DOUBLE / (n1 + n0) * {_ent('p1', 'p0')} - (n1 + n0 - p1 - p0)::DOUBLE / (n1 + n0) * {_ent('n1 - p1', 'n0 - p0')}"


@entry(f"SELECT feature, p1, p0, n1, n0, round({GAIN}, 6) + 0.0 AS gain, round(CASE WHEN {_ent('p1 + p0', 'n1 + n0 - p1 - p0')} > 0 THEN ({GAIN}) / {_ent('p1 + p0', 'n1 + n0 - p1 - p0')} ELSE 0 END, 6) + 0.0 AS ratio FROM ({SPLIT})")
def root_split_gain(w: Workload) -> DataFrame:
    train = w.examples().where("fold < 2")
    per = train.select("y", F.explode("features").alias("feature")).join(F.broadcast(w.vocabulary().select("feature")), "feature")
    per = per.groupBy("feature").agg(F.sum("y").alias("p1"), F.sum(1 - F.col("y")).alias("p0"))
    n = train.agg(F.sum("y").alias("n1"), F.sum(1 - F.col("y")).alias("n0"))
    cells = [F.col(c) for c in ("p1", "p0", "n1", "n0")]
    return per.crossJoin(F.broadcast(n)).select("*", formulas.gain(*cells).alias("gain"), formulas.gain_ratio(*cells).alias("ratio")).withColumns(r6("gain", "ratio"))


@entry("SELECT feature, round((p1 + 1)::DOUBLE / (p1 + p0 + 2), 6) AS present, round((n1 - p1 + 1)::DOUBLE / (n1 + n0 - p1 - p0 + 2), 6) AS absent FROM (" + SPLIT + ")")
def leaf_confidence(w: Workload) -> DataFrame:
    rows = root_split_gain(w)
    conf = formulas.laplace_confidence
    p1, p0, n1, n0 = (F.col(c) for c in ("p1", "p0", "n1", "n0"))
    return rows.select("feature", conf(p1, p1 + p0).alias("present"), conf(n1 - p1, n1 + n0 - p1 - p0).alias("absent")).withColumns(r6("present", "absent"))


@entry()
def link_tree(w: Workload) -> DataFrame:
    return w.tree().frame(w.spark)


@entry()
def link_tree_pruned(w: Workload) -> DataFrame:
    return prune_pessimistic(w.tree()).frame(w.spark)


@entry()
def link_confidence(w: Workload) -> DataFrame:
    return w.masked().select("dst", "y", w.tree().leaf_of(F.col("mask")).alias("leaf"), w.tree().confidence(F.col("mask")).alias("confidence")).withColumns(r6("confidence"))


# --- learners


KNN = "SELECT a.vec_id, b.vec_id AS t, b.label, round(list_dot_product(a.v, b.v) / sqrt(list_dot_product(a.v, a.v) * list_dot_product(b.v, b.v)), 9) AS sim FROM e a, e b WHERE a.fold = 3 AND b.fold < 2"


@entry(f"WITH e AS (SELECT vec_id, label, embedding::DOUBLE[] AS v, {oracle.fold('vec_id')} AS fold FROM embeddings), s AS ({KNN}), nn AS (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY sim DESC, t) AS r FROM s), vt AS (SELECT vec_id, label, count(*) AS votes, min(r) AS first FROM nn WHERE r <= 5 GROUP BY ALL) SELECT vec_id, label AS predicted, votes FROM vt QUALIFY row_number() OVER (PARTITION BY vec_id ORDER BY votes DESC, first, label) = 1")
def knn_labels(w: Workload) -> DataFrame:
    rows = w.table("embeddings").withColumn("fold", text.fold(F.col("vec_id")))
    return learners.knn(rows.where("fold < 2"), rows.where("fold = 3"))


BAYES = "WITH per AS (SELECT feature, coalesce(sum(y), 0)::DOUBLE AS c1, coalesce(sum(1 - y), 0)::DOUBLE AS c0 FROM voc LEFT JOIN (SELECT * FROM exf WHERE fold < 2) USING (feature) GROUP BY feature), wt AS (SELECT feature, ln((c1 + 1) / ((SELECT sum(c1) FROM per) + (SELECT count(*) FROM voc))) - ln((c0 + 1) / ((SELECT sum(c0) FROM per) + (SELECT count(*) FROM voc))) AS wgt FROM per) "


@entry("SELECT ex.dst, round(coalesce(s, 0) + (SELECT ln((sum(y) + 1)::DOUBLE / (sum(1 - y) + 1)) FROM ex WHERE fold < 2), 6) AS logit FROM ex LEFT JOIN (SELECT dst, sum(wgt) AS s FROM exf JOIN (" + BAYES + "SELECT * FROM wt) USING (feature) GROUP BY dst) USING (dst) WHERE fold >= 2")
def bayes_scores(w: Workload) -> DataFrame:
    ex = w.examples()
    return learners.bayes_scores(ex.where("fold < 2"), ex.where("fold >= 2"), w.vocabulary()).withColumns(r6("logit"))


def _link_scores(w: Workload) -> DataFrame:
    """learner, dst, y, p: scores of the held-out targets by each learner, as positive (p > 0.5) or not. Each learner has all features."""
    ex, voc = w.numbered_examples(), w.all_features()
    train, test = ex.where("fold < 2"), ex.where("fold >= 2")
    truth = test.select("dst", "y")
    parts = []

    def add(name: str, scored: DataFrame) -> None:  # each is stored, so that no plan holds all learners
        parts.append(stored(scored.join(truth, "dst").select(F.lit(name).alias("learner"), "dst", "y", "p"), f"scores-{name}"))

    add("gain_ratio_tree", test.select("dst", fit_tree(train, voc).confidence(F.col("bits")).alias("p")))
    add("nearest_neighbours", learners.sparse_knn(train, test).withColumnRenamed("score", "p"))
    as_numbers = lambda rows: rows.select("dst", "y", F.col("bits").alias("features"))
    for model in ("multinomial", "bernoulli"):
        scored = learners.bayes_scores(as_numbers(train), as_numbers(test), voc.select(F.col("bit").alias("feature")), model=model)
        add(f"bayes_{model}", scored.select("dst", (1 / (1 + F.exp(-F.col("logit")))).alias("p")))
    weights, bias = learners.fit_perceptron(train, voc)
    add("perceptron", test.select("dst", (1 / (1 + F.exp(-learners.perceptron_margin(F.col("bits"), weights, bias)))).alias("p")))
    add("library_tree", learners.library_tree_scores(train, test, voc).withColumnRenamed("score", "p"))
    return together(parts)


@entry()
def learner_accuracy(w: Workload) -> DataFrame:
    rows = w.once("link-scores", lambda: _link_scores(w))
    out = rows.groupBy("learner").agg(F.count("*").alias("n"), F.avg(((F.col("p") > 0.5).cast("int") == F.col("y")).cast("int")).alias("accuracy"), F.avg("y").alias("share"))
    return out.withColumns(r6("accuracy", "share"))


@entry()
def anchor_quality_auc(w: Workload) -> DataFrame:
    truth = w.truth().where("quality IS NOT NULL").select(F.col("page_id").alias("dst"), (F.col("quality") * (1 - F.col("toxic"))).alias("good"))
    rows = w.masked().join(truth, "dst").select("dst", "fold", "mask", F.col("good").alias("y"))
    tree = learners.fit_anchor_quality(rows.where("fold < 2").select("mask", "y"), w.features())
    return learners.auc(rows.where("fold >= 2").select("y", tree.confidence(F.col("mask")).alias("score"))).withColumns(r6("auc"))


# --- rules, priorities


@entry(r"SELECT page_id FROM (SELECT page_id, keep, row_number() OVER (PARTITION BY page_id ORDER BY length(prefix) DESC, keep) AS r FROM (SELECT page_id, regexp_replace(lower(url), '^[a-z][a-z0-9+.-]*://', '') AS u FROM pages) JOIN (VALUES ('www.', 1), ('tiontion.example', 1), ('m.', 1), ('www.cheap', 0), ('m.t', 0)) v(prefix, keep) ON starts_with(u, prefix)) WHERE r = 1 AND keep = 1")
def url_rules_keep(w: Workload) -> DataFrame:
    return rules.url_rules(w.table("pages"), ["www.", "tiontion.example", "m."], ["www.cheap", "m.t"]).select("page_id")


@entry("SELECT dst_url, round(sum(score), 4) AS q_sum, count(*) AS m, round(avg(score), 4) AS q_mean FROM (SELECT DISTINCT src, dst_url FROM nav2) JOIN ps_qual ON src = page_id GROUP BY dst_url")
def source_quality(w: Workload) -> DataFrame:
    return priority.mean_source_quality(w.nav(), w.page_scores("quality")).select("dst_url", F.round("q_sum", 4).alias("q_sum"), "m", F.round("q_mean", 4).alias("q_mean"))


def _prioritised(w: Workload) -> DataFrame:
    q = priority.mean_source_quality(w.resolved(), w.page_scores("quality"), "dst")
    return w.masked().join(q, "dst").select("dst", w.tree().confidence(F.col("mask")).alias("conf"), "q_mean", "m")


@entry()
def url_priority(w: Workload) -> DataFrame:
    rows = _prioritised(w)
    return rows.select("dst", "conf", "q_mean", "m", priority.combined("product", F.col("conf"), F.col("q_mean")).alias("priority")).withColumns(r6("conf", "q_mean", "priority"))


@entry()
def priority_variants(w: Workload) -> DataFrame:
    rows = priority.with_rank_sum(_prioritised(w))
    modes = ("confidence", "quality_only", "product", "geometric", "min")
    return rows.select("dst", *[priority.combined(m, F.col("conf"), F.col("q_mean")).alias(m) for m in modes], "ranksum").withColumns(r6(*modes, "ranksum"))


@entry("SELECT dst_url, count(DISTINCT src) AS sources FROM nav2 WHERE dst_url NOT IN (SELECT regexp_replace(url, '/$', '') FROM pages) GROUP BY dst_url")
def unfetched_targets(w: Workload) -> DataFrame:
    stored_urls = w.table("pages").select(F.regexp_replace("url", "/$", "").alias("dst_url"))
    return w.nav().join(stored_urls, "dst_url", "left_anti").groupBy("dst_url").agg(F.count_distinct("src").alias("sources"))


# --- crawls


@entry("SELECT page_id, depth, step FROM fifo")
def bfs_levels(w: Workload) -> DataFrame:
    return w.fifo(20).select("page_id", F.col("round").alias("depth"), "step")


@entry("SELECT crawl, step, page_id, host FROM fifo JOIN ptext USING (page_id)")
def crawl_trace_fifo(w: Workload) -> DataFrame:
    return w.fifo(20).select("crawl", "step", "page_id", "host")


def _shown(trace: DataFrame) -> DataFrame:
    return trace.select("crawl", "step", "round", "page_id", "host", F.round("priority", 6).alias("priority"), "m", "parent")


@entry()
def crawl_trace_confidence(w: Workload) -> DataFrame:
    return _shown(w.crawl("confidence"))


@entry()
def crawl_trace_quality(w: Workload) -> DataFrame:
    return _shown(w.crawl("product", name="quality"))


@entry()
def crawl_trace_relevance_rf(w: Workload) -> DataFrame:
    """The extra crawl: the relevance query's scores in place of the quality query's; its evaluator is its predictor."""
    return _shown(w.crawl("product", source="relevance", name="relevance_rf"))


@entry()
def crawl_trace_site(w: Workload) -> DataFrame:
    return _shown(w.crawl("site"))


@entry()
def crawl_trace_random(w: Workload) -> DataFrame:
    return _shown(w.crawl("random"))


@entry()
def crawl_trace_quality_only(w: Workload) -> DataFrame:
    return _shown(w.crawl("quality_only"))


@entry()
def crawl_trace_geometric(w: Workload) -> DataFrame:
    return _shown(w.crawl("geometric"))


@entry()
def crawl_trace_min(w: Workload) -> DataFrame:
    return _shown(w.crawl("min"))


@entry()
def crawl_trace_ranksum(w: Workload) -> DataFrame:
    return _shown(w.crawl("ranksum"))


@entry()
def crawl_trace_site_sum(w: Workload) -> DataFrame:
    """Sites by the accumulated instead of the mean quality of their fetched pages."""
    return _shown(w.crawl("site_sum"))


@entry()
def crawl_summary(w: Workload) -> DataFrame:
    columns = ["crawl", "step", "round", "page_id", "host", "m"]
    rows = w.crawl("confidence").select(columns).unionByName(w.crawl("product", name="quality").select(columns))
    return crawl.crawl_summary(rows).withColumns(r6("mean_sources"))


@entry()
def replay_sequential(w: Workload) -> DataFrame:
    """The strictly sequential queue, one page at a time, for three policies."""
    pages = w.site_pages().select(F.col("page_id").alias("dst"))
    plans = [("replay_fifo", "fifo"), ("replay_confidence", "confidence"), ("replay_quality", "product")]
    return crawl.replay_exact(w.edges().join(pages, "dst", "left_semi"), w.page_scores("quality"), w.tree(), w.seeds(5), plans, w.page_count())


# --- measures along crawls


@entry("SELECT crawl, step, round(sum(label) OVER (ORDER BY step)::DOUBLE / step, 6) AS level FROM fj QUALIFY step % 5 = 0")
def harvest_curve_fifo(w: Workload) -> DataFrame:
    return measures.harvest_curve(w.fifo_judged(20), 5).withColumns(r6("level"))


@entry("SELECT crawl, step, round(avg(label) OVER (ORDER BY step ROWS 19 PRECEDING), 6) AS level FROM fj QUALIFY step % 5 = 0")
def harvest_window_fifo(w: Workload) -> DataFrame:
    return measures.harvest_curve(w.fifo_judged(20), 5, 20).withColumns(r6("level"))


@entry()
def harvest_curve_crawls(w: Workload) -> DataFrame:
    return measures.harvest_curve(w.three(0.1), 5).withColumns(r6("level"))


@entry()
def relevance_gain(w: Workload) -> DataFrame:
    return measures.relevance_gain(w.three(0.1)).withColumns(r6("ratio"))


TWO = f"SELECT page_id, coalesce((lang = 'de')::INT, 0) AS y, CASE WHEN ('0x' || substr(md5('rater' || page_id), 1, 8))::BIGINT % 11 = 0 THEN 1 - coalesce((lang = 'de')::INT, 0) ELSE coalesce((lang = 'de')::INT, 0) END AS z FROM truth"


def _two_raters(w: Workload) -> DataFrame:
    """page_id, rater, verdict: the topic truth, and one that differs at a fixed eleventh of pages."""
    y = F.coalesce((F.col("lang") == w.topic).cast("int"), F.lit(0))
    off = F.conv(F.substring(text.md5_order("rater", F.col("page_id")), 1, 8), 16, 10).cast("long") % 11 == 0
    both = w.truth().select("page_id", F.array(F.struct(F.lit(1).alias("rater"), y.alias("verdict")), F.struct(F.lit(2).alias("rater"), F.when(off, 1 - y).otherwise(y).alias("verdict"))).alias("v"))
    return both.select("page_id", F.explode("v").alias("v")).select("page_id", "v.rater", "v.verdict")


@entry(f"SELECT n, round(same, 6) AS agreement, round((same - (pa * pb + (1 - pa) * (1 - pb))) / nullif(1 - (pa * pb + (1 - pa) * (1 - pb)), 0), 6) AS kappa FROM (SELECT count(*) AS n, avg((y = z)::INT) AS same, avg(y) AS pa, avg(z) AS pb FROM ({TWO}))")
def assessor_agreement(w: Workload) -> DataFrame:
    return measures.agreement(_two_raters(w)).withColumns(r6("agreement", "kappa"))


SAMPLE = "SELECT page_id, label FROM (SELECT page_id, label, row_number() OVER (PARTITION BY label ORDER BY md5('sample' || page_id), page_id) AS r FROM plab) WHERE r <= CASE label WHEN 1 THEN 300 ELSE 120 END"


@entry(SAMPLE)
def stratified_sample(w: Workload) -> DataFrame:
    return measures.stratified_sample(w.labels(), {1: 300, 0: 120})


@entry(
    f"SELECT tp, fp, fn, tn, round((tp + tn)::DOUBLE / nullif(tp + fp + fn + tn, 0), 6) AS accuracy, round(tp::DOUBLE / nullif(tp + fp, 0), 6) AS success_relevant, round(tn::DOUBLE / nullif(tn + fn, 0), 6) AS success_irrelevant, round(tp::DOUBLE / nullif(tp + fn, 0), 6) AS recall_relevant, round(tn::DOUBLE / nullif(tn + fp, 0), 6) AS recall_irrelevant FROM (SELECT count(*) FILTER (label = 1 AND y = 1) AS tp, count(*) FILTER (label = 1 AND y = 0) AS fp, count(*) FILTER (label = 0 AND y = 1) AS fn, count(*) FILTER (label = 0 AND y = 0) AS tn FROM ({SAMPLE}) JOIN ({TWO}) USING (page_id))"
)
def rf_validation(w: Workload) -> DataFrame:
    truth = _two_raters(w).where("rater = 1").select("page_id", F.col("verdict").alias("truth"))
    out = measures.confusion(measures.stratified_sample(w.labels(), {1: 300, 0: 120}).join(truth, "page_id"))
    return out.withColumns(r6("accuracy", "success_relevant", "success_irrelevant", "recall_relevant", "recall_irrelevant"))


@entry("SELECT host, count(*) AS pages FROM fj_few GROUP BY host HAVING count(*) >= 6")
def judged_sites(w: Workload) -> DataFrame:
    return measures.judged_sites(w.fifo_judged())


@entry("SELECT site, round(score, 6) AS score, round(centred, 6) AS centred FROM cen")
def centred_ratings(w: Workload) -> DataFrame:
    return judgments.centre_ratings(w.ratings()).withColumns(r6("score", "centred"))


@entry("SELECT site, round(score, 6) AS score, class FROM cls")
def site_classes(w: Workload) -> DataFrame:
    return w.classes().withColumns(r6("score"))


@entry("SELECT 'all' AS pages, count(quality) AS judged, round(coalesce(sum(quality), 0), 6) + 0.0 AS total FROM fj_few UNION ALL SELECT 'relevant', count(quality), round(coalesce(sum(quality), 0), 6) + 0.0 FROM fj_few WHERE label = 1")
def quality_total(w: Workload) -> DataFrame:
    one = lambda only, name: measures.quality_total(w.fifo_judged(), only).select(F.lit(name).alias("pages"), "judged", "total").withColumns(r6("total"))
    return one(False, "all").unionByName(one(True, "relevant"))


@entry("SELECT crawl, step, round(sum(coalesce(quality, 0)) OVER (ORDER BY step), 6) + 0.0 AS total FROM fj_few QUALIFY step % 5 = 0")
def quality_curve_all(w: Workload) -> DataFrame:
    return measures.quality_curve(w.fifo_judged(), 5).withColumns(r6("total"))


@entry("SELECT crawl, step, round(sum(CASE WHEN label = 1 THEN coalesce(quality, 0) ELSE 0 END) OVER (ORDER BY step), 6) + 0.0 AS total FROM fj_few QUALIFY step % 5 = 0")
def quality_curve_relevant(w: Workload) -> DataFrame:
    return measures.quality_curve(w.fifo_judged(), 5, True).withColumns(r6("total"))


@entry("SELECT crawl, step, sum((class IS NOT DISTINCT FROM 'AAQ' AND label = 1)::INT) OVER (ORDER BY step)::BIGINT AS pages FROM fj_few LEFT JOIN cls ON host = site QUALIFY step % 5 = 0")
def aaq_relevant_curve(w: Workload) -> DataFrame:
    return measures.class_curve(w.fifo_judged(), w.classes(), "AAQ", True, 5)


@entry("SELECT crawl, step, sum((class IS NOT DISTINCT FROM 'BAQ')::INT) OVER (ORDER BY step)::BIGINT AS pages FROM fj_few LEFT JOIN cls ON host = site QUALIFY step % 5 = 0")
def baq_curve(w: Workload) -> DataFrame:
    return measures.class_curve(w.fifo_judged(), w.classes(), "BAQ", False, 5)


@entry("SELECT crawl, coalesce(class, 'all') AS class, pages, relevant, round(pages::DOUBLE / max(pages) OVER (PARTITION BY crawl), 6) AS share FROM (SELECT crawl, class, count(*) AS pages, sum(label)::BIGINT AS relevant FROM (SELECT crawl, label, coalesce(class, 'unjudged') AS class FROM fj_few LEFT JOIN cls ON host = site) GROUP BY ROLLUP (crawl, class) HAVING crawl IS NOT NULL)")
def class_mix(w: Workload) -> DataFrame:
    return measures.class_mix(w.fifo_judged(), w.classes()).withColumns(r6("share"))


@entry()
def class_mix_crawls(w: Workload) -> DataFrame:
    return measures.class_mix(w.three(), w.classes()).withColumns(r6("share"))


@entry()
def quality_curve_crawls(w: Workload) -> DataFrame:
    return measures.quality_curve(w.three(), 10).withColumns(r6("total"))


@entry()
def quality_curve_relevant_crawls(w: Workload) -> DataFrame:
    return measures.quality_curve(w.three(), 10, True).withColumns(r6("total"))


@entry()
def aaq_relevant_curve_crawls(w: Workload) -> DataFrame:
    return measures.class_curve(w.three(), w.classes(), "AAQ", True, 10)


@entry()
def baq_curve_crawls(w: Workload) -> DataFrame:
    return measures.class_curve(w.three(), w.classes(), "BAQ", False, 10)


@entry("SELECT src, dst, pos FROM dle")
def document_links(w: Workload) -> DataFrame:
    return w.doc_links().select("src", "dst", "pos")


@entry()
def harvest_curve_documents(w: Workload) -> DataFrame:
    """The three crawls over documents linked by rare words, a tenth of all."""
    return measures.harvest_curve(w.doc_crawls(), 10).withColumns(r6("level"))


@entry()
def quality_curve_documents(w: Workload) -> DataFrame:
    return measures.quality_curve(w.doc_crawls(), 10).withColumns(r6("total"))


@entry("SELECT page_id, step FROM fifo_docs, (SELECT greatest(10, floor(count(*) * 0.1)) AS n FROM documents) WHERE step <= n")
def crawl_trace_fifo_documents(w: Workload) -> DataFrame:
    return w.doc_fifo().select("page_id", "step")


@entry()
def quality_gain(w: Workload) -> DataFrame:
    return measures.quality_gain(measures.quality_total(w.three()), "confidence").withColumns(r6("total", "ratio"))


@entry("SELECT 'fifo' AS crawl, round(a, 6) + 0.0 AS all_pages, round(b, 6) + 0.0 AS relevant_pages, round(b - a, 6) + 0.0 AS effect FROM (SELECT coalesce(sum(quality), 0) AS a, coalesce(sum(quality) FILTER (label = 1), 0) AS b FROM fj_few)")
def filter_effect(w: Workload) -> DataFrame:
    return measures.filter_effect(w.fifo_judged()).withColumns(r6("all_pages", "relevant_pages", "effect"))


@entry("SELECT 'fifo' AS crawl, count(*) AS pages, sum(octet_length(html::BLOB))::BIGINT AS bytes, (SELECT count(DISTINCT host) FROM fj_few WHERE host IN (SELECT host FROM fj_few GROUP BY host HAVING count(*) >= 6)) * 4.0::DOUBLE AS hours FROM fj_few JOIN (SELECT page_id, encode(html) AS html FROM pages) USING (page_id)")
def crawl_cost(w: Workload) -> DataFrame:
    return measures.crawl_cost(w.fifo_judged(), w.table("pages"), measures.judged_sites(w.fifo_judged()))


@entry("SELECT class, count(*) AS sites, round(avg(pages), 6) AS mean_pages FROM (SELECT class, site, row_number() OVER (PARTITION BY class ORDER BY md5(site), site) AS r FROM cls WHERE class IN ('AAQ', 'BAQ')) JOIN (SELECT host, count(*) AS pages FROM truth GROUP BY host) ON site = host WHERE r <= 10 GROUP BY class")
def site_size_by_class(w: Workload) -> DataFrame:
    return measures.site_sizes(w.truth(), w.classes()).withColumns(r6("mean_pages"))


@entry("SELECT coalesce(class, 'unjudged') AS class, count(*) AS seeds FROM seed LEFT JOIN cls ON host = site GROUP BY ALL")
def seed_classes(w: Workload) -> DataFrame:
    return measures.seed_classes(w.seeds().join(w.site_pages(), "page_id"), w.classes())


@entry()
def crawl_overlap(w: Workload) -> DataFrame:
    return measures.crawl_overlap(w.three()).withColumns(r6("jaccard"))


# --- locality


@entry("SELECT src_site, dst_site FROM slk")
def site_links(w: Workload) -> DataFrame:
    s = w.site_pages()
    rows = w.resolved().join(s.select(F.col("page_id").alias("src"), F.col("host").alias("src_site")), "src").join(s.select(F.col("page_id").alias("dst"), F.col("host").alias("dst_site")), "dst")
    return locality.site_links(rows)


def _matrix_sql(pairs: str, cls: str) -> str:
    count = lambda c: f"coalesce(sum((s.class = '{c}')::INT), 0)"
    return f"SELECT class AS target_class, count(*) AS sites, round(avg(a), 6) AS from_aaq, round(avg(q), 6) AS from_aq, round(avg(b), 6) AS from_baq FROM (SELECT t.site, t.class, {count('AAQ')} AS a, {count('AQ')} AS q, {count('BAQ')} AS b FROM {cls} t LEFT JOIN {pairs} p ON p.dst_site = t.site LEFT JOIN {cls} s ON p.src_site = s.site GROUP BY ALL) GROUP BY class"


def _matrix(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    return locality.locality_matrix(pairs, classes).withColumns(r6("from_aaq", "from_aq", "from_baq"))


@entry(_matrix_sql("slk", "cls"))
def locality_matrix_pages(w: Workload) -> DataFrame:
    return _matrix(site_links(w), w.classes())


def _doc_classes(w: Workload) -> DataFrame:
    rows = w.table("documents").select("doc_id", "source").join(w.table("labels"), "doc_id", "left")
    return judgments.site_classes(judgments.site_ratings(rows, 6, "source"))


@entry(_matrix_sql("dp", "dc"))
def locality_matrix_documents(w: Workload) -> DataFrame:
    d = w.table("documents").select("doc_id", "source")
    rows = w.rare_links().join(d.select(F.col("doc_id").alias("src"), F.col("source").alias("src_site")), "src").join(d.select(F.col("doc_id").alias("dst"), F.col("source").alias("dst_site")), "dst")
    return _matrix(locality.site_links(rows), _doc_classes(w))


@entry(f"WITH sp AS (SELECT DISTINCT a.l_suppkey AS src_site, b.l_suppkey AS dst_site FROM lineitem a JOIN lineitem b USING (l_orderkey) WHERE a.l_linenumber < b.l_linenumber AND a.l_suppkey != b.l_suppkey), sr AS (SELECT s_suppkey AS site, (s_acctbal - min(s_acctbal) OVER ()) / (max(s_acctbal) OVER () - min(s_acctbal) OVER ()) * 20 AS score FROM supplier), sc AS ({oracle.CLASSED} sr) " + _matrix_sql("sp", "sc"))
def locality_matrix_suppliers(w: Workload) -> DataFrame:
    pairs = linkgraph.coorder_links(w.table("lineitem")).select(F.col("src").alias("src_site"), F.col("dst").alias("dst_site"))
    return _matrix(locality.site_links(pairs), judgments.site_classes(judgments.supplier_ratings(w.table("supplier"))))


@entry("SELECT class, count(*) AS sites, round(avg(o), 6) AS mean_out, round(avg(i), 6) AS mean_in, round(avg(j), 6) AS mean_out_judged FROM (SELECT class, (SELECT count(*) FROM slk WHERE src_site = c.site) AS o, (SELECT count(*) FROM slk WHERE dst_site = c.site) AS i, (SELECT count(*) FROM slk JOIN cls t ON dst_site = t.site WHERE src_site = c.site) AS j FROM cls c) GROUP BY class")
def site_degree(w: Workload) -> DataFrame:
    return locality.site_degree(site_links(w), w.classes()).withColumns(r6("mean_out", "mean_in", "mean_out_judged"))


@entry("SELECT s.class AS src_class, count(*) AS links, round(avg((t.class = 'AAQ')::INT), 6) AS to_best FROM slk JOIN cls s ON src_site = s.site JOIN cls t ON dst_site = t.site GROUP BY ALL")
def locality_share(w: Workload) -> DataFrame:
    return locality.locality_share(site_links(w), w.classes()).withColumns(r6("to_best"))


@entry("SELECT a.quality AS src_quality, count(*) AS links, round(avg(b.quality), 6) AS dst_good FROM rl JOIN labels a ON src = a.doc_id JOIN labels b ON dst = b.doc_id GROUP BY ALL")
def page_locality(w: Workload) -> DataFrame:
    return locality.page_locality(w.rare_links(), w.table("labels")).withColumns(r6("dst_good"))


# --- post-filtering


SWEEP = "SELECT 'fifo' AS crawl, i * 2.0::DOUBLE AS theta, count(*) FILTER (ok) AS kept, count(quality) FILTER (ok) AS judged, coalesce(sum(quality) FILTER (ok), 0) AS total FROM (SELECT i, quality, floor(round(score / 2.0, 9)) >= i AS ok FROM fj_few, (SELECT unnest(range(0, 21)) AS i)) GROUP BY i"


def _sweep(trace: DataFrame) -> DataFrame:
    return postfilter.filter_sweep(trace, 20, 0.0, 40.0)


@entry(f"SELECT crawl, theta, kept, judged, round(total, 6) + 0.0 AS total FROM ({SWEEP})")
def filter_sweep(w: Workload) -> DataFrame:
    return _sweep(w.fifo_judged()).withColumns(r6("total"))


@entry()
def filter_sweep_crawls(w: Workload) -> DataFrame:
    return _sweep(w.three()).withColumns(r6("total"))


@entry()
def filter_sweep_by_relevance(w: Workload) -> DataFrame:
    rows = w.three().drop("score").join(w.page_scores("relevance"), "page_id")
    return _sweep(rows).withColumns(r6("total"))


@entry(f"SELECT crawl, theta, round(total, 6) + 0.0 AS total FROM ({SWEEP}) QUALIFY row_number() OVER (ORDER BY round(total, 6) DESC, theta) = 1")
def best_threshold(w: Workload) -> DataFrame:
    return postfilter.best_threshold(_sweep(w.fifo_judged())).withColumns(r6("total"))


PREFIX = "SELECT crawl || size AS crawl, page_id, quality, score FROM fj_few JOIN (SELECT (count(*) * k + 9) // 10 AS size FROM pages, (VALUES " + ", ".join(f"({k})" for k in TENTHS) + ") v(k) GROUP BY k) ON step <= size"
EQUAL = f"SELECT crawl, count(quality) AS judged, count(*) - count(quality) AS unjudged, sum(quality) AS total, min(score) AS theta FROM (SELECT *, max(CASE WHEN quality IS NOT NULL THEN r END) OVER (PARTITION BY crawl) AS last FROM (SELECT *, row_number() OVER (PARTITION BY crawl ORDER BY score DESC, page_id) AS r, count(quality) OVER (PARTITION BY crawl ORDER BY score DESC, page_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM ({PREFIX})) WHERE before < (SELECT count(quality) FROM fj_few, ({FIRST}) WHERE step <= n)) WHERE r <= last GROUP BY crawl"


def _equal(w: Workload, judged: int) -> DataFrame:
    """The growing first-in-first-out crawls, each filtered so that as many judged pages stay."""
    return postfilter.filter_to_judged_count(postfilter.prefixes(w.fifo_judged(), [_share(w, k) for k in TENTHS]), judged)


@entry(f"SELECT crawl, judged, unjudged, round(total, 6) + 0.0 AS total, round(theta, 6) AS theta FROM ({EQUAL})")
def postfilter_equal_judged(w: Workload) -> DataFrame:
    """As many judged pages as the smallest of the crawls has."""
    judged = w.fifo_judged().where(F.col("step") <= _share(w, TENTHS[0])).agg(F.count("quality")).first()[0]
    return _equal(w, judged).withColumns(r6("total", "theta"))


@entry()
def crossover(w: Workload) -> DataFrame:
    """As many judged pages as the unfiltered quality crawl has, and whether the filtered crawls pass its total."""
    row = measures.quality_total(w.three()).where("crawl = 'quality'").first()
    return postfilter.crossover(_equal(w, row.judged if row else 0), float(row.total) if row else 0.0).withColumns(r6("total", "theta"))


# --- joins, windows, time


@entry("SELECT source, lang, count(*) AS docs, sum(quality)::BIGINT AS good, sum(toxic)::BIGINT AS toxic, grouping(source, lang) AS level FROM documents JOIN labels USING (doc_id) GROUP BY CUBE (source, lang)")
def label_mix_cube(w: Workload) -> DataFrame:
    rows = w.table("documents").select("doc_id", "source", "lang").join(w.table("labels"), "doc_id")
    return rows.cube("source", "lang").agg(F.count("*").alias("docs"), F.sum("quality").alias("good"), F.sum("toxic").alias("toxic"), F.grouping_id("source", "lang").alias("level"))


@entry("SELECT event_id, user_id, round(epoch(ts) - epoch(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)), 3) AS gap FROM events")
def event_gap(w: Workload) -> DataFrame:
    at = F.unix_micros(F.col("ts").cast("timestamp")) / 1e6
    before = F.lag(at).over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return w.table("events").select("event_id", "user_id", F.round(at - before, 3).alias("gap"))


@entry("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW), 4) AS hour_sum FROM events")
def rolling_value_1h(w: Workload) -> DataFrame:
    frame = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return w.table("events").select("event_id", F.round(F.sum("value").over(frame), 4).alias("hour_sum"))


@entry("SELECT event_id, user_id, (SELECT arg_max(value, (p.ts, p.event_id)) FROM events p WHERE p.user_id = c.user_id AND p.event_type = 'view' AND p.ts <= c.ts) AS last_view FROM events c WHERE event_type = 'purchase'")
def asof_event_quality(w: Workload) -> DataFrame:
    """The value of each buyer's latest view at the time: one sorted pass over both kinds instead of a range join."""
    rows = w.table("events").where("event_type IN ('view', 'purchase')")
    seen = F.when(F.col("event_type") == "view", F.struct("value"))
    order = Window.partitionBy("user_id").orderBy(F.col("ts"), (F.col("event_type") != "view").cast("int"), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("v", F.last(seen, True).over(order)).where("event_type = 'purchase'").select("event_id", "user_id", F.col("v.value").alias("last_view"))


@entry("SELECT o_orderpriority, l_returnflag, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderdate >= TIMESTAMP '1995-01-01' GROUP BY ALL")
def lineitem_orders_join(w: Workload) -> DataFrame:
    o = w.table("orders").where("o_orderdate >= TIMESTAMP_NTZ '1995-01-01 00:00:00'").select(F.col("o_orderkey").alias("l_orderkey"), "o_orderpriority")
    rows = w.table("lineitem").select("l_orderkey", "l_returnflag", "l_extendedprice", "l_discount").join(o, "l_orderkey")
    return rows.groupBy("o_orderpriority", "l_returnflag").agg(F.count("*").alias("n"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@entry("SELECT strftime(time_bucket(INTERVAL '1 hour', ts), '%Y-%m-%d %H:%M:%S') AS hour, count(*) AS n, round(avg(value), 6) AS mean_value, sum((event_type = 'purchase')::INT)::BIGINT AS hits FROM events GROUP BY ALL")
def event_windows(w: Workload) -> DataFrame:
    from goodcrawl.streaming import live

    return live.harvest_by_hour(live.crawl_log(w.table("events"))).withColumns(r6("mean_value"))


@entry("WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k")
def event_sessions(w: Workload) -> DataFrame:
    from goodcrawl.streaming import live

    return live.site_sessions(live.crawl_log(w.table("events")))


@entry(f"SELECT page_id FROM fifo, ({FIRST}) WHERE step <= n EXCEPT SELECT page_id FROM fifo_few, ({FIRST}) WHERE step <= n")
def crawl_difference(w: Workload) -> DataFrame:
    """Pages that the crawl from many seeds has among its first two fifths of all pages and the one from few seeds hasn't."""
    n = _share(w, 4)
    first = lambda k: w.fifo(k).where(F.col("step") <= n).select("page_id")
    return first(20).subtract(first(5))


@entry(f"SELECT page_id FROM fifo, ({FIRST}) WHERE step <= n INTERSECT SELECT page_id FROM fifo_few, ({FIRST}) WHERE step <= n")
def crawl_intersection(w: Workload) -> DataFrame:
    n = _share(w, 4)
    first = lambda k: w.fifo(k).where(F.col("step") <= n).select("page_id")
    return first(20).intersect(first(5))


@entry("SELECT r_name, n_name, count(*) AS sites, round(avg(score), 6) AS score FROM (SELECT s_nationkey, (s_acctbal - min(s_acctbal) OVER ()) / (max(s_acctbal) OVER () - min(s_acctbal) OVER ()) * 20 AS score FROM supplier) JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rating_rollup(w: Workload) -> DataFrame:
    """Site ratings up the hierarchy of nations and regions."""
    rated = judgments.supplier_ratings(w.table("supplier")).join(w.table("supplier").select(F.col("s_suppkey").alias("site"), F.col("s_nationkey").alias("n_nationkey")), "site")
    rows = rated.join(F.broadcast(w.table("nation")), "n_nationkey").join(F.broadcast(w.table("region").withColumnRenamed("r_regionkey", "n_regionkey")), "n_regionkey")
    return rows.rollup("r_name", "n_name").agg(F.count("*").alias("sites"), F.round(F.avg("score"), 6).alias("score"))


@entry("SELECT event_type, user_id % 10 AS bucket, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY GROUPING SETS ((event_type), (user_id % 10), ())")
def outcome_grouping_sets(w: Workload) -> DataFrame:
    w.table("events").select("event_type", (F.col("user_id") % 10).alias("bucket"), "value").createOrReplaceTempView("goodcrawl_outcomes")
    return w.spark.sql("SELECT event_type, bucket, count(*) AS n, round(sum(value), 4) AS total FROM goodcrawl_outcomes GROUP BY GROUPING SETS ((event_type), (bucket), ())")


@entry("SELECT source, doc_id, n_chars, r FROM (SELECT source, doc_id, n_chars, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS r FROM documents) WHERE r <= 3")
def longest_per_source(w: Workload) -> DataFrame:
    order = Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")
    return w.table("documents").select("source", "doc_id", "n_chars").withColumn("r", F.row_number().over(order)).where("r <= 3")


@entry("SELECT p.event_id, count(*) AS views FROM events p JOIN events v ON p.user_id = v.user_id AND v.ts <= p.ts AND v.ts > p.ts - INTERVAL '1 hour' WHERE p.event_type = 'purchase' AND v.event_type = 'view' GROUP BY p.event_id")
def views_before_purchase(w: Workload) -> DataFrame:
    """Views of the hour before each purchase by the same user: an equality join with a bounded difference of times."""
    e = w.table("events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    p, v = e.where("event_type = 'purchase'"), e.where("event_type = 'view'").select("user_id", F.col("at").alias("seen"))
    return p.join(v, "user_id").where("seen <= at AND seen > at - 3600000000").groupBy("event_id").agg(F.count("*").alias("views"))


@entry("SELECT site, floor(score / 2)::BIGINT AS band, low, high FROM rate JOIN (SELECT i * 2.0 AS low, i * 2.0 + 2.0 AS high FROM (SELECT unnest(range(0, 11)) AS i)) ON score >= low AND score < high")
def rating_bands(w: Workload) -> DataFrame:
    """Sites in bands of two points: the band's number is the join key, so the range needs no nested loop."""
    bands = w.spark.range(11).select(F.col("id").alias("band"), (F.col("id") * 2.0).cast("double").alias("low"), (F.col("id") * 2.0 + 2.0).cast("double").alias("high"))
    rows = w.ratings().withColumn("band", F.floor(F.col("score") / 2))
    return rows.join(F.broadcast(bands), "band").where("score >= low AND score < high").select("site", "band", F.col("low"), F.col("high"))


@entry()
def collection_sketches(w: Workload) -> DataFrame:
    """Distinct words and length percentiles by sketches, beside the exact ones."""
    docs = w.table("documents").select("doc_id", "text")
    n = docs.select(F.explode_outer(text.words(F.col("text"))).alias("t")).agg(F.approx_count_distinct("t", 0.02).alias("words_about"), F.count_distinct("t").alias("words"))
    size = F.length(F.coalesce("text", F.lit("")))
    return n.crossJoin(docs.agg(F.percentile_approx(size, 0.5, 1000).alias("median_about"), F.percentile(size, 0.5).alias("median")))


# --- built-in functions on the given tables


@entry("SELECT k, n, mean_value, '{\"k\":' || k || ',\"n\":' || n || '}' AS packed FROM (SELECT json_extract(props, '$.k')::INT AS k, count(*) AS n, round(avg(value), 6) AS mean_value FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY ALL)")
def event_props(w: Workload) -> DataFrame:
    """Events by a number in their JSON: read by a declared schema, filtered by path, written back."""
    e = w.table("events").where(F.get_json_object("props", "$.k").isNotNull()).select(F.from_json("props", "k INT").alias("p"), "value")
    rows = e.groupBy(F.col("p.k").alias("k")).agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean_value"))
    return rows.select("k", "n", "mean_value", F.to_json(F.struct("k", "n")).alias("packed"))


# Fixed text: the same in both engines.
ABOVE = "SELECT c_custkey, c_nationkey, round(c_acctbal - (SELECT avg(i.c_acctbal) FROM {p}customer i WHERE i.c_nationkey = o.c_nationkey), 4) AS above FROM {p}customer o WHERE c_acctbal > (SELECT avg(i.c_acctbal) FROM {p}customer i WHERE i.c_nationkey = o.c_nationkey) AND EXISTS (SELECT 1 FROM {p}orders WHERE o_custkey = c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM {p}orders)) AND NOT EXISTS (SELECT 1 FROM {p}orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')"
HOPS = "WITH RECURSIVE hop(page_id, hops) AS (SELECT page_id, 0 FROM {seed} UNION ALL SELECT dst, hops + 1 FROM hop JOIN {links} ON src = page_id WHERE hops < 2) SELECT page_id, min(hops) AS hops FROM hop GROUP BY page_id"


@entry(ABOVE.format(p=""))
def customers_above_mean(w: Workload) -> DataFrame:
    """Correlated scalar subquery, EXISTS and NOT EXISTS in SQL; the optimizer makes joins of them."""
    for name in ("customer", "orders"):
        w.table(name).createOrReplaceTempView("goodcrawl_" + name)
    return w.spark.sql(ABOVE.format(p="goodcrawl_"))


@entry("SELECT * FROM (" + HOPS.format(seed="seed_few", links="res") + ")")
def pages_within_two_hops(w: Workload) -> DataFrame:
    """A recursive query in SQL; its paths aren't made distinct on the way, so deep crawls belong to ``bfs_levels``."""
    w.seeds(5).createOrReplaceTempView("goodcrawl_seeds")
    w.resolved().select("src", "dst").createOrReplaceTempView("goodcrawl_links")
    return w.spark.sql(HOPS.format(seed="goodcrawl_seeds", links="goodcrawl_links"))


@entry("SELECT o_orderkey, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS kind, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS place, ntile(3) OVER o AS third, round(cume_dist() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority), 6) AS upto, first_value(o_orderkey) OVER o AS first_key, lead(o_orderkey) OVER o AS next_key, nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_key FROM orders WINDOW o AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)")
def order_places(w: Workload) -> DataFrame:
    """Ranking and offset functions over each customer's orders."""
    kind, size = (Window.partitionBy("o_custkey").orderBy(*c) for c in (["o_orderpriority"], ["o_totalprice", "o_orderkey"]))
    whole = size.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return w.table("orders").select("o_orderkey", F.dense_rank().over(kind).alias("kind"), F.rank().over(kind).alias("place"), F.ntile(3).over(size).alias("third"), F.round(F.cume_dist().over(kind), 6).alias("upto"), F.first("o_orderkey").over(size).alias("first_key"), F.lead("o_orderkey").over(size).alias("next_key"), F.nth_value("o_orderkey", 2).over(whole).alias("second_key"))


@entry("SELECT event_type, arg_min(event_id, (value, event_id)) AS least, arg_max(event_id, (value, event_id)) AS most, bool_or(value > 100) AS any_large, bool_and(value > 0) AS all_positive, round(corr(value, user_id), 6) + 0.0 AS value_user, round(stddev_samp(value), 6) AS spread, round(var_pop(value), 4) AS variance FROM events GROUP BY event_type")
def outcome_statistics(w: Workload) -> DataFrame:
    value = F.col("value")
    by = F.struct("value", "event_id")
    return w.table("events").groupBy("event_type").agg(F.min_by("event_id", by).alias("least"), F.max_by("event_id", by).alias("most"), F.bool_or(value > 100).alias("any_large"), F.bool_and(value > 0).alias("all_positive"), (F.round(F.corr("value", "user_id"), 6) + 0.0).alias("value_user"), F.round(F.stddev_samp("value"), 6).alias("spread"), F.round(F.var_pop("value"), 4).alias("variance"))


@entry()
def distinct_users_sketch(w: Workload) -> DataFrame:
    """Distinct users of each outcome by sketches, and of all by their union, beside the exact numbers."""
    e = w.table("events")
    per = e.groupBy("event_type").agg(F.hll_sketch_agg("user_id", 14).alias("s"), F.count_distinct("user_id").alias("users"))
    total = per.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("about")).crossJoin(e.agg(F.count_distinct("user_id").alias("users")))
    return per.select("event_type", F.hll_sketch_estimate("s").alias("about"), "users").unionByName(total.select(F.lit("all").alias("event_type"), "about", "users"))


@entry("SELECT user_id FROM (SELECT user_id FROM events WHERE event_type = 'view' EXCEPT ALL SELECT user_id FROM events WHERE event_type = 'click')")
def views_beyond_clicks(w: Workload) -> DataFrame:
    """A row for each view that a user has beyond their clicks: difference of bags."""
    of = lambda t: w.table("events").where(F.col("event_type") == t).select("user_id")
    return of("view").exceptAll(of("click"))


@entry("SELECT user_id FROM (SELECT user_id FROM events WHERE event_type = 'view' INTERSECT ALL SELECT user_id FROM events WHERE event_type = 'click')")
def views_with_clicks(w: Workload) -> DataFrame:
    of = lambda t: w.table("events").where(F.col("event_type") == t).select("user_id")
    return of("view").intersectAll(of("click"))


@entry(r"SELECT page_id, regexp_extract(url, '^([a-z]+):', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path, nullif(regexp_extract(url, '[?&]page=([^&#]*)', 1), '') AS page, split_part(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1), '.', 1) AS label FROM pages")
def url_parts(w: Workload) -> DataFrame:
    part = lambda name, *more: F.try_parse_url(F.col("url"), F.lit(name), *[F.lit(m) for m in more])
    return w.table("pages").select("page_id", F.lower(part("PROTOCOL")).alias("scheme"), part("HOST").alias("host"), part("PATH").alias("path"), part("QUERY", "page").alias("page"), F.substring_index(part("HOST"), ".", 1).alias("label"))


@entry("SELECT user_id, count(*) FILTER (event_type = 'view') AS views, count(DISTINCT event_type) AS kinds, string_agg(DISTINCT event_type, ' ' ORDER BY event_type) AS names, round(count(*) FILTER (event_type = 'view') / count(*)::DOUBLE, 6) AS share FROM events GROUP BY user_id")
def outcome_map(w: Workload) -> DataFrame:
    """Each user's outcomes as a map from kind to number."""
    per = w.table("events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"), F.sum("n").alias("n"))
    views = F.coalesce(F.try_element_at("m", F.lit("view")), F.lit(0).cast("long"))
    return maps.select("user_id", views.alias("views"), F.size("m").cast("long").alias("kinds"), F.array_join(F.sort_array(F.map_keys("m")), " ").alias("names"), F.round(views / F.col("n"), 6).alias("share"))


@entry("SELECT user_id AS site, count(*) AS n_late FROM (SELECT user_id, ts, max(ts) OVER (PARTITION BY user_id ORDER BY md5('late' || event_id) ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM events) WHERE ts < seen - INTERVAL '1 hour' GROUP BY user_id")
def late_events(w: Workload) -> DataFrame:
    """Late rows of each site, were the log to arrive in a fixed random order."""
    from goodcrawl.streaming import live

    return live.late_of(live.crawl_log(w.table("events")), 3600, text.md5_order("late", F.col("event_id")))


@entry("SELECT count(DISTINCT term) AS words, (SELECT quantile_cont(length(coalesce(text, '')), 0.5) FROM documents) AS median FROM (SELECT unnest(w) AS term FROM docw)")
def collection_exact(w: Workload) -> DataFrame:
    return collection_sketches(w).select("words", "median")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    def bind(f: Callable[[Workload], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
        return lambda spark, sf_dir: f(Workload(spark, sf_dir))

    return {name: bind(f) for name, f in QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: oracle.query(sql) for name, sql in SQL.items()}

