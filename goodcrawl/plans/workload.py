"""The experiments on the given tables: queries, link graph, link tree, crawls and ratings, each made once a session.

Steps that several experiments share are stored under the session's shared folder; a step is identified by the data
folder it came from.
"""

from __future__ import annotations

from collections import defaultdict
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from threading import RLock

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from goodcrawl.functions.html import visible_text
from goodcrawl.functions.text import fold
from goodcrawl.functions.urls import host_of
from goodcrawl.operators import bm25, judgments, linkfeat, linkgraph, terms
from goodcrawl.operators.gaintree import Tree, fit_tree
from goodcrawl.plans.crawl import CrawlPlan, bfs_levels, prepared_edges, run_rounds, seed_pages
from goodcrawl.sources.tables import load, stored

# Treatments taken as good for the topic; single words and phrases.
CURATED = ("nicht", "sich", "ist", "der die das", "einen auch", "werden")
SEEDS, FEW_SEEDS = 20, 5
FRACTION = 0.25

_made: dict[tuple, object] = {}
_making: defaultdict[tuple, RLock] = defaultdict(RLock)  # a step that one thread makes is waited for by others


def side_by_side(spark: SparkSession, *makes) -> list:
    """Results of independent steps made at the same time: their rounds are short jobs that wait for the driver more than for cores."""
    with ThreadPoolExecutor(len(makes)) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(spark)(m)) for m in makes]]


@dataclass
class Workload:
    spark: SparkSession
    sf_dir: str
    topic: str = judgments.TOPIC

    def once(self, name: str, make):
        key = (self.spark.sparkContext.applicationId, self.sf_dir, self.topic, name)
        with _making[key]:
            if key not in _made:
                value = make()
                _made[key] = stored(value, name) if isinstance(value, DataFrame) else value
            return _made[key]

    def has(self, name: str) -> bool:
        return (self.spark.sparkContext.applicationId, self.sf_dir, self.topic, name) in _made

    def table(self, name: str) -> DataFrame:
        return load(self.spark, self.sf_dir, name)

    # judged documents and the two queries
    def topic_judged(self) -> DataFrame:
        return judgments.topic_judgments(self.table("documents"), self.topic)

    def quality_judged(self) -> DataFrame:
        return judgments.quality_judgments(self.table("documents"), self.table("labels"), self.topic)

    def curated(self) -> DataFrame:
        return self.spark.createDataFrame([(p,) for p in CURATED], "phrase string")

    def both_term_stats(self) -> None:
        """Both queries and their terms' counts, or what both are chosen from, for what needs both."""
        if not any(self.has(x) for x in ("term-stats", "relevance-query", "quality-query", "two-stats")):
            judged = [j.where("fold < 2") for j in (self.topic_judged(), self.quality_judged())]
            if made := terms.two_queries(self.table("documents"), *judged, terms.split_multiword(self.curated())):
                for name, value in zip(("relevance-query", "quality-query", "both-nt"), made, strict=True):
                    self.once(name, lambda v=value: v)
            else:
                self.once("two-stats", lambda: terms.term_stats_of_two(self.table("documents"), *judged))

    def term_stats(self) -> DataFrame:
        if self.has("two-stats"):
            return self.once("two-stats", None)[0]
        return self.once("term-stats", lambda: terms.term_stats(self.table("documents"), self.topic_judged().where("fold < 2")))

    def relevance_query(self) -> DataFrame:
        return self.once("relevance-query", lambda: terms.select_top(terms.weighted(self.term_stats())))

    def quality_query(self) -> DataFrame:
        def make() -> DataFrame:  # the cut reads the counts several times
            if self.has("two-stats"):
                counts = self.once("two-stats", None)[1]
            else:
                counts = stored(terms.term_stats(self.table("documents"), self.quality_judged().where("fold < 2")), "quality-stats")
            return terms.select_by_curated_cutoff(terms.weighted(counts), terms.split_multiword(self.curated()))

        return self.once("quality-query", make)

    def stats(self, which: str) -> bm25.CollectionStats:
        query = self.relevance_query() if which == "relevance" else self.quality_query()
        made = self.once(f"stats-{which}", lambda: bm25.CollectionStats.from_corpus(self.table("documents"), query))
        df = self.once(f"stats-df-{which}", lambda: made.df)
        return bm25.CollectionStats(made.n, made.avdl, df)

    def stats_of_both(self) -> None:
        """The statistics of both queries from one scan of the documents, for what needs both."""
        def make() -> bm25.CollectionStats:
            if self.has("both-nt"):
                return bm25.CollectionStats.of_counts(self.table("documents"), self.once("both-nt", None))
            both = self.relevance_query().select("term", "kind").unionByName(self.quality_query().select("term", "kind")).distinct()
            made = bm25.CollectionStats.from_corpus(self.table("documents"), both)
            return bm25.CollectionStats(made.n, made.avdl, stored(made.df, "stats-df-both"))

        if not any(self.has(f"stats-{which}") for which in ("relevance", "quality")):
            self.both_term_stats()
            made = make()
            for which, query in (("relevance", self.relevance_query()), ("quality", self.quality_query())):
                self.once(f"stats-{which}", lambda: made)
                self.once(f"stats-df-{which}", lambda q=query: made.df.join(F.broadcast(q.select("term", "kind")), ["term", "kind"], "left_semi"))

    def doc_scores(self, which: str) -> DataFrame:
        query = self.relevance_query() if which == "relevance" else self.quality_query()
        return self.once(f"doc-scores-{which}", lambda: bm25.score_pages(self.table("documents"), query, self.stats(which)))

    def score_documents_twice(self) -> None:
        """The documents' scores for both queries from one scan."""
        self.stats_of_both()
        if not any(self.has(f"doc-scores-{which}") for which in ("relevance", "quality")):
            self._score_twice(self.table("documents"), "doc", "doc_id", "text")

    def _score_twice(self, texts: DataFrame, kind: str, key: str, text: str) -> None:
        queries = {"relevance": self.relevance_query(), "quality": self.quality_query()}
        both = queries["relevance"].select("term", "kind").unionByName(queries["quality"].select("term", "kind")).distinct()
        counts = stored(bm25.counted_terms(texts, both, key, text), f"{kind}-terms")
        for which, query in queries.items():
            self.once(f"{kind}-scores-{which}", lambda w=which, q=query: bm25.score_counted(counts, q, self.stats(w), key))

    def maximum(self, which: str = "relevance") -> DataFrame:
        query = self.relevance_query() if which == "relevance" else self.quality_query()
        return bm25.max_score(query, self.stats(which))

    def page_texts(self) -> DataFrame:
        """page_id, url, host, body."""
        return self.once("page-texts", lambda: self.table("pages").select("page_id", "url", host_of(F.col("url")).alias("host"), visible_text(F.col("html")).alias("body")))

    def score_pages_twice(self) -> None:
        """The pages' scores for both queries from one scan, for what needs both."""
        self.stats_of_both()
        if not any(self.has(f"page-scores-{which}") for which in ("relevance", "quality")):
            self._score_twice(self.page_texts(), "page", "page_id", "body")

    def page_scores(self, which: str) -> DataFrame:
        query = self.relevance_query() if which == "relevance" else self.quality_query()
        return self.once(f"page-scores-{which}", lambda: bm25.score_pages(self.page_texts(), query, self.stats(which), "page_id", "body"))

    # links
    def truth(self) -> DataFrame:
        return self.once("truth", lambda: judgments.page_truth(self.table("pages"), self.table("documents"), self.table("labels")))

    def nav(self) -> DataFrame:
        return self.once("nav", lambda: linkgraph.nav_links(self.table("pages")))

    def resolved(self) -> DataFrame:
        """src, pos, dst, dst_url, anchor, before, after."""
        def make() -> DataFrame:
            to = linkgraph.resolve_to_corpus(self.nav(), self.table("pages")).select("src", "pos", "dst")
            return self.nav().join(to, ["src", "pos"]).select("src", "pos", "dst", "dst_url", "anchor", "before", "after")

        return self.once("resolved", make)

    def rare_links(self) -> DataFrame:
        return self.once("rare-links", lambda: linkgraph.rare_term_links(self.table("documents")))

    def examples(self) -> DataFrame:
        """dst, features, y, fold: merged evidence of each linked page, and whether it is on topic."""
        def make() -> DataFrame:
            links = self.resolved().withColumn("features", linkfeat.link_evidence())
            merged = linkfeat.merge_evidence(links)
            truth = self.truth().select(F.col("page_id").alias("dst"), F.coalesce((F.col("lang") == self.topic).cast("int"), F.lit(0)).alias("y"))
            return merged.join(truth, "dst").withColumn("fold", fold(F.col("dst")))

        return self.once("examples", make)

    def vocabulary(self) -> DataFrame:
        return self.once("vocabulary", lambda: linkfeat.feature_vocabulary(self.examples().where("fold < 2")))

    def features(self) -> list[str]:
        """The features the tree and the crawls see: those that tell most."""
        return self.once("features", lambda: linkfeat.vocabulary_list(linkfeat.informative_features(self.examples().where("fold < 2"))))

    def masked(self) -> DataFrame:
        return self.once("masked", lambda: self.examples().withColumn("mask", linkfeat.mask_of(F.col("features"), self.features())))

    def all_features(self) -> DataFrame:
        """feature, bit: every feature of the training examples, for learners that take any number."""
        return self.once("all-features", lambda: linkfeat.all_features(self.examples().where("fold < 2")))

    def numbered_examples(self) -> DataFrame:
        """The examples with the numbers of all their features."""
        return self.once("numbered-examples", lambda: linkfeat.with_bits(self.examples(), self.all_features()))

    def tree(self) -> Tree:
        return self.once("tree", lambda: fit_tree(self.masked().where("fold < 2").select("mask", "y"), self.features()))

    def edges(self) -> DataFrame:
        return self.once("edges", lambda: prepared_edges(self.resolved(), linkfeat.mask_of(linkfeat.link_evidence(), self.features())))

    # crawls
    def seeds(self, k: int = SEEDS) -> DataFrame:
        return seed_pages(self.truth().where(F.col("lang") == self.topic), k)

    def site_pages(self) -> DataFrame:
        return self.page_texts().select("page_id", "url", "host")

    def fifo(self, k: int = SEEDS) -> DataFrame:
        """The first-in-first-out crawl as a trace; exact."""
        def make() -> DataFrame:
            found = bfs_levels(self.resolved(), self.seeds(k))
            return found.join(self.site_pages(), "page_id").select(F.lit("fifo").alias("crawl"), "step", F.col("depth").alias("round"), "page_id", "url", "host")

        return self.once(f"fifo-{k}", make)

    def crawl(self, policy: str, source: str = "quality", budget_share: float = 0.4, k: int = FEW_SEEDS, name: str | None = None) -> DataFrame:
        def make() -> DataFrame:
            budget = max(10, int(self.table("pages").count() * budget_share))
            plan = CrawlPlan(policy=policy, source_query=source, budget=budget, batch=max(5, budget // 10), name=name, leak=source == "relevance")
            scores = None if plan.unscored else self.page_scores(source)
            return run_rounds(self.edges(), self.site_pages(), scores, self.tree(), self.seeds(k), plan)

        return self.once(f"crawl-{policy}-{source}-{budget_share}-{k}", make)

    def page_count(self) -> int:
        return self.table("pages").count()

    def three(self, budget_share: float = 0.4, k: int = FEW_SEEDS) -> DataFrame:
        """The breadth-first, confidence and quality crawls of equal budget, with label, score and quality."""
        def make() -> DataFrame:
            budget = max(10, int(self.table("pages").count() * budget_share))
            columns = ["crawl", "step", "page_id", "url", "host"]
            side_by_side(self.spark, lambda: (self.edges(), self.tree()), self.score_pages_twice, lambda: (self.truth(), self.page_texts(), self.ratings()))  # what the crawls share is made before they run side by side
            fifo, *scored = side_by_side(
                self.spark,
                lambda: self.fifo(k).where(F.col("step") <= budget),
                lambda: self.crawl("confidence", budget_share=budget_share, k=k),
                lambda: self.crawl("product", budget_share=budget_share, k=k, name="quality"),
            )
            out = fifo.select(columns)
            for trace in scored:
                out = out.unionByName(trace.select(columns))
            return self.judged(out)

        return self.once(f"three-{budget_share}-{k}", make)

    # crawls over the graph of documents that share rare words
    def doc_links(self) -> DataFrame:
        return self.once("doc-links", lambda: linkgraph.with_surroundings(self.rare_links(), self.table("documents")))

    def doc_examples(self) -> DataFrame:
        def make() -> DataFrame:
            merged = linkfeat.merge_evidence(self.doc_links().withColumn("features", linkfeat.link_evidence()))
            return merged.join(self.topic_judged().withColumnRenamed("doc_id", "dst"), "dst")

        return self.once("doc-examples", make)

    def doc_features(self) -> list[str]:
        return self.once("doc-features", lambda: linkfeat.vocabulary_list(linkfeat.informative_features(self.doc_examples().where("fold < 2"))))

    def doc_tree(self) -> Tree:
        train = self.doc_examples().where("fold < 2").select(linkfeat.mask_of(F.col("features"), self.doc_features()).alias("mask"), "y")
        return self.once("doc-tree", lambda: fit_tree(train, self.doc_features()))

    def doc_edges(self) -> DataFrame:
        return self.once("doc-edges", lambda: prepared_edges(self.doc_links(), linkfeat.mask_of(linkfeat.link_evidence(), self.doc_features())))

    def doc_seeds(self, k: int = FEW_SEEDS) -> DataFrame:
        return seed_pages(self.table("documents").where(F.col("lang") == self.topic).select(F.col("doc_id").alias("page_id")), k)

    def doc_budget(self, share: float) -> int:
        return max(10, int(self.table("documents").count() * share))

    def doc_fifo(self, budget_share: float = 0.1, k: int = FEW_SEEDS) -> DataFrame:
        """page_id, depth, step of the breadth-first crawl of documents; it needs links and their places only."""
        def make() -> DataFrame:
            links = self.once("doc-places", lambda: linkgraph.placed(self.rare_links()).select("src", "dst", "pos"))
            return bfs_levels(links, self.doc_seeds(k), self.doc_budget(budget_share))

        return self.once(f"doc-fifo-{budget_share}-{k}", make)

    def doc_crawls(self, budget_share: float = 0.1, k: int = FEW_SEEDS) -> DataFrame:
        """Breadth-first, confidence and quality crawls of documents, with label, score and their source's centred rating."""
        def make() -> DataFrame:
            docs = self.table("documents")
            side_by_side(self.spark, lambda: (self.doc_edges(), self.doc_tree(), self.doc_fifo(budget_share, k)), self.score_documents_twice)
            nodes = docs.select(F.col("doc_id").alias("page_id"), F.col("source").alias("url"), F.col("source").alias("host"))
            scores = {x: self.doc_scores(x).withColumnRenamed("doc_id", "page_id") for x in ("relevance", "quality")}
            budget, columns = self.doc_budget(budget_share), ["crawl", "step", "page_id", "host"]
            out = self.doc_fifo(budget_share, k).join(nodes, "page_id").select(F.lit("fifo").alias("crawl"), "step", "page_id", "host")
            for policy, name in (("confidence", "confidence"), ("product", "quality")):
                plan = CrawlPlan(policy=policy, budget=budget, batch=max(5, budget // 10), name=name)
                out = out.unionByName(run_rounds(self.doc_edges(), nodes, scores["quality"], self.doc_tree(), self.doc_seeds(k), plan).select(columns))
            labels = bm25.label_by_threshold(scores["relevance"], FRACTION, self.maximum()).select("page_id", "label")
            rated = judgments.centre_ratings(judgments.site_ratings(docs.select("doc_id", "source").join(self.table("labels"), "doc_id", "left"), 6, "source"))
            return out.join(labels, "page_id").join(scores["quality"], "page_id").join(rated.select(F.col("site").alias("host"), F.col("centred").alias("quality")), "host", "left")

        return self.once(f"doc-crawls-{budget_share}-{k}", make)

    def labels(self) -> DataFrame:
        """page_id, label: page score above the fraction of the maximum."""
        return bm25.label_by_threshold(self.page_scores("relevance"), FRACTION, self.maximum()).select("page_id", "label")

    def ratings(self) -> DataFrame:
        return self.once("ratings", lambda: judgments.site_ratings(self.truth()))

    def classes(self) -> DataFrame:
        return judgments.site_classes(self.ratings())

    def judged(self, trace: DataFrame) -> DataFrame:
        """A trace with label, quality-query score, and its site's centred rating."""
        self.score_pages_twice()
        centred = judgments.centre_ratings(self.ratings()).select(F.col("site").alias("host"), F.col("centred").alias("quality"))
        return trace.join(self.labels(), "page_id").join(self.page_scores("quality"), "page_id").join(centred, "host", "left")

    def fifo_judged(self, k: int = FEW_SEEDS) -> DataFrame:
        def make() -> DataFrame:
            self.truth(), self.page_texts()  # what both sides take
            trace, _ = side_by_side(self.spark, lambda: self.fifo(k), self.score_pages_twice)
            return self.judged(trace.select("crawl", "step", "page_id", "url", "host"))

        return self.once(f"fifo-judged-{k}", make)
