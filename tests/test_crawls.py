"""Scored crawls on the whole link graph of the smallest tables, against a plain queue in Python."""

import math

import pytest
from pyspark.sql import functions as F

from goodcrawl.operators import ranking
from goodcrawl.plans.crawl import CrawlPlan, replay_exact, run_rounds
from goodcrawl.plans.workload import Workload


@pytest.fixture(scope="module")
def world(spark, sf):
    w = Workload(spark, sf)
    edges = [tuple(r) for r in w.edges().select("src", "dst", "pos", "mask").collect()]
    host = {r.page_id: r.host for r in w.site_pages().collect()}
    scores = {q: {r.page_id: r.score for r in w.page_scores(q).collect()} for q in ("quality", "relevance")}
    seeds = [r.page_id for r in w.seeds(5).orderBy("rank").collect()]
    return w, edges, host, scores, seeds


def confidence(tree, mask):
    n = tree.nodes[0]
    while "bit" in n:
        n = tree.nodes[n["yes"] if mask >> n["bit"] & 1 else n["no"]]
    return (n["n1"] + 1) / (n["n0"] + n["n1"] + 2)


def shares(values):
    """Share of the other values that are smaller; none is smallest."""
    order = [-math.inf if v is None else v for v in values]
    return [sum(x < v for x in order) / max(1, len(order) - 1) for v in order]


def plain_crawl(world, policy, source, batch, budget):
    w, edges, host, scores, seeds = world
    tree, score = w.tree(), scores[source]
    queue = {p: [0, 0.0, 0, (0, i + 1)] for i, p in enumerate(seeds)}
    done = []
    while queue and len(done) < budget:
        pages = list(queue)
        conf = [confidence(tree, queue[p][0]) if queue[p][2] else 1.0 for p in pages]
        mean = [queue[p][1] / queue[p][2] if queue[p][2] else None for p in pages]
        if policy == "ranksum":
            value = [0.5 * a + 0.5 * b for a, b in zip(shares(conf), shares(mean), strict=True)]
        else:
            value = []
            for p, c, q in zip(pages, conf, mean, strict=True):
                own = [score[x] for x in done if host[x] == host[p]]
                if policy.startswith("site") and own:
                    q = sum(own) / (len(own) if policy == "site" else 1)
                q = 0.0 if q is None else q
                value.append({"confidence": c, "quality_only": q, "product": c * q, "site": c * q, "site_sum": c * q, "min": min(c, q), "geometric": math.sqrt(c * max(q, 0.0)), "fifo": 0.0}[policy])
        rank = {p: (1, -round(v, 9), queue[p][3], p) if queue[p][2] else (0, 0.0, queue[p][3], p) for p, v in zip(pages, value, strict=True)}
        for p in sorted(pages, key=rank.get)[: min(batch, budget - len(done))]:
            done.append(p)
        new = [p for p in done if p in queue]
        for p in new:
            queue.pop(p)
        for p in new:
            for src, dst, pos, mask in edges:
                if src == p and dst in host and dst not in done:
                    step = done.index(p) + 1
                    held = queue.setdefault(dst, [0, 0.0, 0, (step, pos)])
                    held[0], held[1], held[2], held[3] = held[0] | mask, held[1] + score[p], held[2] + 1, min(held[3], (step, pos))
    return done


CASES = [("product", "quality", 1, 9), ("product", "quality", 6, 30), ("confidence", "quality", 6, 30), ("product", "relevance", 6, 30), ("quality_only", "quality", 6, 30), ("geometric", "quality", 6, 30), ("min", "quality", 6, 30), ("ranksum", "quality", 6, 30), ("site", "quality", 6, 30), ("site_sum", "quality", 6, 30), ("fifo", "quality", 6, 30)]


@pytest.mark.parametrize(("policy", "source", "batch", "budget"), CASES)
def test_rounds_against_a_plain_queue(world, policy, source, batch, budget):
    w = world[0]
    plan = CrawlPlan(policy=policy, source_query=source, batch=batch, budget=budget, leak=source == "relevance")
    got = run_rounds(w.edges(), w.site_pages(), w.page_scores(source), w.tree(), w.seeds(5), plan).orderBy("step").collect()
    assert [r.page_id for r in got] == plain_crawl(world, policy, source, batch, budget)


def test_replay_is_the_queue_of_one(world):
    w = world[0]
    policies = ("fifo", "confidence", "quality_only", "product", "geometric", "min")
    pages = w.site_pages().select(F.col("page_id").alias("dst"))
    rows = replay_exact(w.edges().join(pages, "dst", "left_semi"), w.page_scores("quality"), w.tree(), w.seeds(5), [(p, p) for p in policies], 40).collect()
    for p in policies:
        assert [r.page_id for r in sorted((r for r in rows if r.crawl == p), key=lambda r: r.step)] == plain_crawl(world, p, "quality", 1, 40)


def test_the_evaluator_may_not_drive_the_queue():
    with pytest.raises(ValueError):
        CrawlPlan(policy="product", source_query="relevance")
    assert CrawlPlan(policy="product", source_query="relevance", leak=True).leaky and not CrawlPlan(policy="confidence", source_query="relevance").leaky


def test_percent_rank(spark):
    values = [3.0, None, 1.0, 1.0, 2.5, 3.0, 700.25, -2.0]
    rows = ranking.percent_rank(spark.createDataFrame(list(enumerate(values)), "i int, x double"), "x", "r").collect()
    assert [r.r for r in sorted(rows, key=lambda r: r.i)] == pytest.approx(shares(values))
    assert ranking.percent_rank(spark.createDataFrame([(1, 5.0)], "i int, x double"), "x", "r").first().r == 0.0


def test_priorities(world):
    """Means, products and variants of every linked page, from the links themselves."""
    from goodcrawl.plans import catalog

    w, edges, _, scores, _ = world
    got = {r.dst: r for r in catalog.QUERIES["priority_variants"](w).collect()}
    links = {}
    for src, dst, _, mask in edges:
        m, q, n = links.get(dst, (0, 0.0, 0))
        links[dst] = (m | mask, q + scores["quality"][src], n + 1)
    known = {d: (confidence(w.tree(), m), q / n) for d, (m, q, n) in links.items() if d in got}
    assert set(got) == set(known)
    ranks = dict(zip(known, zip(shares([c for c, _ in known.values()]), shares([q for _, q in known.values()]), strict=True), strict=True))
    for d, (c, q) in known.items():
        r = got[d]
        assert (r.confidence, r.quality_only, r.product, r.min) == pytest.approx((c, q, c * q, min(c, q)), abs=2e-6)
        assert r.geometric == pytest.approx(math.sqrt(c * max(q, 0)), abs=2e-6) and r.ranksum == pytest.approx(sum(ranks[d]) / 2, abs=0.06)


def test_breadth_first_crawl_of_documents_needs_no_evidence(spark, sf, monkeypatch):
    from goodcrawl.plans import workload
    from goodcrawl.plans.catalog import crawl_trace_fifo_documents

    def unused(*_):
        raise AssertionError("links and their places are enough")

    monkeypatch.setattr(workload, "_made", {})
    for name in ("doc_links", "doc_tree", "doc_scores"):
        monkeypatch.setattr(Workload, name, unused)
    w = Workload(spark, sf)
    assert [r.step for r in crawl_trace_fifo_documents(w).orderBy("step").collect()] == list(range(1, w.doc_budget(0.1) + 1))


def test_a_word_is_looked_for_once_in_a_document(spark):
    from goodcrawl.operators import linkgraph

    docs = spark.createDataFrame([(0, "One Rare word", "s")] + [(i, "a rare thing", "t") for i in range(1, 9)], "doc_id long, text string, source string")
    links = spark.createDataFrame([(0, i, "rare") for i in range(8, 0, -1)], "src long, dst long, word string")
    got = linkgraph.with_surroundings(links, docs, 4).orderBy("pos").collect()
    assert [(r.dst, r.pos, r.anchor, r.before, r.after, r.dst_url) for r in got] == [(i, i - 1, "rare", "One ", " wor", "t") for i in range(1, 9)]


def test_the_confidence_crawl_scores_no_page(spark, sf, monkeypatch):
    def fail(self, which):
        raise AssertionError("the order of this crawl takes no scores")

    w = Workload(spark, sf)
    plan = CrawlPlan(policy="confidence", budget=20, batch=5)
    scored = run_rounds(w.edges(), w.site_pages(), w.page_scores("quality"), w.tree(), w.seeds(3), plan)
    monkeypatch.setattr(Workload, "page_scores", fail)
    got = w.crawl("confidence", k=3).where("round < 4").select("step", "page_id", "priority", "m", "parent").orderBy("step").collect()
    assert got == scored.where("round < 4").select("step", "page_id", "priority", "m", "parent").orderBy("step").collect()[: len(got)] and got
    with pytest.raises(ValueError):
        run_rounds(w.edges(), w.site_pages(), None, w.tree(), w.seeds(3), CrawlPlan(policy="product"))


def test_both_queries_statistics_take_one_scan(spark, monkeypatch):
    from goodcrawl.operators import bm25

    real, asked = bm25.CollectionStats.from_corpus.__func__, []
    monkeypatch.setattr(bm25.CollectionStats, "from_corpus", classmethod(lambda cls, *a, **k: (asked.append(1), real(cls, *a, **k))[1]))
    w = Workload(spark, "/root/testdata/sf0.001/")  # a folder name of its own, so that no step is made yet
    w.stats_of_both()
    w.stats_of_both()
    for which, query in (("relevance", w.relevance_query()), ("quality", w.quality_query())):
        own = real(bm25.CollectionStats, w.table("documents"), query)
        got = w.stats(which)
        assert (got.n, got.avdl) == (own.n, own.avdl)
        assert sorted(map(tuple, got.df.collect())) == sorted(map(tuple, own.df.collect()))
    assert len(asked) == 1


def test_three_crawls_side_by_side_are_the_same(spark):
    w, alone = Workload(spark, "/root/testdata/sf0.001/./"), Workload(spark, "/root/testdata/sf0.001")
    want = alone.crawl("confidence").select("crawl", "step", "page_id").unionByName(alone.crawl("product", name="quality").select("crawl", "step", "page_id"))
    got = w.three().where("crawl != 'fifo'").select("crawl", "step", "page_id")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and w.three().where("crawl = 'fifo'").count() > 0


def test_a_judged_crawl_scans_pages_and_documents_once_for_both_queries(spark, monkeypatch):
    from goodcrawl.operators import bm25, terms

    asked = []
    for module, name in ((bm25, "_occurrences"), (terms, "_counted")):
        monkeypatch.setattr(module, name, lambda *a, f=getattr(module, name), name=name: (asked.append(name), f(*a))[1])
    alone, w = Workload(spark, "/root/testdata/sf0.001"), Workload(spark, "/root/testdata/./sf0.001")
    want = alone.judged(alone.fifo(5).select("crawl", "step", "page_id", "url", "host")).select("step", "page_id", "label", F.round("score", 9), F.round("quality", 9))
    asked.clear()
    got = w.fifo_judged().select("step", "page_id", "label", F.round("score", 9), F.round("quality", 9))
    assert sorted(asked) == ["_counted", "_occurrences"]
    assert sorted(got.collect()) == sorted(want.collect())


@pytest.mark.parametrize("budget", [None, 3, 25, 200])
def test_breadth_first_walk_is_the_join_of_levels(spark, monkeypatch, budget):
    import random

    from goodcrawl.plans import crawl

    rng = random.Random(7)
    rows = [(rng.randrange(60), rng.randrange(70), rng.randrange(4)) for _ in range(150)] + [(3, 3, 0), (90, 91, 0)]
    edges, seeds = spark.createDataFrame(rows, "src long, dst long, pos int"), spark.createDataFrame([(5, 2), (1000, 1), (3, 3)], "page_id long, rank long")
    walked = crawl.bfs_levels(edges, seeds, budget)
    real = crawl._walked
    monkeypatch.setattr(crawl, "_walked", None)
    with pytest.raises(TypeError):  # no level is a job in a graph of this size
        crawl.bfs_levels(edges, seeds, budget)
    monkeypatch.setattr(crawl, "WALKED_LINKS", 0)
    joined = crawl.bfs_levels(edges, seeds, budget)
    assert [f.dataType for f in walked.schema] == [f.dataType for f in joined.schema]
    assert sorted(walked.collect()) == sorted(joined.collect())
    none = spark.createDataFrame([], "page_id long, rank long")
    assert real(edges, none, budget).count() == 0 and real(edges.limit(0), seeds, None).count() == 3


def test_crawls_of_documents_scan_the_texts_once_for_both_scores(spark, monkeypatch):
    from goodcrawl.operators import bm25

    asked = []
    real = bm25._occurrences
    monkeypatch.setattr(bm25, "_occurrences", lambda *a: (asked.append(1), real(*a))[1])
    w, alone = Workload(spark, "/root/testdata/sf0.001/../sf0.001"), Workload(spark, "/root/testdata/../testdata/sf0.001")
    w.doc_crawls()
    assert len(asked) == 1
    rounded = lambda rows: sorted((r.doc_id, round(r.score, 9)) for r in rows.collect())
    for which in ("relevance", "quality"):
        assert rounded(w.doc_scores(which)) == rounded(alone.doc_scores(which))


@pytest.mark.parametrize(("policy", "rescore", "budget"), [("product", True, 40), ("confidence", True, 40), ("product", False, 30), ("geometric", True, 30), ("min", True, 25), ("quality_only", True, 1000)])
def test_scored_crawls_walked_are_the_rounds(world, monkeypatch, policy, rescore, budget):
    from goodcrawl.plans import crawl

    w = world[0]
    plan = CrawlPlan(policy=policy, rescore=rescore, batch=7, budget=budget, name="x")
    run = lambda: run_rounds(w.edges(), w.site_pages(), w.page_scores("quality"), w.tree(), w.seeds(5), plan)
    walked = run()
    with monkeypatch.context() as on:
        on.setattr(crawl, "stored", None)  # no round is a job in a graph of this size
        assert run().count() == walked.count()
    monkeypatch.setattr(crawl, "WALKED_EVIDENCE", 0)
    rounds = run()
    assert [(f.name, f.dataType) for f in walked.schema] == [(f.name, f.dataType) for f in rounds.schema]
    assert sorted(map(str, walked.collect())) == sorted(map(str, rounds.collect()))


def test_a_walk_needs_plain_pages_and_rounds_as_sql(spark):
    from goodcrawl.plans import crawl

    pages = spark.createDataFrame([(1,), (2,), (2,)], "page_id long")
    seeds = lambda *ids: spark.createDataFrame([(i, r + 1) for r, i in enumerate(ids)], "page_id long, rank long")
    assert not crawl._plain(pages, seeds(1)) and not crawl._plain(pages.distinct(), seeds(1, 3)) and not crawl._plain(pages.distinct(), seeds(1, 1)) and crawl._plain(pages.distinct(), seeds(2, 1))
    import numpy as np

    values = [1 / 1024, -1 / 1024, 3 / 1024, 1 / 3, 2.0000000005, 123456.7890000005, 0.0, 1e15 + 0.5, 0.12345678949999999]
    got = spark.createDataFrame([(i, v) for i, v in enumerate(values)], "i int, v double").select("i", F.round("v", 9).alias("v")).orderBy("i").collect()
    assert crawl.half_up(np.array(values)).tolist() == [r.v for r in got]
