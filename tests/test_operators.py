import pytest
from pyspark.sql import functions as F

from goodcrawl.operators import bm25, gaintree, judgments, learners, linkfeat, locality, measures, postfilter, priority, rules, terms
from goodcrawl.plans.crawl import CrawlPlan, bfs_levels, prepared_edges, run_rounds


def frame(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


def test_split_multiword(spark):
    got = terms.split_multiword(frame(spark, [("cognitive behaviour therapy",), ("Zoloft",), ("",)], "phrase string")).collect()
    assert {(r.term, r.kind) for r in got} == {("cognitive behaviour", "phrase"), ("behaviour therapy", "phrase"), ("zoloft", "word")}


def test_curated_cut(spark):
    weights = frame(spark, [(f"w{i}", "word", 10.0 - i) for i in range(8)] + [(f"p{i}", "phrase", 5.0 - i) for i in range(4)], "term string, kind string, qt double")
    got = terms.select_by_curated_cutoff(weights, frame(spark, [("w1", "word"), ("w4", "word")], "term string, kind string"), fallback=2)
    assert got.where("kind = 'word'").count() == 5 and got.where("kind = 'phrase'").count() == 2


def test_scores_by_hand(spark):
    docs = frame(spark, [(1, "sad sad day"), (2, "good day"), (3, ""), (4, None)], "doc_id long, text string")
    query = terms.literal_query(spark, [("sad", "word", 2.0), ("day", "word", 1.0)])
    stats = bm25.CollectionStats.given(100, 10, frame(spark, [("sad", "word", 5), ("day", "word", 60)], "term string, kind string, nt long"))
    got = {r.doc_id: r.score for r in bm25.score_pages(docs, query, stats).collect()}
    import math

    w = lambda tf, dl, nt: tf * math.log((100 - nt + 0.5) / (nt + 0.5)) / (2 * (0.25 + 0.75 * dl / 10) + tf)
    assert got[1] == pytest.approx(2 * w(2, 11, 5) + w(1, 11, 60)) and got[2] == pytest.approx(w(1, 8, 60)) and got[3] == got[4] == 0


def test_threshold(spark):
    scored = frame(spark, [(s, y) for s, y in [(0.0, 0), (1.0, 0), (2.0, 0), (3.0, 1), (9.0, 1), (10.0, 1)]], "score double, y int")
    got = bm25.fit_threshold(scored, frame(spark, [(10.0,)], "max_score double"), 10)
    best = got.where("best").first()
    assert (best.fraction, best.errors) == (0.2, 0)
    for r in got.collect():  # against counting
        rows = scored.collect()
        assert r.false_pos == sum(x.score > r.fraction * 10 and x.y == 0 for x in rows)


def test_tree_against_search(spark):
    rows = [(m, int(bool(m & 1) and not m & 2)) for m in range(8) for _ in range(3)]
    tree = gaintree.fit_tree(frame(spark, rows, "mask long, y int"), ["f0", "f1", "f2"])
    got = frame(spark, rows, "mask long, y int").withColumn("c", tree.confidence(F.col("mask"))).collect()
    assert all((r.c > 0.5) == (r.y == 1) for r in got) and tree.depth() == 2
    best = max(range(3), key=lambda b: gaintree.split_value(sum(y for m, y in rows if m >> b & 1), sum(1 - y for m, y in rows if m >> b & 1), 6, 18))
    assert tree.nodes[0]["bit"] == best
    assert gaintree.prune_pessimistic(tree).depth() == 2  # every split tells
    noise = gaintree.Tree(["f0"], {0: {"n0": 4, "n1": 6, "bit": 0, "yes": 1, "no": 2}, 1: {"n0": 2, "n1": 3}, 2: {"n0": 2, "n1": 3}})
    assert "bit" not in gaintree.prune_pessimistic(noise).nodes[0]
    assert gaintree.fit_tree(frame(spark, [], "mask long, y int"), ["a"]).nodes[0] == {"n0": 0, "n1": 0}


def test_learners(spark):
    ex = frame(spark, [(i, ["a"] if i % 2 else ["b"], i % 2, i % 2 or 2) for i in range(20)], "dst long, features array<string>, y int, mask long")
    voc = linkfeat.feature_vocabulary(ex)
    assert [r.feature for r in voc.orderBy("bit").collect()] == ["a", "b"]
    for model in ("multinomial", "bernoulli"):
        assert all((r.logit > 0) == (r.dst % 2 == 1) for r in learners.bayes_scores(ex, ex, voc, model=model).collect())
    w, b = learners.fit_perceptron(ex, ["a", "b"])
    assert all((r.m > 0) == (r.y == 1) for r in ex.withColumn("m", learners.perceptron_margin(F.col("mask"), w, b)).collect())
    assert all((r.score > 0.5) == (r.dst % 2 == 1) for r in learners.sparse_knn(ex, ex, 3).collect())
    assert learners.auc(ex.select("y", F.col("y").cast("double").alias("score"))).first().auc == 1.0


def test_priority_zero(spark):
    rows = frame(spark, [(0.0, 5.0), (0.5, 0.0), (0.5, 4.0)], "conf double, q_mean double")
    got = [r.p for r in rows.select(priority.combined("product", F.col("conf"), F.col("q_mean")).alias("p")).collect()]
    assert got == [0.0, 0.0, 2.0]
    links = frame(spark, [(1, "u"), (1, "u"), (2, "u"), (2, "v")], "src long, dst_url string")
    q = {r.dst_url: (r.m, r.q_mean) for r in priority.mean_source_quality(links, frame(spark, [(1, 2.0), (2, 4.0)], "page_id long, score double")).collect()}
    assert q == {"u": (2, 3.0), "v": (1, 4.0)}


EDGES = [(1, 2, 0), (1, 3, 1), (2, 4, 0), (3, 4, 0), (3, 5, 1), (4, 1, 0), (5, 5, 0), (5, 99, 1), (4, 6, 1)]


def graph(spark):
    edges = frame(spark, [(*e, 1 if e[1] % 2 else 0) for e in EDGES], "src long, dst long, pos int, mask long")
    pages = frame(spark, [(i, f"http://h{i % 2}.org/{i}", f"h{i % 2}.org") for i in range(1, 7)], "page_id long, url string, host string")
    scores = frame(spark, [(i, float(7 - i)) for i in range(1, 7)], "page_id long, score double")
    seeds = frame(spark, [(1, 1)], "page_id long, rank long")
    return edges, pages, scores, seeds


def test_breadth_first(spark):
    edges, pages, scores, seeds = graph(spark)
    inside = edges.join(pages.select(F.col("page_id").alias("dst")), "dst", "left_semi")
    got = bfs_levels(inside, seeds).orderBy("step").collect()
    assert [(r.page_id, r.depth) for r in got] == [(1, 0), (2, 1), (3, 1), (4, 2), (5, 2), (6, 3)]
    assert [r.page_id for r in bfs_levels(inside, seeds, 3).orderBy("step").collect()] == [1, 2, 3]
    rounds = run_rounds(edges, pages, scores, None, seeds, CrawlPlan(policy="fifo", batch=1, budget=10))
    assert [r.page_id for r in rounds.orderBy("step").collect()] == [1, 2, 3, 4, 5, 6]


@pytest.mark.parametrize("policy", ["product", "quality_only", "confidence"])
def test_rounds_against_heap(spark, policy):
    """One page a round equals a sequential queue that rescores what it holds."""
    edges, pages, scores, seeds = graph(spark)
    tree = gaintree.Tree(["odd"], {0: {"n0": 4, "n1": 4, "bit": 0, "yes": 1, "no": 2}, 1: {"n0": 0, "n1": 4}, 2: {"n0": 4, "n1": 0}})
    got = run_rounds(prepared_edges(edges, F.col("mask")), pages, scores, tree, seeds, CrawlPlan(policy=policy, batch=1, budget=10)).orderBy("step").collect()
    score, queue, done, out = {i: 7.0 - i for i in range(1, 7)}, {1: (0, 0.0, 0, (0, 1))}, set(), []
    while queue:
        def value(n):
            mask, q, m, _ = queue[n]
            conf = (5 / 6 if mask & 1 else 1 / 6)
            return {"product": conf * q / m, "quality_only": q / m, "confidence": conf}[policy] if m else float("inf")

        best = min(queue, key=lambda n: (-round(value(n), 9), queue[n][3], n))
        queue.pop(best)
        done.add(best)
        out.append(best)
        for s, d, pos in EDGES:
            if s == best and d not in done and d != 99:
                mask, q, m, found = queue.get(d, (0, 0.0, 0, (len(out), pos)))
                queue[d] = (mask | (d % 2), q + score[s], m + 1, found)
    assert [r.page_id for r in got] == out


def trace(spark):
    return frame(spark, [("c", i, i, f"h{i % 3}", i % 2, float(i % 5), (1.0, -1.0, None)[i % 3]) for i in range(1, 13)], "crawl string, step long, page_id long, host string, label int, score double, quality double")


def test_measures(spark):
    t = trace(spark)
    level = {r.step: r.level for r in measures.harvest_curve(t).collect()}
    assert level[1] == 1.0 and level[12] == 0.5
    total = measures.quality_total(t).first()
    assert (total.judged, total.total) == (8, 0.0)
    curve = {r.step: r.total for r in measures.quality_curve(t).collect()}
    assert curve[12] == total.total and curve[3] == 0.0 and curve[1] == -1.0
    assert {r.host for r in measures.judged_sites(t, 4).collect()} == {"h0", "h1", "h2"}
    cells = measures.confusion(frame(spark, [(1, 1), (1, 0), (0, 0), (0, 0)], "label int, truth int")).first()
    assert (cells.tp, cells.fp, cells.fn, cells.tn, cells.accuracy) == (1, 1, 0, 2, 0.75)
    sample = measures.stratified_sample(t, {1: 2, 0: 100})
    assert sample.where("label = 1").count() == 2 and sample.where("label = 0").count() == 6


def test_site_classes(spark):
    ratings = frame(spark, [(f"s{i}", float(x)) for i, x in enumerate([5, 5, 1, 9, 9, 2, 7])], "site string, score double")
    got = {r.site: r["class"] for r in judgments.site_classes(ratings).collect()}
    assert [s for s, c in got.items() if c == "AAQ"] == ["s3"] and [s for s, c in got.items() if c == "BAQ"] == ["s2"]
    assert {r["class"] for r in judgments.site_classes(ratings.limit(3)).collect()} == {"AQ"}
    assert judgments.centre_ratings(ratings).agg(F.sum("centred")).first()[0] == pytest.approx(0)


def test_locality_by_hand(spark):
    classes = frame(spark, [("a", 9.0, "AAQ"), ("b", 5.0, "AQ"), ("c", 5.0, "AQ"), ("d", 1.0, "BAQ")], "site string, score double, class string")
    pairs = locality.site_links(frame(spark, [("b", "a"), ("b", "a"), ("c", "a"), ("d", "a"), ("a", "b"), ("a", "a"), ("x", "b")], "src_site string, dst_site string"))
    got = {r.target_class: (r.from_aaq, r.from_aq, r.from_baq) for r in locality.locality_matrix(pairs, classes).collect()}
    assert got == {"AAQ": (0.0, 2.0, 1.0), "AQ": (0.5, 0.0, 0.0), "BAQ": (0.0, 0.0, 0.0)}


def test_post_filters(spark):
    t = trace(spark)
    sweep = {r.theta: r for r in postfilter.filter_sweep(t, 5, 0.0, 5.0).collect()}
    assert sweep[0.0].kept == 12 and sweep[0.0].total == 0.0
    rows = t.collect()
    for theta, r in sweep.items():
        assert r.kept == sum(x.score >= theta for x in rows) and r.judged == sum(x.score >= theta and x.quality is not None for x in rows)
    for j in (1, 4, 8):
        got = postfilter.filter_to_judged_count(t, j).first()
        order, kept = sorted(rows, key=lambda x: (-x.score, x.page_id)), []
        for x in order:
            if sum(k.quality is not None for k in kept) == j:
                break
            kept.append(x)
        assert got.judged == j and got.unjudged == sum(k.quality is None for k in kept) and got.total == sum(k.quality or 0 for k in kept)


def test_rules(spark):
    pages = frame(spark, [(1, "http://a.org/x"), (2, "http://a.org/bad/y"), (3, "http://b.org/"), (4, "http://a.org/bad/good/z")], "page_id long, url string")
    assert {r.page_id for r in rules.url_rules(pages, ["a.org", "a.org/bad/good"], ["a.org/bad"]).collect()} == {1, 4}
    assert {r.page_id for r in rules.url_patterns(pages, ["a\\.org"], ["bad"]).collect()} == {1}


def test_nearest_in_blocks(spark):
    rows = frame(spark, [(i, [float(i % 7), float(i % 5), 1.0], "ab"[i % 2]) for i in range(60)], "vec_id long, embedding array<double>, label string")
    train, test = rows.where("vec_id % 3 != 0"), rows.where("vec_id % 3 = 0")
    one, many = (sorted(map(tuple, learners.knn(train, test, max_train=m).collect())) for m in (1000, 7))
    assert one == many and len(one) == 20


def test_repeated_and_empty_texts_score(spark):
    docs = frame(spark, [(1, "sad"), (2, None), (3, "")], "page_id long, body string")
    stats = bm25.CollectionStats.given(100, 10, frame(spark, [("sad", "word", 5)], "term string, kind string, nt long"))
    none = frame(spark, [], "term string, kind string, rank int, qt double")
    assert {r.page_id: r.score for r in bm25.score_pages(docs, none, stats, "page_id", "body").collect()} == {1: 0.0, 2: 0.0, 3: 0.0}
    assert bm25.term_weights(docs, none, stats, "page_id", "body").isEmpty()


def test_least_hash_against_the_library():
    import hashlib
    import random

    from goodcrawl.functions import leasthash

    rnd = random.Random(7)
    for n, m, high in ((40, 300, 10**6), (3, 5, 100), (30, 60, 10**12)):
        heads = [f"{rnd.randrange(10 ** rnd.randrange(1, 6))}|/{'ä' * rnd.randrange(0, 40)}|".encode() for _ in range(n)]
        numbers = sorted({rnd.randrange(-20, high) for _ in range(m)})
        own = [rnd.choice(numbers) for _ in heads]
        want = [min((hashlib.md5(h + str(x).encode()).hexdigest(), x) for x in numbers if x != o) for h, o in zip(heads, own, strict=True)]
        assert leasthash.least(heads, numbers, own) == want
    assert leasthash.least([b"a|"], [5], [5]) == [None]


def test_links_of_a_frequent_word_meet_its_pages_in_blocks(spark, monkeypatch):
    import hashlib

    from goodcrawl.operators import linkgraph

    monkeypatch.setattr(linkgraph, "LINK_BLOCK", 8)
    monkeypatch.setattr(linkgraph, "PAGE_BLOCK", 32)
    titles = {i: "common" if i % 2 else "rare common" if i % 50 == 0 else "other" for i in range(200)}
    pages = spark.createDataFrame([(i, f"http://h/{i}", f"<title>{t}</title>") for i, t in titles.items()], "page_id long, url string, html string")
    rows = [(i, j, f"/{i}/{j}", ("Common", "rare", "common rare", "none")[j], "", "") for i in range(40) for j in range(4)]
    links = spark.createDataFrame(rows, "src long, pos int, href string, anchor string, before string, after string")
    md5 = lambda x: hashlib.md5(x.encode()).hexdigest()
    want = {}
    for src, pos, href, anchor, _, _ in rows:
        hits = [p for p, t in titles.items() if p != src and set(t.split()) & set(anchor.lower().split())]
        want[src, pos] = min(hits, key=lambda p: (md5(f"{src}|{href}|{p}"), p)) if hits else int(md5(f"{src}|{href}")[:8], 16) % 200
    found = linkgraph.resolve_to_corpus(links, pages)
    assert {(r.src, r.pos): r.dst for r in found.collect()} == want
    # blocks pass from task to task: a word's pairs are never rows
    met = linkgraph._least_of_word(links.selectExpr("src", "pos", "cast(href as binary) AS head", "lower(split(anchor, ' ')[0]) AS word"), pages.selectExpr("page_id", "'common' AS word"))
    assert met.count() <= 80 * 7


def test_term_stats_of_repeated_keys(spark):
    docs = frame(spark, [(1, "mood"), (1, "mood"), (2, "mood of day")], "doc_id long, text string")
    stats = terms.term_stats(docs, frame(spark, [(1, 1), (1, 1), (2, 0)], "doc_id long, y int")).where("term = 'mood'").first()
    # documents join their judgments once, so no term is held by more than all
    assert (stats.r, stats.n, stats.big_r, stats.big_n) == (4, 5, 4, 5)


@pytest.mark.parametrize(("block", "pairs"), [(2048, 40_000), (7, 3), (1, 0)])
def test_nearest_by_features_in_blocks(spark, monkeypatch, block, pairs):
    """Against a plain count of common features, with ties, repeated, frequent and null features and empty rows."""
    import random
    from collections import Counter

    rng = random.Random(3)
    rows = [(i, rng.randrange(2), [rng.choice(["u:all", "c:b", *(f"a:{j}" for j in range(30)), None]) for _ in range(rng.randrange(6))]) for i in range(60)]
    train, test = rows[:35], [(i, y, f) for i, y, f in rows[35:]]
    monkeypatch.setattr(learners, "KNN_BLOCK", block)
    monkeypatch.setattr(learners, "KNN_PAIRS", pairs)
    want = {}
    for i, _, f in test:
        common = [(-sum(n * Counter(g)[x] for x, n in Counter(f).items() if x is not None), j, y) for j, y, g in train]
        near = sorted(c for c in common if c[0])[:3]
        want[i] = sum(c[2] for c in near) / len(near) if near else 0.0
    shape = "dst long, y int, features array<string>"
    got = learners.sparse_knn(spark.createDataFrame(train, shape), spark.createDataFrame(test, shape), 3)
    assert {r.dst: r.score for r in got.collect()} == pytest.approx(want)
    assert "MapInArrow" in got._jdf.queryExecution().executedPlan().toString()  # pairs aren't rows


def test_tree_counted_in_numpy_is_the_aggregated_one(spark, monkeypatch):
    import random

    from goodcrawl.operators import gaintree

    rng = random.Random(11)
    rows = [(m := rng.getrandbits(8) | rng.getrandbits(1) << 59, int(m & 5 == 5 or rng.random() < 0.2)) for _ in range(400)]
    examples, names = spark.createDataFrame(rows, "mask long, y int"), [f"f{i:02}" for i in range(60)]
    with monkeypatch.context() as on:
        on.setattr(gaintree, "has_bit", lambda mask, i: F.lit(None).cast("boolean"))  # no level is an aggregation
        here = gaintree.fit_tree(examples, names)
    monkeypatch.setattr(gaintree, "COUNTED_HERE", 0)
    assert here.nodes == gaintree.fit_tree(examples, names).nodes and here.depth() > 2
    masks = sorted({m for m, _ in rows})
    got = {r.mask: r.c for r in spark.createDataFrame([(m,) for m in masks], "mask long").select("mask", here.confidence(F.col("mask")).alias("c")).collect()}
    import numpy as np

    assert here.confidence_of(np.array(masks)).tolist() == [got[m] for m in masks]


def test_hidden_parts_go_whichever_tag_opens_them(spark):
    from goodcrawl.functions.html import visible_text

    html = "<HEAD><title>t</title></head >a<script>x<b></SCRIPT\n>b<!-- <p> -->c<style a>y</style>d<header>e</header><scripts>f<head>g"
    assert spark.createDataFrame([(html,)], "h string").select(visible_text(F.col("h")).alias("v")).first().v == "a b c d e f g"


def wide_examples(spark, seed: int, rows: int, names: list[str]):
    """dst, features, y, mask, bits: rows of a random number of features, those of low numbers more often, whose class follows some of them."""
    import random

    rng, out = random.Random(seed), []
    for i in range(rows):
        own = sorted({int(len(names) * rng.random() ** 2) for _ in range(rng.randrange(9))})
        y = int((0 in own and 3 not in own) or 5 in own or rng.random() < 0.1)
        out.append((i, [names[j] for j in own], y, sum(1 << j for j in own)))
    examples = frame(spark, out, "dst long, features array<string>, y int, mask long")
    voc = linkfeat.all_features(examples)
    return linkfeat.with_bits(examples, voc), voc


def test_trees_and_perceptron_over_any_number_of_features(spark):
    """Over lists of bits the learners are those over bit vectors, where these have room for all features; the library's tree has every column."""
    names = [f"f{i:02}" for i in range(40)]
    ex, voc = wide_examples(spark, 5, 512, names)  # a power of two: the bit vectors' weights are exact, too
    assert [(r.feature, r.bit) for r in voc.orderBy("bit").collect()] == [(n, i) for i, n in enumerate(names)]
    assert all(r.mask == sum(1 << b for b in r.bits) for r in ex.collect())
    for criterion, depth, leaf in (("gain_ratio", 12, 2), ("info_gain", 6, 1)):
        wide = gaintree.fit_tree(ex, voc, criterion, depth, leaf)
        narrow = gaintree.fit_tree(ex.select("mask", "y"), names, criterion, depth, leaf)
        assert wide.nodes == narrow.nodes and wide.depth() > 3
        assert wide.frame(spark).collect() == narrow.frame(spark).collect()
        both = ex.select(wide.leaf_of(F.col("bits")).alias("a"), narrow.leaf_of(F.col("mask")).alias("b"), wide.confidence(F.col("bits")).alias("c"), narrow.confidence(F.col("mask")).alias("d"))
        assert all(r.a == r.b and r.c == pytest.approx(r.d) for r in both.collect())
    (v, c), (w, b) = learners.fit_perceptron(ex, voc), learners.fit_perceptron(ex.select("mask", "y"), names)
    assert list(v) == pytest.approx(w) and c == pytest.approx(b)
    both = ex.select(learners.perceptron_margin(F.col("bits"), v, c).alias("a"), learners.perceptron_margin(F.col("mask"), w, b).alias("b"))
    assert all(r.a == pytest.approx(r.b) for r in both.collect())
    got = {r.dst: r.score for r in learners.library_tree_scores(ex, ex, voc).collect()}
    assert got == pytest.approx({r.dst: r.score for r in learners.library_tree_scores(ex.drop("bits"), ex, names).collect()})
    none = ex.where("dst < 0")
    assert gaintree.fit_tree(none, voc).nodes[0] == {"n0": 0, "n1": 0} and not any(learners.fit_perceptron(none, voc)[0])


def test_link_learners_see_every_feature(spark):
    """A hundred and thirty features, each of which alone tells its rows' class; two rows hold each, one is held out."""
    from goodcrawl.plans import catalog
    from goodcrawl.plans.workload import Workload

    w = Workload(spark, "a feature for each pair of rows")
    rows = [(2 * i + held, [f"a:w{i:03}"], i % 2, 3 * held) for i in range(130) for held in (0, 1)]
    w.once("examples", lambda: frame(spark, rows, "dst long, features array<string>, y int, fold int"))
    right = {}
    for r in catalog._link_scores(w).collect():
        right.setdefault(r.learner, []).append((r.p > 0.5) == (r.y == 1))
    assert {len(x) for x in right.values()} == {130}
    for name in ("nearest_neighbours", "bayes_multinomial", "bayes_bernoulli", "perceptron"):
        assert all(right[name]), name
    assert w.all_features().count() == 130


def test_no_plan_holds_all_learners(spark):
    """Each learner's scores are a stored table, so the driver plans one learner at a time and the accuracies scan."""
    from goodcrawl.plans import catalog
    from goodcrawl.plans.workload import Workload

    w = Workload(spark, "one plan a learner")
    w.once("examples", lambda: frame(spark, [(i, ["a"] if i % 2 else ["b"], i % 2, i % 4) for i in range(32)], "dst long, features array<string>, y int, fold int"))
    rows = catalog._link_scores(w)
    plan = rows._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Scan parquet") == 1 and not any(x in plan for x in ("Join", "Union", "Exchange"))
    assert rows.select("learner").distinct().count() == 6 and rows.count() == 6 * 16
