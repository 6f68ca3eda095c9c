"""Terms counted in blocks against the column expressions that make them word by word."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from goodcrawl.functions import termblocks
from goodcrawl.functions.text import all_prepositions, words
from goodcrawl.operators import bm25, terms

TEXTS = [
    (1, "Kauf von Holz, kauf von holz und Öl", 1),
    (2, "the house of cards of the the House", 0),
    (3, None, 1),
    (4, "", 0),
    (5, "von", 1),
    (6, "Holz holz holz of of cards", 0),
    (7, "kauf von holz", None),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(TEXTS, "doc_id long, text string, y int")


def _plain(docs, distinct=True):
    """doc_id, term, kind by the column expressions."""
    return [tuple(r) for r in terms.doc_terms(docs, distinct=distinct).collect()]


@pytest.mark.parametrize("size", [1, 3, 1 << 20])
def test_counts_in_blocks_of_any_size(spark, docs, monkeypatch, size):
    monkeypatch.setattr(termblocks, "BLOCK_WORDS", size)
    y = {d: v or 0 for d, _, v in TEXTS}
    want = {}
    for d, term, kind in _plain(docs):
        r, n = want.get((term, kind), (0, 0))
        want[term, kind] = (r + y[d], n + 1)
    batch = docs.select("y", words(F.col("text")).alias("words")).coalesce(1).toArrow().combine_chunks().to_batches()
    for only in (None, ["kauf von holz", "holz", "house", "holz und", "nowhere", "house of the"]):
        got = {}
        for b in termblocks.counting(list(all_prepositions()), only)(batch):
            for x in b.to_pylist():
                r, n = got.get((x["term"], x["kind"]), (0, 0))
                got[x["term"], x["kind"]] = (r + x["r"], n + x["n"])
        assert got == {k: v for k, v in want.items() if only is None or k[0] in only}


def test_occurrences_keep_every_text(spark, docs):
    query = spark.createDataFrame([("holz", "word", 1.0), ("kauf von holz", "phrase", 1.0), ("house of cards", "phrase", 1.0)], "term string, kind string, qt double")
    got = sorted((r.doc_id, r.dl, r.term or "", r.tf) for r in bm25._occurrences(docs, query, "doc_id", "text").collect())
    assert got == [(1, 35, "holz", 2), (1, 35, "kauf von holz", 2), (2, 35, "house of cards", 1), (3, 0, "", 0), (4, 0, "", 0), (5, 3, "", 0), (6, 26, "holz", 3), (7, 13, "holz", 1), (7, 13, "kauf von holz", 1)]


def test_statistics_leave_out_no_term_of_a_positive(spark, docs):
    judged = docs.select("doc_id", "y")
    want = {}
    for d, term, kind in _plain(docs):
        r, n = want.get((term, kind), (0, 0))
        want[term, kind] = (r + ({a: b or 0 for a, _, b in TEXTS}[d]), n + 1)
    rows = {(r.term, r.kind): (r.r, r.n) for r in terms.term_stats(docs, judged).collect()}
    assert rows == {k: v for k, v in want.items() if v[0] > 0}
    rows = {(r.term, r.kind): (r.r, r.n) for r in terms.term_stats(docs, judged, from_positive=False).collect()}
    assert rows == want


def test_word_set(spark):
    held = ["holz", "öl", "a", "zz"]
    bits = termblocks.word_set(spark.createDataFrame([(w,) for w in held * 2], "w string"))
    found = termblocks._in_set(pa.array([*held, "other", "öll"]), bits)
    assert found.tolist() == [True] * 4 + [False] * 2 and np.unpackbits(bits).sum() == 4


def test_two_judgments_take_one_scan(spark, docs, monkeypatch):
    """Counts by both are those of one after the other, with repeated keys, too."""
    real, asked = terms.counting, []
    first = docs.select("doc_id", "y").unionByName(docs.where("doc_id = 1").select("doc_id", "y"))
    second = spark.createDataFrame([(1, 1), (1, 1), (2, 0), (5, 0), (7, None), (99, 0)], "doc_id long, y int")
    want = [sorted(map(tuple, terms.term_stats(docs, j).collect())) for j in (first, second.where("doc_id < 99"))]
    monkeypatch.setattr(terms, "counting", lambda *a, **k: (asked.append(1), real(*a, **k))[1])
    assert [sorted(map(tuple, x.collect())) for x in terms.term_stats_of_two(docs, first, second)] == want and len(asked) == 1


@pytest.mark.parametrize(("held", "texts"), [(6_000_000, 16_384), (6_000_000, 2), (6, 2)])
def test_frequent_terms_are_those_of_many_texts(docs, monkeypatch, held, texts):
    monkeypatch.setattr(termblocks, "HELD_TERMS", held)
    monkeypatch.setattr(termblocks, "BLOCK_TEXTS", texts)
    batch = docs.orderBy("doc_id").select(words(F.col("text")).alias("words")).toArrow().combine_chunks().to_batches()
    rows = [r for b in termblocks.frequent(list(all_prepositions()), 2)(iter(batch)) for r in b.to_pylist()]
    named = {(r["term"], r["kind"]) for r in rows if r["term"] is not None}
    many = {}
    for _, term, kind in set(_plain(docs)):
        many[term, kind] = many.get((term, kind), 0) + 1
    portions = sum(r["portions"] for r in rows)
    assert {t for t, n in many.items() if n > portions} <= named <= {t for t, n in many.items() if n >= 2}
    assert portions > 1 if held == 6 else portions == 1 and ("kauf von holz", "phrase") in named


def test_both_queries_without_counting_every_term(spark, monkeypatch):
    from goodcrawl.plans.workload import Workload

    w = Workload(spark, "/root/testdata/sf0.01")
    judged = [j.where("fold < 2") for j in (w.topic_judged(), w.quality_judged())]
    curated = spark.createDataFrame([("der", "word"), ("der der", "phrase")], "term string, kind string")
    docs = w.table("documents")
    one, two = terms.term_stats_of_two(docs, *judged)
    want = terms.select_top(terms.weighted(one)), terms.select_by_curated_cutoff(terms.weighted(two), curated)
    assert terms.two_queries(docs, *judged, curated) is None  # little could be dropped
    real, counted = terms.counting, []
    monkeypatch.setattr(terms, "counting", lambda bridges, names=None, **k: (counted.append(names), real(bridges, names, **k))[1])
    monkeypatch.setattr(terms, "RARE_SHARE", 0.5)
    got = terms.two_queries(docs.repartition(2), *judged, curated)
    assert counted[0] is not None and len(counted[0]) < one.count() / 5
    rows = lambda q: sorted((r.kind, r.rank, r.term, round(r.qt, 9)) for r in q.collect())
    assert rows(got[1]) == rows(want[1]) and len(rows(got[0])) == 40
    stats = bm25.CollectionStats.from_corpus(docs, got[0].select("term", "kind").unionByName(got[1].select("term", "kind")).distinct())
    assert sorted(map(tuple, got[2].collect())) == sorted(map(tuple, stats.df.collect()))
    rare = terms.split_multiword(w.curated())
    assert terms.two_queries(docs.repartition(2), *judged, rare) is None  # the cut is so low that what was dropped may matter


def test_no_weight_of_a_rare_term_is_above_the_bound():
    import math

    for big_r, big_n in ((40, 300), (150, 300), (30, 2000)):
        for n in (2, 5, 25):
            bound = terms.weight_below(n, big_r, big_n)
            for held in range(1, n):
                for r in range(1, held + 1):
                    w = math.log((r + 0.5) * (big_n - held - big_r + r + 0.5) / ((held - r + 0.5) * (big_r - r + 0.5)))
                    assert w * (r / big_r - (held - r) / (big_n - big_r)) <= bound
    assert terms.weight_below(50, 40, 300) == math.inf
