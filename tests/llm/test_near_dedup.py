"""Near duplicates: groups of loose copies, truncated copies, odd rows, the query's columns."""

import random
import re

import pytest
from pyspark.sql import functions as F

from goodcrawl.llm import near_dedup
from goodcrawl.llm.common import numbered, scratch

WORDS = [f"w{i}" for i in range(500)]


def components_by_force(texts, k, percent=80):
    sets = []
    for t in texts:
        w = re.findall(rb"[^\x20\x09-\x0D]+", (t or "").encode().lower())
        sets.append({tuple(w)} if 0 < len(w) < k else {tuple(w[i : i + k]) for i in range(len(w) - k + 1)})
    label = list(range(len(texts)))
    for i, a in enumerate(sets):
        for j in range(i):
            both = len(a & sets[j])
            if both and 100 * both >= percent * (len(a) + len(sets[j]) - both) and label[i] != label[j]:
                lo, hi = sorted((label[i], label[j]))
                label = [lo if x == hi else x for x in label]
    return [len(s) for s in sets], label


def loose_texts(seed):
    rng = random.Random(seed)
    texts = []
    for size, copies in ((100, 90), (60, 40)):
        base = rng.choices(WORDS, k=size)
        texts.append(" ".join(base))
        for _ in range(copies):
            share = rng.choice((0.01, 0.02, 0.03, 0.04, 0.06))
            texts.append(" ".join(w if rng.random() >= share else rng.choice(WORDS) for w in base))
        for _ in range(25):  # cut at both ends
            a, b = rng.randrange(size // 4), size - rng.randrange(size // 4)
            texts.append(" ".join(base[a:b]))
        other = base[: size * 3 // 4] + rng.choices(WORDS, k=size // 4)  # a second text in the same buckets
        texts += [" ".join(w if rng.random() >= 0.03 else rng.choice(WORDS) for w in other) for _ in range(25)]
    rng.shuffle(texts)
    return texts


@pytest.mark.parametrize("seed", [1, 2])
def test_loose_groups_against_brute_force(spark, monkeypatch, seed):
    monkeypatch.setattr(near_dedup, "LISTED", 3)
    texts = loose_texts(seed)
    with scratch():
        rows = numbered(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), {"doc_id": "doc_id", "text": "text"}, "t")
        got = {r.doc_id: r for r in near_dedup.near_groups(rows, 4).collect()}
    sizes, label = components_by_force(texts, 4)
    assert [got[i].n_shingles for i in range(len(texts))] == sizes
    assert [got[i].component_id for i in range(len(texts))] == label


def test_meeting_loses_no_similar_pair(spark):
    """The prefix join alone, all rows under one hub and apart, against all pairs."""
    texts = loose_texts(3)
    rows = numbered(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), {"doc_id": "doc_id", "text": "text"}, "t")
    search = near_dedup._Search.__new__(near_dedup._Search)
    search.texts, search.k, search.percent = rows, 4, 80
    ids = {r.doc_id: r.rid for r in rows.select("doc_id", "rid").collect()}
    sets = [set(near_dedup.shingle_set(t, 4).tolist()) for t in texts]
    want = {tuple(sorted((ids[i], ids[j]))) for i in range(len(texts)) for j in range(i) if sets[i] != sets[j] and 9 * len(sets[i] & sets[j]) >= 4 * (len(sets[i]) + len(sets[j]))}
    for hub in (0, 50, 120):
        met = search.meeting(rows.select(F.lit(ids[hub]).alias("hub"), "rid", F.col("rid").alias("label")))
        assert want <= {tuple(sorted(r)) for r in met.collect()}


def test_query_and_odd_rows(spark, tmp_path):
    t = " ".join(WORDS[:40])
    docs = spark.createDataFrame([(3, t, 1), (1, t.upper(), 1), (1, t.upper(), 1), (None, t, 1), (5, None, 2), (6, "", 2), (7, " \t", 2), (8, "a b", 2), (9, "A  b", 2), (10, "z " * 60_000, 3)], "doc_id long, text string, rid int")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    rows = near_dedup.op7_near_dedup(spark, str(tmp_path)).collect()
    got = {r.doc_id: r for r in rows}
    assert len(rows) == 10 and got[3].component_id == 1 and got[None].component_id == 1 and not got[None].kept and got[1].kept
    assert [got[i].n_shingles for i in (5, 6, 7, 8, 10)] == [0, 0, 0, 1, 1] and got[9].component_id == 8 and got[10].kept and got[6].kept
    docs.limit(0).write.parquet(str(tmp_path / "none/documents.parquet"))
    assert near_dedup.op7_near_dedup(spark, str(tmp_path / "none")).count() == 0
