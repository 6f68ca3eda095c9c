"""Toxicity on the given labels by language, other scripts, and odd rows."""

import random
import zlib

import duckdb
import numpy as np
import pyarrow as pa

from goodcrawl.llm import toxicity


def scores(model, texts):
    return model.probability(toxicity.score_batch(model, f"n{id(texts)}", pa.array(texts, pa.large_string())))


def test_held_out_by_language():
    rows = duckdb.sql("SELECT doc_id, text, lang, toxic FROM '/root/testdata/sf0.1/documents.parquet' JOIN '/root/testdata/sf0.1/labels.parquet' USING (doc_id) ORDER BY doc_id").fetchall()
    held = lambda i: zlib.crc32(str(i).encode()) % 4 == 2
    model = toxicity.fit([(t, y) for i, t, _, y in rows if not held(i)])
    test = [r for r in rows if held(r[0])]
    found = scores(model, [r[1] for r in test]) >= toxicity.PREDICT
    for lang in ("en", "fr", "de", "es"):
        hit = [(bool(f), r[3]) for f, r in zip(found, test, strict=True) if r[2] == lang]
        right = sum(f and y for f, y in hit)
        assert right >= 0.85 * sum(y for _, y in hit) and right >= 0.9 * sum(f for f, _ in hit), lang


def test_other_scripts():
    rng = random.Random(4)
    letters = "абвгдежзиклмнопрстуф"
    words = ["".join(rng.choices(letters, k=rng.randint(3, 8))) for _ in range(300)]
    text = lambda *more: " ".join([*rng.choices(words, k=20), *more])
    rows = [(text(), 0) for _ in range(80)] + [(text(rng.choice(["дурачина", "мерзавец"])), 1) for _ in range(20)]
    model = toxicity.fit(rows)
    assert (scores(model, [text("дурачина"), "ты мерзавец", text("ме.рзавец"), "дурааачина!"]) >= 0.3).all()
    assert (scores(model, [text() for _ in range(40)]) < 0.3).mean() > 0.95


def test_a_batch_scores_like_single_texts():
    rng = random.Random(5)
    words = ["".join(rng.choices("abcdefgh", k=rng.randint(1, 7))) for _ in range(200)]
    rows = [(" ".join(rng.choices(words, k=20)), int(i % 5 == 0)) for i in range(60)]
    rows = [(t + " vilewort" * y, y) for t, y in rows]
    model = toxicity.fit(rows)
    texts = [t for t, _ in rows] + ["", "a b c", "v i l e w o r t", "x" * 100_000, "vilewort " * 3]
    together = scores(model, texts)
    assert np.allclose(together, [scores(model, [t])[0] for t in texts])
    plain = []
    for t in texts:
        m = sorted((max(x, toxicity.FLOOR) for x in model.margins(sorted(set(toxicity.words_of(t))))), reverse=True) if toxicity.words_of(t) else []
        plain.append((m + [toxicity.FLOOR] * toxicity.TOP)[: toxicity.TOP])
    short = [i for i, t in enumerate(texts) if max(map(len, t.split() or [""])) <= toxicity.LETTERS - 2]
    assert np.allclose(model.probability(np.array(plain))[short], together[short])


def test_copies_of_one_id_are_bounded(spark):
    docs = spark.createDataFrame([(1, "good day")] * 50 + [(3, "bad vilewort"), (4, "fine"), (None, None)], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 0, 0), (3, 0, 1), (4, 0, 0), (1, 0, 0)], "doc_id long, quality int, toxic int")
    seen = []
    real = toxicity.fit
    try:
        toxicity.fit = lambda rows: seen.append(rows) or real(rows)
        model = toxicity.fit_on(docs, labels, 5)
    finally:
        toxicity.fit = real
    assert len(seen[0]) <= 5
    out = toxicity.scored(docs.withColumnRenamed("text", "score").selectExpr("doc_id", "score AS text", "1 AS score"), model)
    assert out.columns == ["doc_id", "score"] and out.count() == 53
    assert toxicity.scored(docs.limit(0), model).count() == 0


def test_query(spark, sf):
    out = toxicity.op1_toxicity(spark, sf)
    assert out.columns[:4] == ["doc_id", "held_out", "score", "predicted"]
    rows = out.collect()
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in rows)
