"""Language evidence: the fusion against a plain version, and odd tables."""

import math
import random

import pytest
from pyspark.sql import functions as F

from goodcrawl.llm import language_id

SHAPE = "doc_id long, loglik array<double>, trigrams long, host string, suffix string, declared string"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
PAGES = "page_id long, url string, html string"


def plain_fusion(rows, k, strength=language_id.STRENGTH):
    soft = lambda x: [math.exp(v - max(x)) / sum(math.exp(u - max(x)) for u in x) for v in x]
    known = [(r, soft(r[1])) for r in rows if r[2] > 0]
    add = lambda ps: [sum(p[i] for p in ps) for i in range(k)]
    whole = [x + 1 for x in add([p for _, p in known])]
    whole = [x / sum(whole) for x in whole]
    shrink = lambda n, up: [(a + strength * b) / (sum(n) + strength) for a, b in zip(n, up, strict=True)]
    suffix = {s: shrink(add([p for r, p in known if r[4] == s]), whole) for s in {r[4] for r, _ in known} - {None}}
    host = {(h, s): shrink(add([p for r, p in known if (r[3], r[4]) == (h, s)]), suffix.get(s, whole)) for h, s in {(r[3], r[4]) for r, _ in known} if h is not None}
    kinds = {r[5] for r, _ in known} - {None}
    by = {d: add([p for r, p in known if r[5] == d]) for d in kinds}
    of_all = add(list(by.values()))
    says = {d: [math.log((by[d][i] + 0.5) / (of_all[i] + 0.5 * len(kinds))) for i in range(k)] for d in kinds}
    out = {}
    for r in rows:
        prior = host.get((r[3], r[4]), suffix.get(r[4], whole))
        out[r[0]] = soft([r[1][i] + math.log(max(prior[i], 1e-9)) + says.get(r[5], [0.0] * k)[i] for i in range(k)])
    return out


def test_fusion_against_a_plain_version(spark):
    rng = random.Random(8)
    pick = lambda xs: rng.choice([*xs, None])
    rows = [(i, [rng.uniform(-3, 3) for _ in range(3)], rng.choice((0, 5, 80)), pick(["h1", "h2", "h3"]), pick(["de", "fr"]), pick(["de", "en", "fr"])) for i in range(200)]
    rows = [(i, [0.0] * 3 if n == 0 else x, n, h, s, d) for i, x, n, h, s, d in rows]
    got = {r.doc_id: r for r in language_id.fuse(spark.createDataFrame(rows, SHAPE), ["aa", "bb", "cc"]).collect()}
    for i, want in plain_fusion(rows, 3).items():
        assert got[i].posterior == pytest.approx(want, abs=1e-9)
        assert got[i].lang == ["aa", "bb", "cc"][want.index(max(want))] and got[i].confidence == pytest.approx(max(want))


def test_declared_host_and_suffix_move_a_vague_row(spark):
    rows = [(i, [6.0, 0.0] if i % 2 else [0.0, 6.0], 50, "h1" if i % 2 else "h2", "fr" if i % 2 else "de", "x" if i % 2 else "y") for i in range(60)]
    vague = [(100, None, None, None), (101, "h1", "fr", None), (102, None, "fr", None), (103, None, None, "x"), (104, "h2", "de", "y"), (105, "new", "fr", None)]
    rows += [(i, [0.0, 0.0], 0, h, s, d) for i, h, s, d in vague]
    got = {r.doc_id: r.posterior[0] for r in language_id.fuse(spark.createDataFrame(rows, SHAPE), ["aa", "bb"]).collect()}
    assert got[100] == pytest.approx(0.5) and got[101] > got[102] > 0.6 and got[103] > 0.9 and got[104] < 0.05 and got[105] == pytest.approx(got[102])


def test_a_declaration_tells_a_text_without_letters(spark, tmp_path):
    known = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    odd = [(10**6, "123 456", None, "new", 7), (10**6 + 1, "123 456", None, "new", 7), (10**6 + 2, "", None, "new", 0), (None, None, None, None, None)]
    docs = known.unionByName(spark.createDataFrame(odd, DOCS))
    pages = [(i, f"http://h{i}.example.{r.lang}/{r.lang}/{r.doc_id}", f'<html lang="{r.lang}">') for i, r in enumerate(known.where("lang IS NOT NULL").collect())]
    pages += [(90000, "http://new.example.de/de/1000000", '<html lang="de">'), (90001, "http://new.example.de/de/1000002", '<html lang="de">')]
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(pages, PAGES).write.parquet(str(tmp_path / "pages.parquet"))
    rows = language_id.op10_language_id(spark, str(tmp_path)).collect()
    got = {r.doc_id: r for r in rows}
    assert len(rows) == docs.count() and got[10**6].lang == "de" and got[10**6].kept and got[10**6].text_lang == "und"
    assert got[10**6 + 1].lang == "und" and not got[10**6 + 1].kept and got[None].lang == "und"
    evidence = language_id.page_evidence(spark.read.parquet(str(tmp_path / "pages.parquet")))
    kept = {r.doc_id for r in language_id.keep_identified(docs, evidence=evidence).collect()}
    assert 10**6 in kept and not kept & {10**6 + 1, 10**6 + 2, None}


@pytest.mark.parametrize("case", ["empty", "unlabelled", "no column"])
def test_without_languages(spark, tmp_path, case):
    docs = spark.createDataFrame([(1, "ein Haus", None, "s", 8), (1, "ein Haus", None, "s", 8), (2, None, None, None, 0)], DOCS)
    docs = {"empty": docs.limit(0), "unlabelled": docs, "no column": docs.drop("lang").withColumn("declared", F.lit(1))}[case]
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, "http://a.de/de/1", "<html lang=de>")], PAGES).write.parquet(str(tmp_path / "pages.parquet"))
    rows = language_id.op10_language_id(spark, str(tmp_path)).collect()
    assert len(rows) == docs.count() and all((r.lang, r.kept, r.text_lang) == ("und", False, "und") for r in rows)
    assert language_id.keep_identified(docs).columns == docs.columns


def test_copies_of_one_id_are_bounded(spark):
    docs = spark.createDataFrame([(1, f"wort{i % 3}", "de") for i in range(60)] + [(2, "word", "en")], "doc_id long, text string, lang string")
    seen, real = [], language_id.fit_trigrams
    try:
        language_id.fit_trigrams = lambda rows: seen.append(rows) or real(rows)
        language_id.fit_on(docs, 7)
    finally:
        language_id.fit_trigrams = real
    assert len(seen[0]) == 7
