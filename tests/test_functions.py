import math

import pytest
from pyspark.sql import functions as F

from goodcrawl.functions import formulas, html, text, urls


def one(spark, *columns, rows=((1,),), schema="x int"):
    return spark.createDataFrame(list(rows), schema).select(*columns).first()


def test_words_and_phrases(spark):
    rows = [("Treatment of Depression, of course",), ("of",), ("a b",), ("",), (None,)]
    df = spark.createDataFrame(rows, "t string").select(text.words(F.col("t")).alias("w"))
    got = [r.p for r in df.select(text.phrases(F.col("w"), ("of",)).alias("p")).collect()]
    assert got == [["treatment of depression", "depression of course"], [], ["a b"], [], []]
    inner = [r.p for r in df.select(text.phrases(F.col("w"), ("of",), keep_inner=True).alias("p")).collect()]
    assert inner[0] == ["treatment of", "of depression", "depression of", "of course", "treatment of depression", "depression of course"]
    assert [r.p for r in df.select(text.phrases(F.col("w"), ("of",), bridge=False).alias("p")).collect()][2] == ["a b"]


@pytest.mark.parametrize(
    ("href", "want"),
    [
        ("http://b.org/y", "http://b.org/y"), ("/x", "http://a.com/x"), ("x", "http://a.com/d/x"), ("../x", "http://a.com/x"), ("./x", "http://a.com/d/x"), ("../../../x", "http://a.com/x"),
        ("?q=1", "http://a.com/d/p?q=1"), ("#f", "http://a.com/d/p#f"), ("//h.org/x", "http://h.org/x"), ("mailto:a@b.c", None), ("", None), (None, None),
    ],
)
def test_resolve(spark, href, want):
    df = spark.createDataFrame([("http://a.com/d/p", href)], "b string, h string")
    assert df.select(urls.resolve_url(F.col("b"), F.col("h")).alias("u")).first().u == want


def test_canonical_and_host(spark):
    rows = [("HTTP://A.com:80/x/?utm_source=f&b=1#z",), ("https://a.com:443/",), ("http://u@A.com/P?ref=1",)]
    got = [tuple(r) for r in spark.createDataFrame(rows, "u string").select(urls.canonical_url(F.col("u")), urls.host_of(F.col("u"))).collect()]
    assert got == [("http://a.com/x/?b=1", "a.com"), ("https://a.com", "a.com"), ("http://u@a.com/P", "a.com")]
    assert spark.range(1).select(urls.url_words(F.lit("http://a.com/Some-Page_1.html")).alias("w")).first().w == ["a", "com", "some", "page", "1", "html"]


PAGE = """<html><head><title>T &amp; x</title></head><body>start <a href="/a">one <b>bold</b></a> mid<!-- <a href="/no">no</a> -->
<script>var x='<a href="/no2">n</a>'</script><a class='c' href='/b?x=1&amp;y=2'>two</a> <a href=/c>three</a></body></html>"""


def test_links_with_context(spark):
    df = spark.createDataFrame([(1, PAGE), (2, None), (3, "<p>none</p>")], "page_id long, html string")
    rows = html.extract_links(df).orderBy("pos").collect()
    assert [(r.page_id, r.pos, r.href, r.anchor) for r in rows] == [(1, 0, "/a", "one bold"), (1, 1, "/b?x=1&y=2", "two"), (1, 2, "/c", "three")]
    assert rows[0].before.strip() == "start" and rows[0].after.split() == ["mid", "two", "three"]
    assert rows[2].before.split() == ["start", "one", "bold", "mid", "two"]
    assert df.select(html.visible_text(F.col("html")).alias("t")).first().t == "start one bold mid two three"
    assert df.select(html.title_of(F.col("html")).alias("t")).first().t == "T & x"


def test_parser_agrees_and_takes_broken_pages(spark):
    assert [(p, u, a) for p, u, a, _, _ in html.parsed_links(PAGE)] == [(0, "/a", "one bold"), (1, "/b?x=1&y=2", "two"), (2, "/c", "three")]
    assert [(u, a) for _, u, a, _, _ in html.parsed_links('<a href="/x">open <a href="/y">next')] == [("/x", "open"), ("/y", "next")]
    html.register_link_table(spark)
    spark.createDataFrame([(PAGE,)], "h string").createOrReplaceTempView("one_page")
    assert spark.sql("SELECT href FROM one_page, LATERAL link_table(h) ORDER BY pos").first().href == "/a"


def test_term_weight_limits(spark):
    w = lambda tf, dl, nt: formulas.term_weight(F.lit(float(tf)), F.lit(float(dl)), F.lit(float(nt)), F.lit(1000.0), F.lit(100.0))
    row = one(spark, w(0, 100, 10).alias("zero"), w(1e12, 100, 10).alias("limit"), w(3, 100, 10).alias("mean"), w(1, 100, 900).alias("often"))
    idf = math.log(990.5 / 10.5)
    assert row.zero == 0 and row.limit == pytest.approx(idf) and row.mean == pytest.approx(3 * idf / 5) and row.often < 0


def test_leaf_confidence(spark):
    c = lambda k, n: formulas.laplace_confidence(F.lit(float(k)), F.lit(float(n)))
    row = one(spark, c(0, 0).alias("a"), c(3, 4).alias("b"), c(10, 10).alias("c"), (c(3, 4) + c(1, 4)).alias("sum"))
    assert (row.a, row.b, row.sum) == (0.5, pytest.approx(2 / 3), pytest.approx(1.0)) and row.c == pytest.approx(11 / 12)


def test_selection_value(spark):
    v = lambda form: formulas.selection_value(F.lit(3), F.lit(4), F.lit(10), F.lit(100), form).alias(form)
    row = one(spark, v("rsj"), v("psv"), v("offer"))
    w = math.log((3.5 * 89.5) / (1.5 * 7.5))
    assert row.rsj == pytest.approx(w) and row.offer == pytest.approx(3 * w) and row.psv == pytest.approx(w * (0.3 - 1 / 90))


def test_sql_names(spark):
    formulas.register_sql_functions(spark)
    assert spark.sql("SELECT laplace(3D, 4D) AS v").first().v == pytest.approx(2 / 3)
    assert spark.sql("SELECT bm25_w(3D, 100D, 100D, 10D, 1000D) AS v").first().v == pytest.approx(3 * math.log(990.5 / 10.5) / 5)


def test_surroundings_far_apart(spark):
    """More empty pieces than the near ones that are looked at first; long pieces; and all against plain joining."""
    page = "left side words " + "<a href=e></a>" * 120 + "<a href=x>X</a>" + "<a href=e></a>" * 120 + "right side words " + "y" * 300 + "<a href=z>Z</a>"
    rows = html.extract_links(spark.createDataFrame([(1, page), (2, None), (3, "no link")], "page_id long, html string")).orderBy("pos").collect()
    assert len(rows) == 242 and {r.page_id for r in rows} == {1}
    got = {r.href: r for r in rows if r.href != "e"}
    assert (got["x"].before, got["x"].after) == ("left side words ", ("right side words " + "y" * 300)[:50])
    assert (got["z"].before, got["z"].after) == ("y" * 50, "")


def test_batch_forms(spark):
    from goodcrawl.functions import vectorised

    pages = [("<p>a &amp; b</p><script>x</script> <b>c</b>",), (None,), ("",), ("&lt;i&gt;&nbsp;&quot;q&quot;",)]
    df = spark.createDataFrame(pages, "h string").select(html.visible_text(F.col("h")).alias("a"), vectorised.visible_text_batch("h").alias("b"))
    assert all(r.a == r.b for r in df.collect())
    sums = spark.createDataFrame([(1, 2.0, 3.0), (1, None, 4.0), (1, 1.0, 0.5), (2, None, None)], "g int, qt double, w double").groupBy("g").agg(vectorised.bm25_sum("qt", "w").alias("s"))
    assert {r.g: r.s for r in sums.collect()} == {1: 6.5, 2: 0.0}


def test_gain_ratio_in_sql(spark):
    formulas.register_sql_functions(spark)
    df = spark.createDataFrame([(3.0, 1.0, 5.0, 9.0), (0.0, 0.0, 4.0, 4.0), (2.0, 0.0, 2.0, 6.0)], "p1 double, p0 double, n1 double, n0 double")
    for r in df.select(F.expr("gain_ratio(p1, p0, n1, n0)").alias("a"), formulas.gain_ratio(*[F.col(c) for c in df.columns]).alias("b")).collect():
        assert r.a == pytest.approx(r.b)


def test_first_parts_are_the_digests():
    """Of every length around a block's end, with the page's own number left out."""
    import hashlib

    import numpy as np

    from goodcrawl.functions import leasthash

    numbers = [*range(95, 105), *range(998, 1300)]
    heads = [bytes(65 + (i * k) % 50 for k in range(i)) for i in (1, 3, 4, 11, 52, 53, 55, 56, 63, 64, 65, 119, 128)]
    own = [numbers[i] for i in range(len(heads))]
    want = [min((hashlib.md5(h + str(x).encode()).hexdigest(), x) for x in numbers if x != o) for h, o in zip(heads, own, strict=True)]
    assert leasthash.least(heads * 3, numbers, own * 3) == want * 3
    part = leasthash.first_parts(np.frombuffer(heads[3], np.uint8)[None, :], np.frombuffer(b"1234", np.uint8).reshape(2, 2))
    assert [f"{x:08x}" for x in part[0].tolist()] == [hashlib.md5(heads[3] + e).hexdigest()[:8] for e in (b"12", b"34")]


def test_links_keep_columns_of_their_page(spark):
    from goodcrawl.functions import html

    rows = html.extract_links(spark.createDataFrame([(1, "http://a/", "<a href=x>b</a>"), (1, "http://c/", "<a href=y>d</a>")], "page_id long, url string, html string"), keep=("url",)).collect()
    assert sorted((r.page_id, r.url, r.href, r.anchor) for r in rows) == [(1, "http://a/", "x", "b"), (1, "http://c/", "y", "d")]
