"""Queries against DuckDB on the smallest tables; plans; sources; streams."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from goodcrawl.plans import catalog
from goodcrawl.sources import tables, webarchive
from goodcrawl.streaming import live

CHECKED = ["relevance_query", "quality_query", "page_scores_relevance", "threshold_search", "page_links", "link_evidence", "bayes_scores", "bfs_levels", "source_quality", "locality_matrix_suppliers", "asof_event_quality", "event_sessions", "event_windows", "label_mix_cube", "event_props", "customers_above_mean", "pages_within_two_hops", "order_places", "outcome_statistics", "views_beyond_clicks", "url_parts", "outcome_map", "late_events", "document_links"]


def plain(v):
    return round(v, 5) + 0.0 if isinstance(v, float) else v


@pytest.mark.parametrize("name", CHECKED)
def test_against_duckdb(spark, sf, name):
    con = duckdb.connect()
    for t in tables.TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    found = con.execute(__spark_entry__.oracle_sql()[name])
    columns = [c[0] for c in found.description]
    want = sorted((tuple(plain(v) for v in row) for row in found.fetchall()), key=repr)
    df = catalog.queries()[name](spark, sf)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=repr)
    assert sorted(df.columns) == sorted(columns) and got == want


def test_entry(spark):
    rows = __spark_entry__.entry(spark).collect()
    assert rows and len({r.page_id for r in rows}) == len(rows)
    steps = {r.step for r in rows}
    assert all(r.parent == 0 or (r.parent in steps and r.parent < r.step) for r in rows)


def test_every_query_has_a_name_in_both(spark):
    assert set(catalog.oracle_sql()) <= set(catalog.queries())


def test_narrow_scan_and_no_cartesian(spark, sf):
    df = catalog.queries()["lineitem_orders_join"](spark, sf)
    plan = df._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "l_comment" not in plan and "PushedFilters: [IsNotNull(o_orderdate)" in plan


def test_files(spark, sf, tmp_path):
    labels = tables.load(spark, sf, "labels")
    labels.write.json(str(tmp_path / "j"))
    labels.write.option("header", True).csv(str(tmp_path / "c"))
    assert tables.read_jsonl(spark, str(tmp_path / "j"), "labels").exceptAll(labels).isEmpty()
    assert tables.read_csv(spark, str(tmp_path / "c"), "labels").exceptAll(labels).isEmpty()
    pages = tables.load(spark, sf, "pages").select("url", "html")
    webarchive.write_folder(pages.limit(20).repartition(3), str(tmp_path / "w"))
    webarchive.register(spark)
    assert spark.read.format("webarchive").load(str(tmp_path / "w")).exceptAll(pages).isEmpty()


def _stream(spark, df, tmp_path, files=4):
    df.repartition(files).write.parquet(str(tmp_path / "in"))
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))


def _run(df, name, mode):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def test_windows_of_a_stream(spark, sf, tmp_path):
    log = live.crawl_log(tables.load(spark, sf, "events"))
    _run(live.harvest_by_hour(live.crawl_log(_stream(spark, tables.load(spark, sf, "events"), tmp_path)), delay="4000 hours"), "hours", "complete")
    want = {r.hour: r.n for r in live.harvest_by_hour(log).collect()}
    assert {r.hour: r.n for r in spark.table("hours").collect()} == want


def test_frontier_of_a_stream(spark, tmp_path):
    links = spark.createDataFrame([(f"u{i % 5}", float(i), 1 << (i % 3)) for i in range(40)], "url string, score double, mask long")
    _run(live.frontier(_stream(spark, links, tmp_path)), "front", "complete")
    want = {r.url: (r.q_sum, r.m, r.mask) for r in live.frontier(links).collect()}
    assert {r.url: (r.q_sum, r.m, r.mask) for r in spark.table("front").collect()} == want
    q = live.stateful_frontier(spark.readStream.schema(links.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")))
    _run(q, "state_front", "update")
    last = spark.table("state_front").groupBy("url").agg(F.max("m").alias("m"), F.max_by("q_sum", "m").alias("q_sum"), F.max_by("mask", "m").alias("mask"))
    assert {r.url: (r.q_sum, r.m, r.mask) for r in last.collect()} == want


def test_first_seen_and_join_of_streams(spark, tmp_path):
    rows = spark.sql("SELECT concat('u', id % 3) AS url, timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, 0, id) AS ts FROM range(12)")
    _run(live.first_seen(_stream(spark, rows, tmp_path)), "seen", "append")
    assert sorted(r.url for r in spark.table("seen").collect()) == ["u0", "u1", "u2"]
    found, fetched = rows.select("url", F.col("ts").alias("found_at")), rows.select("url", (F.col("ts") + F.expr("INTERVAL 30 minutes")).alias("fetched_at"))
    assert live.fetched_after(found, fetched).count() > 0


def test_late_rows_of_a_stream(spark, tmp_path):
    """Files of a day's rows each, the earlier day last: its rows come too late and are counted.

    A batch's late rows are held against the watermark of the batch before, so the late file is the third.
    """
    import os

    for i, day in enumerate(("2024-01-09", "2024-01-09", "2024-01-02")):
        rows = spark.sql(f"SELECT id AS event_id, id % 2 AS user_id, 'view' AS event_type, 1D AS value, timestamp'{day} 00:00:00' + make_interval(0, 0, 0, 0, 0, id) AS ts FROM range(6)")
        rows.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        for f in (tmp_path / "in").glob("*.parquet"):
            if not f.name.startswith("part-done"):
                f.rename(f.with_name(f"part-done-{i}.parquet"))
        os.utime(tmp_path / "in" / f"part-done-{i}.parquet", (1_000_000 + i * 1000, 1_000_000 + i * 1000))
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    query = _run(live.harvest_by_hour(live.crawl_log(stream), delay="1 hour"), "late_hours", "update")
    assert live.late_rows(query) > 0
    assert {r.hour[:10] for r in spark.table("late_hours").collect()} == {"2024-01-09"}


def test_join_of_two_streams(spark, tmp_path):
    found = spark.sql("SELECT concat('u', id) AS url, timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, 0, id) AS found_at FROM range(8)")
    fetched = found.where("url != 'u3'").select("url", (F.col("found_at") + F.expr("INTERVAL 30 minutes")).alias("fetched_at"))
    (tmp_path / "a").mkdir(), (tmp_path / "b").mkdir()
    _run(live.fetched_after(_stream(spark, found, tmp_path / "a"), _stream(spark, fetched, tmp_path / "b")), "pairs", "append")
    want = sorted(r.url for r in live.fetched_after(found, fetched).collect())
    assert len(want) == 7 and sorted(r.url for r in spark.table("pairs").collect()) == want


def test_upserts_keep_the_latest(spark, tmp_path):
    links = spark.createDataFrame([(f"u{i % 3}", float(i), 1) for i in range(12)], "url string, score double, mask long")
    out = str(tmp_path / "front")
    query = live.frontier(_stream(spark, links, tmp_path)).writeStream.outputMode("update").foreachBatch(live.upsert_into(out)).trigger(availableNow=True).start()
    query.awaitTermination()
    last = live.latest(spark.read.parquet(out))
    assert {(r.url, r.q_sum, r.m) for r in last.collect()} == {(r.url, r.q_sum, r.m) for r in live.frontier(links).collect()}


def test_ratings_beside_a_stream(spark, tmp_path):
    log = spark.sql("SELECT id AS event_id, id % 3 AS user_id, 'view' AS event_type, 1D AS value, timestamp'2024-01-01 00:00:00' AS ts FROM range(9)")
    rated = spark.createDataFrame([(0, 2.0), (1, -1.0)], "site long, centred double")
    _run(live.with_ratings(live.crawl_log(_stream(spark, log, tmp_path)), rated), "rated", "append")
    assert sorted((r.site, r.centred) for r in spark.table("rated").where("centred IS NOT NULL").collect()) == [(0, 2.0)] * 3 + [(1, -1.0)] * 3
    assert spark.table("rated").count() == 9


def test_sketches_are_near(spark, sf):
    for r in catalog.queries()["distinct_users_sketch"](spark, sf).collect():
        assert abs(r.about - r.users) <= 0.05 * r.users + 1


def test_crawls_of_documents(spark, sf):
    docs = {r.doc_id for r in tables.load(spark, sf, "documents").select("doc_id").collect()}
    links = {(r.src, r.dst) for r in catalog.queries()["document_links"](spark, sf).collect()}
    work = catalog.Workload(spark, sf)
    rows, seeds = work.doc_crawls().collect(), {r.page_id for r in work.doc_seeds().collect()}
    for name in ("fifo", "confidence", "quality"):
        steps = [r.page_id for r in sorted((r for r in rows if r.crawl == name), key=lambda r: r.step)]
        assert steps and len(set(steps)) == len(steps) and set(steps) <= docs
        for i, page in enumerate(steps):  # reached from something fetched before
            assert page in seeds or any((p, page) in links for p in steps[:i])


def test_curated_bigrams_read_a_table(spark, sf):
    assert any("part.parquet" in f for f in __import__("__spark_entry__").queries()["curated_bigrams"](spark, sf).inputFiles())
