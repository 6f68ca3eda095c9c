"""Link graphs: navigation links, links resolved to stored pages, links through rare words, co-order links."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from goodcrawl.functions.html import extract_links, title_of
from goodcrawl.functions.text import words
from goodcrawl.functions.urls import canonical_url, resolve_url
from goodcrawl.operators.ranking import numbered
from goodcrawl.sources.tables import stored

#: Links and pages of a block, about, and pairs of a task.
LINK_BLOCK, PAGE_BLOCK, TASK_PAIRS = 256, 4096, 1 << 26
#: Frequent words that are broadcast, at most; beyond it the same join shuffles.
OFTEN_WORDS = 500_000


def nav_links(pages: DataFrame) -> DataFrame:
    """src, pos, href, dst_url, anchor, before, after: every link of every page, its target absolute and canonical."""
    links = extract_links(pages, keep=("url",))
    return links.select(F.col("page_id").alias("src"), "pos", "href", canonical_url(resolve_url(F.col("url"), F.col("href"))).alias("dst_url"), "anchor", "before", "after")


def resolve_to_corpus(links: DataFrame, pages: DataFrame) -> DataFrame:
    """src, pos, dst, anchor, before, after: a stored page for each link.

    Among the other pages whose title has a word of the anchor, the one of least md5(source|link|page); if there is none,
    the page whose number (by page_id, from 0) the md5 of source and link gives.
    """
    titles = pages.select("page_id", F.explode_outer(F.array_distinct(words(title_of(F.col("html"))))).alias("word")).where("word IS NOT NULL")
    titles = stored(titles, "title-words")  # counted, then dealt into blocks
    asked = links.select("src", "pos", F.concat_ws("|", F.col("src").cast("string"), "href", F.lit("")).cast("binary").alias("head"), F.explode_outer(F.array_distinct(words(F.col("anchor")))).alias("word")).where("word IS NOT NULL")
    best = _least_of_word(asked, titles).groupBy("src", "pos").agg(F.min(F.struct("h", "page_id")).alias("b")).select("src", "pos", F.col("b.page_id").alias("hit"))
    n = pages.agg(F.count("*").alias("n_pages"))
    other = F.conv(F.substring(F.md5(F.concat_ws("|", F.col("src").cast("string"), "href").cast("binary")), 1, 8), 16, 10).cast("long") % F.col("n_pages")
    named = numbered(pages.select(F.col("page_id").alias("_page")), F.floor(F.col("_page") / 4096), ["_page"], "_nr")
    out = links.join(best, ["src", "pos"], "left").crossJoin(F.broadcast(n)).withColumn("_nr", F.when(F.col("hit").isNull(), other + 1).otherwise(-1 - F.abs(F.hash("src", "pos").cast("long"))))  # numbers that no page has spread the others
    return out.join(named, "_nr", "left").select("src", "pos", F.coalesce("hit", "_page").alias("dst"), "anchor", "before", "after")


def _least_of_word(asked: DataFrame, titles: DataFrame) -> DataFrame:
    """src, pos, h, page_id: for each link (src, pos, head) and word the page of the word, other than src, of least md5(head + page).

    A word's links meet its pages in blocks of both, so the tasks pass blocks, not pairs: a few bytes for some thousand md5.
    """
    sizes = asked.groupBy("word").agg(F.count("*").alias("n_links")).join(titles.groupBy("word").agg(F.count("*").alias("n_pages")), "word")
    sizes = stored(sizes, "word-sizes").select("word", F.ceil(F.col("n_links") / LINK_BLOCK).alias("link_blocks"), F.ceil(F.col("n_pages") / PAGE_BLOCK).alias("page_blocks"), (F.col("n_links") * F.col("n_pages")).alias("pairs"))
    block = lambda key, n: F.pmod(F.xxhash64(*key), F.col(n))
    a = asked.join(sizes, "word").groupBy("word", "page_blocks", block(("src", "pos"), "link_blocks").alias("_l")).agg(F.collect_list(F.struct("src", "pos", "head")).alias("links"))
    b = titles.join(sizes, "word").groupBy("word", block(("page_id",), "page_blocks").alias("_p")).agg(F.collect_list("page_id").alias("pages"))
    a = a.select("word", "_l", "links", F.explode(F.sequence(F.lit(0).cast("long"), F.col("page_blocks") - 1)).alias("_p"))
    total = sizes.agg(F.sum("pairs").alias("n")).first().n or 0
    tasks = max(2 * asked.sparkSession.sparkContext.defaultParallelism, math.ceil(total / TASK_PAIRS))
    return a.join(b, ["word", "_p"]).repartition(tasks, "word", "_l", "_p").select("links", "pages").mapInArrow(_least_in_blocks, "src long, pos int, h string, page_id long")


def _least_in_blocks(batches):
    import pyarrow as pa

    from goodcrawl.functions.leasthash import least

    for batch in batches:
        for links, pages in zip(batch.column("links"), batch.column("pages"), strict=True):
            src, pos, head = (links.values.field(x).to_pylist() for x in ("src", "pos", "head"))
            found = [(s, p, *hit) for s, p, hit in zip(src, pos, least(head, pages.values.to_pylist(), src), strict=True) if hit]
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*found, strict=True), (pa.int64(), pa.int32(), pa.string(), pa.int64()), strict=True)], ["src", "pos", "h", "page_id"])


def rare_term_links(docs: DataFrame, per_doc: int = 6, max_df: int = 20) -> DataFrame:
    """src, dst, word: documents that share one of the source's rarest words (found in 2 to ``max_df`` documents)."""
    inc = docs.select("doc_id", F.explode_outer(F.array_distinct(words(F.col("text")))).alias("word")).where("word IS NOT NULL")
    df = stored(inc.groupBy("word").agg(F.count("*").alias("df")).where("df > 1"), "word-df")
    # most of a text's words are frequent: they go before anything is dealt by word
    often = df.where(F.col("df") > max_df).select("word")
    often = F.broadcast(often) if often.limit(OFTEN_WORDS + 1).count() <= OFTEN_WORDS else often
    inc = stored(inc.join(often, "word", "left_anti").join(df.where(F.col("df") <= max_df), "word"), "rare-words")  # sources and targets
    order = Window.partitionBy("doc_id").orderBy("df", "word")
    own = inc.withColumn("r", F.row_number().over(order)).where(F.col("r") <= per_doc)
    pairs = own.select(F.col("doc_id").alias("src"), "word").join(inc.select(F.col("doc_id").alias("dst"), "word"), "word").where("src != dst")
    return pairs.groupBy("src", "dst").agg(F.min("word").alias("word"))


def placed(links: DataFrame) -> DataFrame:
    """links with pos: a document's links are numbered from 0 by their targets; ``rare_term_links`` bounds their number."""
    return links.withColumn("pos", (F.row_number().over(Window.partitionBy("src").orderBy("dst")) - 1).cast("int"))


def with_surroundings(links: DataFrame, docs: DataFrame, width: int = 50) -> DataFrame:
    """src, dst, pos, dst_url, anchor, before, after: links through a word as links of pages.

    The word is the anchor, ``width`` characters on each side of where it first stands are its surroundings, the target's
    source is its address. A word is looked for once in a document, however many links it makes.
    """
    rows = links.select("src", "word").distinct().join(docs.select(F.col("doc_id").alias("src"), F.col("text").alias("_t")), "src")
    at = F.instr(F.lower("_t"), F.col("word"))
    first = F.greatest(F.lit(1), at - width)
    before, after = F.substring("_t", first, at - first), F.substring("_t", at + F.length("word"), F.lit(width))
    rows = rows.select("src", "word", before.alias("before"), after.alias("after"))
    rows = placed(links).join(rows, ["src", "word"]).select("src", "dst", "pos", F.col("word").alias("anchor"), "before", "after")
    return rows.join(docs.select(F.col("doc_id").alias("dst"), F.col("source").alias("dst_url")), "dst")


def coorder_links(lineitem: DataFrame, key: str = "l_suppkey") -> DataFrame:
    """src, dst, orderkey: items of an order, smaller line number to larger. An order has a handful of lines, so this join is bounded."""
    a = lineitem.select("l_orderkey", F.col("l_linenumber").alias("i"), F.col(key).alias("src"))
    b = lineitem.select("l_orderkey", F.col("l_linenumber").alias("j"), F.col(key).alias("dst"))
    return a.join(b, "l_orderkey").where("i < j AND src != dst").select("src", "dst", F.col("l_orderkey").alias("orderkey"))
