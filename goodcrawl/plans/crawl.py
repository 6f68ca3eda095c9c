"""Crawls over a stored link graph: breadth first by levels, and scored queues in rounds.

The graph is edges (src, dst, pos, mask): the links of stored pages, each with its evidence as a bit vector. A round pops
the best B queued URLs, finds their links and merges them into the queue. What the queue keeps of an URL merges: evidence
by bitwise or, source scores as sum and number, discovery as a minimum. Each round's queue and trace are stored, so a
plan stays one round long.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass
from decimal import ROUND_HALF_UP, Decimal

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from goodcrawl.functions.text import md5_order
from goodcrawl.operators.gaintree import Tree
from goodcrawl.operators.priority import combined, with_rank_sum
from goodcrawl.operators.ranking import numbered
from goodcrawl.sources.tables import stored, together

STEP_CHUNK = 1024
#: Pages of a round, at most.
MAX_BATCH = 50_000
#: Links that a breadth-first crawl takes to the driver as three numbers each, at most; beyond it a level is a join.
WALKED_LINKS = 4_000_000
#: The same of a scored crawl, which takes five numbers a link; and the policies whose priority is made of an URL's own row.
WALKED_EVIDENCE, WALKED_POLICIES = 2_000_000, ("fifo", "confidence", "quality_only", "product", "geometric", "min")


@dataclass(frozen=True)
class CrawlPlan:
    """policy: a priority. source_query: the name of the query whose page scores drive it, for the record.

    ``per_host_cap`` bounds a round's pages of one host, out of politeness; ``rescore`` lets queued URLs gain evidence.
    A round pops at most ``MAX_BATCH`` pages, whatever ``batch`` says, so a round's pages fit a task and a broadcast; a
    larger budget takes more rounds. The evaluator's own query (``evaluator``) may drive the queue only if ``leak`` says so.
    """

    policy: str = "product"
    source_query: str = "quality"
    alpha: float = 0.5
    budget: int = 100
    batch: int = 10
    rescore: bool = True
    per_host_cap: int | None = None
    name: str | None = None
    evaluator: str = "relevance"
    leak: bool = False

    def __post_init__(self):
        if self.leaky and not self.leak:
            raise ValueError("the evaluator's query would drive the queue")

    @property
    def unscored(self) -> bool:
        """Whether the queue's order takes no page's score."""
        return self.policy in ("fifo", "confidence", "random")

    @property
    def leaky(self) -> bool:
        """Whether the evaluator's own query drives the queue."""
        return not self.unscored and self.source_query == self.evaluator


def seed_pages(topical: DataFrame, k: int, key: str = "page_id") -> DataFrame:
    """page_id, rank of the k topical pages of least md5; fewer seeds are the first of more."""
    h = md5_order("seed", F.col(key))
    picked = topical.select(key, h.alias("_h")).orderBy("_h", key).limit(k)
    return picked.select(F.col(key).alias("page_id"), F.row_number().over(Window.orderBy("_h", key)).cast("long").alias("rank"))


def bfs_levels(edges: DataFrame, seeds: DataFrame, budget: int | None = None) -> DataFrame:
    """page_id, depth, step: first-in-first-out order, exact, one join a level.

    Within a level, pages go by the step of their first parent and the place of the link on it. Graphs of up to
    ``WALKED_LINKS`` links, as counted, are walked in numpy: there a level's jobs would take longer than its work.
    """
    if edges.count() <= WALKED_LINKS:
        return _walked(edges.select("src", "dst", "pos"), seeds, budget)
    level = stored(seeds.select("page_id", F.lit(0).alias("depth"), F.col("rank").alias("step")), "bfs")
    done, depth, count = level, 0, level.count()
    links = edges.select("src", "dst", "pos")
    while budget is None or count < budget:
        depth += 1
        found = links.join(level.select(F.col("page_id").alias("src"), F.col("step").alias("parent")), "src")
        found = found.groupBy("dst").agg(F.min(F.struct("parent", "pos")).alias("key")).join(done.select(F.col("page_id").alias("dst")), "dst", "left_anti")
        found = found.select(F.col("dst").alias("page_id"), "key.parent", "key.pos")
        ranked = numbered(found, F.floor(F.col("parent") / STEP_CHUNK), ["parent", "pos", "page_id"], "r")
        level = stored(ranked.select("page_id", F.lit(depth).alias("depth"), (F.col("r") + count).alias("step")), "bfs")
        new = level.count()
        if not new:
            break
        count += new
        done = stored(done.unionByName(level), "bfs-done")
    return done.where(F.col("step") <= budget) if budget else done


def _walked(links: DataFrame, seeds: DataFrame, budget: int | None) -> DataFrame:
    import numpy as np
    import pyarrow as pa

    src, dst, pos = (c.to_numpy().astype(np.int64) for c in links.where("src IS NOT NULL AND dst IS NOT NULL").toArrow().columns)
    first = seeds.select("page_id", "rank").orderBy("rank").toArrow().to_pydict()
    pages, at = np.unique(np.concatenate((np.array(first["page_id"], np.int64), src, dst)), return_inverse=True)
    front, src, dst = np.split(at, [len(first["rank"]), len(first["rank"]) + len(src)])
    order = np.argsort(src, kind="stable")
    dst, pos, begin = dst[order], pos[order], np.searchsorted(src[order], np.arange(len(pages) + 1))
    step, depth, count, level = np.zeros(len(pages), np.int64), np.zeros(len(pages), np.int32), len(front), 0
    step[front] = first["rank"]
    while len(front) and (budget is None or count < budget):
        level += 1
        many = begin[front + 1] - begin[front]
        links_at = np.repeat(begin[front] - np.cumsum(many) + many, many) + np.arange(many.sum())
        page, parent, place = dst[links_at], np.repeat(step[front], many), pos[links_at]
        new = step[page] == 0
        page, parent, place = page[new], parent[new], place[new]
        by_place = np.lexsort((page, place, parent))  # pages are numbered in the order of page_id
        page = page[by_place]
        front = page[np.sort(np.unique(page, return_index=True)[1])]
        step[front], depth[front] = count + 1 + np.arange(len(front)), level
        count += len(front)
    held = (step > 0) & ((step <= budget) if budget else True)
    table = pa.table({"page_id": pa.array(pages[held]), "depth": pa.array(depth[held]), "step": pa.array(step[held])})
    return links.sparkSession.createDataFrame(table, "page_id long, depth int, step long")


def prepared_edges(links: DataFrame, evidence_mask) -> DataFrame:
    """links (src, dst, pos, ...) -> one row for each (src, dst): first pos, and all their evidence."""
    return links.select("src", "dst", "pos", evidence_mask.alias("mask")).groupBy("src", "dst").agg(F.min("pos").alias("pos"), F.bit_or("mask").alias("mask"))


def run_rounds(edges: DataFrame, pages: DataFrame, scores: DataFrame | None, tree: Tree | None, seeds: DataFrame, plan: CrawlPlan) -> DataFrame:
    """crawl, step, round, page_id, url, host, priority, m, parent: the trace of one crawl.

    pages: page_id, url, host. scores: page_id, score; an ``unscored`` policy needs none. Ties of the queue go to what was
    discovered first, then to the page's number. A link to a page that isn't stored is a miss and is dropped. A queue that
    runs empty ends the crawl. Graphs of up to ``WALKED_EVIDENCE`` links, as counted, are walked in numpy: there a round's
    jobs would take longer than its work.
    """
    if scores is None and not plan.unscored:
        raise ValueError("this policy needs scores")
    if plan.policy in WALKED_POLICIES and not plan.per_host_cap and edges.count() <= WALKED_EVIDENCE and _plain(pages, seeds):
        return _walked_rounds(edges, pages, scores, tree, seeds, plan)
    edges = stored(edges.join(pages.select(F.col("page_id").alias("dst")), "dst", "left_semi"), "known-edges")  # every round reads them
    queue = seeds.select(F.col("page_id").alias("dst"), F.lit(0).cast("long").alias("mask"), F.lit(0.0).alias("q_sum"), F.lit(0).cast("long").alias("m"), F.struct(F.lit(0).cast("long").alias("step"), F.col("rank").cast("int").alias("pos")).alias("found"))
    queue = stored(queue, "queue")
    trace, parts, total, round_ = None, [], 0, 0
    conf = tree.confidence(F.col("mask")) if tree else F.lit(0.5)
    while total < plan.budget:
        rows = queue.withColumn("conf", F.when(F.col("m") > 0, conf).otherwise(F.lit(1.0))).withColumn("q_mean", F.when(F.col("m") > 0, F.col("q_sum") / F.col("m")))
        if plan.policy == "fifo":
            rows = rows.withColumn("priority", F.lit(0.0))
        elif plan.policy == "random":
            rows = rows.withColumn("priority", F.conv(F.substring(md5_order("random", F.col("dst")), 1, 8), 16, 10).cast("double"))
        elif plan.policy == "ranksum":
            rows = with_rank_sum(rows, plan.alpha).withColumnRenamed("ranksum", "priority")
        else:
            if plan.policy in ("site", "site_sum") and trace is not None:
                of_site = F.avg("score") if plan.policy == "site" else F.sum("score")
                known = trace.join(scores, "page_id").groupBy("host").agg(of_site.alias("q_host"))
                rows = rows.join(pages.select(F.col("page_id").alias("dst"), "host"), "dst").join(known, "host", "left").withColumn("q_mean", F.coalesce("q_host", "q_mean")).drop("host", "q_host")
            rows = rows.withColumn("priority", combined(plan.policy, F.col("conf"), F.col("q_mean"), plan.alpha))
        seed = F.col("m") == 0
        rows = rows.withColumn("priority", F.when(seed, F.lit(None).cast("double")).otherwise(F.round("priority", 9)))
        order = [F.desc_nulls_first("priority"), F.col("found"), F.col("dst")]
        if plan.per_host_cap:
            hosts = rows.join(pages.select(F.col("page_id").alias("dst"), "host"), "dst")
            rows = hosts.withColumn("_h", F.row_number().over(Window.partitionBy("host").orderBy(*order))).where(F.col("_h") <= plan.per_host_cap).drop("_h", "host")
        best = rows.orderBy(*order).limit(min(plan.batch, MAX_BATCH, plan.budget - total))
        popped = best.withColumn("step", F.row_number().over(Window.orderBy(*order)).cast("long") + total)
        popped = stored(popped.join(pages.select(F.col("page_id").alias("dst"), "url", "host"), "dst").select(F.col("dst").alias("page_id"), "step", F.lit(round_).alias("round"), "url", "host", "priority", "m", F.col("found.step").alias("parent")), "popped")
        new = popped.count()
        if not new:
            break
        total += new
        parts.append(popped)
        trace = together(parts)
        round_ += 1
        got = F.broadcast(popped.select(F.col("page_id").alias("src"), "step"))  # at most MAX_BATCH narrow rows
        fresh = edges.join(got, "src")
        fresh = fresh.withColumn("score", F.lit(0.0)) if plan.unscored else fresh.join(scores.select(F.col("page_id").alias("src"), "score"), "src", "left")
        fresh = fresh.join(trace.select(F.col("page_id").alias("dst")), "dst", "left_anti")
        fresh = fresh.groupBy("dst").agg(F.bit_or("mask").alias("mask"), F.sum(F.coalesce("score", F.lit(0.0))).alias("q_sum"), F.count("*").alias("m"), F.min(F.struct("step", F.col("pos").cast("int").alias("pos"))).alias("found"))
        rest = queue.join(popped.select(F.col("page_id").alias("dst")), "dst", "left_anti")
        if not plan.rescore:
            fresh = fresh.join(rest.select("dst"), "dst", "left_anti")
        both = rest.unionByName(fresh).groupBy("dst").agg(F.bit_or("mask").alias("mask"), F.sum("q_sum").alias("q_sum"), F.sum("m").alias("m"), F.min("found").alias("found"))
        queue = stored(both, "queue")
    name = plan.name or plan.policy
    if trace is None:
        return pages.select(F.lit(name).alias("crawl"), F.lit(0).cast("long").alias("step"), F.lit(0).alias("round"), "page_id", "url", "host", F.lit(0.0).alias("priority"), F.lit(0).cast("long").alias("m"), F.lit(0).cast("long").alias("parent")).limit(0)
    return trace.select(F.lit(name).alias("crawl"), "step", "round", "page_id", "url", "host", "priority", "m", "parent")


def _plain(pages: DataFrame, seeds: DataFrame) -> bool:
    """Whether no page is stored twice, and the seeds are stored pages, each named once."""
    rows, ids = pages.agg(F.count("*"), F.count_distinct("page_id")).first()
    asked, named, known = seeds.join(pages.select("page_id", F.lit(1).alias("_k")), "page_id", "left").agg(F.count("*"), F.count_distinct("page_id"), F.count("_k")).first()
    return rows == ids and asked == named == known


def _walked_rounds(edges: DataFrame, pages: DataFrame, scores: DataFrame | None, tree: Tree | None, seeds: DataFrame, plan: CrawlPlan) -> DataFrame:
    import numpy as np
    import pyarrow as pa

    known = edges.join(pages.select(F.col("page_id").alias("dst")), "dst", "left_semi").where("src IS NOT NULL")
    known = known.withColumn("score", F.lit(0.0)) if plan.unscored else known.join(scores.select(F.col("page_id").alias("src"), "score"), "src", "left")
    table = known.select("src", "dst", F.col("pos").cast("long").alias("pos"), "mask", F.coalesce("score", F.lit(0.0)).alias("score")).toArrow()
    src, dst, pos, masks, score = (c.to_numpy() for c in table.columns)
    first = seeds.select("page_id", "rank").orderBy("rank").toArrow().to_pydict()
    ids, at = np.unique(np.concatenate((np.array(first["page_id"], np.int64), src, dst)), return_inverse=True)
    start, src, dst = np.split(at, [len(first["rank"]), len(first["rank"]) + len(src)])
    order = np.argsort(src, kind="stable")
    dst, pos, masks, score, begin = dst[order], pos[order], masks[order], score[order], np.searchsorted(src[order], np.arange(len(ids) + 1))
    n, never = len(ids), np.iinfo(np.int64).max
    mask, q_sum, m, found = np.zeros(n, np.int64), np.zeros(n), np.zeros(n, np.int64), np.full(n, never)  # found: step and place as one number
    queued, done, parts, total, round_ = np.zeros(n, bool), np.zeros(n, bool), [], 0, 0
    queued[start], found[start] = True, first["rank"]
    while total < plan.budget:
        page = np.flatnonzero(queued)
        linked = m[page] > 0
        conf = np.where(linked, tree.confidence_of(mask[page]) if tree else 0.5, 1.0)
        mean = q_sum[page] / np.maximum(m[page], 1)
        value = {
            "fifo": lambda: np.zeros(len(page)),
            "confidence": lambda: conf,
            "quality_only": lambda: mean,
            "product": lambda: conf * mean,
            "geometric": lambda: conf**plan.alpha * np.maximum(mean, 0.0) ** (1 - plan.alpha),
            "min": lambda: np.minimum(conf, mean),
        }[plan.policy]()
        priority = np.where(linked, half_up(value), np.inf)  # seeds come first
        best = np.lexsort((page, found[page], -priority))[: min(plan.batch, MAX_BATCH, plan.budget - total)]
        popped = page[best]
        if not len(popped):
            break
        step = total + 1 + np.arange(len(popped))
        parts.append((ids[popped], step, np.full(len(popped), round_, np.int32), np.where(linked, priority, np.nan)[best], m[popped], found[popped] >> 32))
        total, round_ = total + len(popped), round_ + 1
        queued[popped], done[popped] = False, True
        many = begin[popped + 1] - begin[popped]
        links_at = np.repeat(begin[popped] - np.cumsum(many) + many, many) + np.arange(many.sum())
        place = (np.repeat(step, many) << 32) + pos[links_at]
        fresh = ~done[dst[links_at]] if plan.rescore else ~done[dst[links_at]] & ~queued[dst[links_at]]
        links_at, place = links_at[fresh], place[fresh]
        to = dst[links_at]
        np.bitwise_or.at(mask, to, masks[links_at])
        np.add.at(q_sum, to, score[links_at])
        np.add.at(m, to, 1)
        np.minimum.at(found, to, place)
        queued[to] = True
    names = {"page_id": pa.int64(), "step": pa.int64(), "round": pa.int32(), "priority": pa.float64(), "m": pa.int64(), "parent": pa.int64()}
    columns = [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [[]] * len(names)
    trace = pa.table({k: pa.array(c, t, from_pandas=True) for (k, t), c in zip(names.items(), columns, strict=True)})  # a seed's priority is null
    trace = edges.sparkSession.createDataFrame(trace, "page_id long, step long, round int, priority double, m long, parent long")
    return trace.join(pages.select("page_id", "url", "host"), "page_id").select(F.lit(plan.name or plan.policy).alias("crawl"), "step", "round", "page_id", "url", "host", "priority", "m", "parent")


def half_up(values, digits: int = 9):
    """Numbers rounded as SQL's round does: by their decimal form, halves away from zero."""
    import numpy as np

    scaled = np.abs(values) * 10.0**digits
    out = np.copysign(np.rint(scaled) / 10.0**digits, values) + 0.0
    for i in np.flatnonzero((np.abs(scaled - np.floor(scaled) - 0.5) < 1e-3) | (scaled > 2.0**40)):  # by the binary form one can't tell
        out[i] = float(Decimal(repr(float(values[i]))).quantize(Decimal(1).scaleb(-digits), ROUND_HALF_UP))
    return out


def replay_exact(edges: DataFrame, scores: DataFrame, tree: Tree | None, seeds: DataFrame, plans: list[tuple[str, str]], budget: int) -> DataFrame:
    """crawl, step, page_id by a strictly sequential queue, one task a crawl: for checking rounds on graphs that fit a task.

    plans: (name, policy) of fifo, confidence, quality_only, product, geometric or min. edges as ``run_rounds`` takes them. What an
    URL has gathered is what a round merges: evidence of all its links, sum and number of source scores, least discovery.
    """
    spark = edges.sparkSession
    kinds = F.broadcast(spark.createDataFrame(plans, "crawl string, policy string"))
    own = edges.join(scores.select(F.col("page_id").alias("src"), "score"), "src", "left").select("src", "dst", "pos", "mask", F.coalesce("score", F.lit(0.0)).alias("score"), F.lit(None).cast("long").alias("rank"))
    start = seeds.select(F.lit(None).cast("long").alias("src"), F.col("page_id").alias("dst"), F.lit(None).cast("int").alias("pos"), F.lit(0).cast("long").alias("mask"), F.lit(0.0).alias("score"), "rank")
    rows = own.unionByName(start).join(kinds, F.lit(True))
    nodes = tree.nodes if tree else {}

    def confidence(mask: int) -> float:
        if not nodes:
            return 0.5
        n = nodes[0]
        while "bit" in n:
            n = nodes[n["yes"] if mask >> n["bit"] & 1 else n["no"]]
        return (n["n1"] + 1) / (n["n0"] + n["n1"] + 2)

    def run(pdf):
        import pandas as pd

        policy, name = pdf["policy"].iloc[0], pdf["crawl"].iloc[0]
        links: dict[int, list] = {}
        for r in pdf[pdf["src"].notna()].sort_values(["src", "pos"]).itertuples():
            links.setdefault(int(r.src), []).append((int(r.dst), int(r.pos), int(r.mask), r.score))
        held, heap, done, out = {}, [], set(), []

        def place(page: int) -> tuple:
            mask, q, m, found = held[page]
            if not m:
                return (0, 0.0, found, page)
            c, q = confidence(mask), q / m
            value = {"fifo": 0.0, "confidence": c, "quality_only": q, "product": c * q, "geometric": c**0.5 * max(q, 0.0) ** 0.5, "min": min(c, q)}[policy]
            return (1, -round(value, 9), found, page)

        for r in pdf[pdf["src"].isna()].itertuples():
            held[int(r.dst)] = (0, 0.0, 0, (0, int(r.rank)))
            heapq.heappush(heap, place(int(r.dst)))
        while heap and len(out) < budget:
            top = heapq.heappop(heap)
            page = top[-1]
            if page in done or top != place(page):  # it has been fetched, or has another place by now
                continue
            done.add(page)
            out.append(page)
            for dst, pos, mask, score in links.get(page, []):
                if dst not in done:
                    old, q, m, found = held.get(dst, (0, 0.0, 0, (len(out), pos)))
                    held[dst] = (old | mask, q + score, m + 1, min(found, (len(out), pos)))
                    heapq.heappush(heap, place(dst))
        return pd.DataFrame({"crawl": name, "step": range(1, len(out) + 1), "page_id": out})

    return rows.groupBy("crawl").applyInPandas(run, "crawl string, step long, page_id long")


def crawl_summary(trace: DataFrame) -> DataFrame:
    """crawl, pages, rounds, hosts, mean_sources."""
    return trace.groupBy("crawl").agg(F.count("*").alias("pages"), F.count_distinct("round").alias("rounds"), F.count_distinct("host").alias("hosts"), F.avg("m").alias("mean_sources"))
