"""Approximate nearest neighbours: a hierarchical navigable small-world graph per shard, shard results merged.

Equal vectors are one node, which carries the least ids of its vectors: as many as an answer can name, so copies don't
fill neighbour lists. Nodes are dealt to shards of bounded size. A shard's graph is flat arrays (vectors, and for each
level a table of neighbour numbers), built by inserting batches, each searched on the graph so far. Inner product is
searched as distance: vectors get one more component that makes all of a shard's norms equal, queries get 0 there.

Queries are searched on every shard, in blocks: a task holds one shard's graph and one block of queries, searches a few
queries at a time and keeps each one's best. Found nodes are scored again in double precision on the original vectors, and
each query's best over all shards are kept. Shards and blocks are large, so what is shuffled (each graph once a block, each
query once a shard) stays small beside the searches themselves.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components, and rows of a null id, take no
part; vectors of another length are graphs of their own and are compared among themselves; equal vectors are all found, by
their least ids; of several rows of one id each vector is found, and each pair of ids answers once, with its best score;
ties go to the smaller vec_id; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goodcrawl.llm.common import scratch, settled, ship, stored

#: Nodes of a shard, about; queries of a block, at most about.
SHARD_NODES = 32_768
BLOCK_QUERIES = 16_384
#: Cells of the table of visited nodes (queries searched together times nodes), at most about.
VISITED = 1 << 23
#: Neighbours of a node on the upper levels (twice as many on the lowest), and the width of the searches.
M = 16
EF_BUILD, EF_SEARCH = 64, 256
LEVEL_SHARE = 16  # one node in so many is on the next level as well
INDEX = "shard long, nodes int, dim int, vectors binary, ids array<array<long>>, levels binary, graph binary"


def _lift(vectors: np.ndarray) -> np.ndarray:
    """Vectors with the component that makes all norms equal: nearest by distance is then largest by inner product."""
    squares = (vectors**2).sum(axis=1)
    extra = np.sqrt(np.maximum(squares.max(initial=0.0) - squares, 0.0))
    return np.concatenate([vectors, extra[:, None]], axis=1).astype(np.float32)


def beam(points: np.ndarray, graph: np.ndarray, queries: np.ndarray, start: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Best ``width`` nodes for each query on one level, by inner product of lifted points, all queries in step.

    graph: neighbours of each node, -1 for none. start: entry nodes of each query. Every step opens the best node of each
    query that isn't open yet, until a query's best ones are all open.
    """
    q, n = len(queries), len(points)
    seen = np.zeros((q, n), bool)
    ids = np.full((q, width), -1, np.int32)
    score = np.full((q, width), -np.inf, np.float32)
    opened = np.ones((q, width), bool)
    rows = np.arange(q)

    def take(fresh: np.ndarray, who: np.ndarray) -> None:
        ok = fresh >= 0
        ok &= ~seen[who[:, None], np.where(ok, fresh, 0)]
        for_row, col = np.nonzero(ok)
        seen[who[for_row], fresh[for_row, col]] = True
        s = np.full(fresh.shape, -np.inf, np.float32)
        s[for_row, col] = np.einsum("ij,ij->i", points[fresh[for_row, col]], queries[who[for_row]])
        all_s = np.concatenate([score[who], s], axis=1)
        keep = np.argpartition(-all_s, width - 1, axis=1)[:, :width]
        all_i = np.concatenate([ids[who], np.where(ok, fresh, -1)], axis=1)
        all_o = np.concatenate([opened[who], ~ok], axis=1)
        score[who], ids[who], opened[who] = np.take_along_axis(all_s, keep, 1), np.take_along_axis(all_i, keep, 1), np.take_along_axis(all_o, keep, 1)

    take(_distinct(start), rows)
    live = rows
    while len(live):
        best = np.where(opened[live], -np.inf, score[live]).argmax(axis=1)
        todo = ~opened[live, best]
        live, best = live[todo], best[todo]
        if not len(live):
            break
        opened[live, best] = True
        take(graph[ids[live, best]], live)
    order = np.argsort(-score, axis=1, kind="stable")
    return np.take_along_axis(ids, order, 1), np.take_along_axis(score, order, 1)


def _distinct(rows: np.ndarray) -> np.ndarray:
    """Repeated entries of a row become -1."""
    out = np.sort(rows, axis=1)
    out[:, 1:][out[:, 1:] == out[:, :-1]] = -1
    return out


def _choose(points: np.ndarray, node: np.ndarray, found: np.ndarray, m: int) -> np.ndarray:
    """Up to m of the found nodes of each row, nearest first: one that is nearer to a chosen one than to the node waits, and fills up what stays free."""
    n, k = found.shape
    valid = (found >= 0) & (found != node[:, None])
    own = points[np.where(valid, found, 0)]
    near = np.where(valid, np.einsum("nkd,nd->nk", own, points[node]), -np.inf)
    order = np.argsort(-near, axis=1, kind="stable")
    found, near = np.take_along_axis(np.where(valid, found, -1), order, 1), np.take_along_axis(near, order, 1)
    own = points[np.where(found >= 0, found, 0)]
    between = np.einsum("nid,njd->nij", own, own)
    chosen = np.zeros((n, k), bool)
    for j in range(k):
        blocked = (chosen & (between[:, j, :] > near[:, j, None])).any(axis=1)
        chosen[:, j] = (found[:, j] >= 0) & ~blocked & (chosen.sum(axis=1) < m)
    rank = np.where(found < 0, 2 * k, np.where(chosen, 0, k)) + np.arange(k)
    pick = np.argsort(rank, axis=1)[:, :m]
    return np.take_along_axis(found, pick, 1)


class SmallWorld:
    """The graph of one shard: ``levels`` (the top level of each node) and ``graph``, one neighbour table for each level."""

    def __init__(self, points: np.ndarray, levels: np.ndarray, graph: list[np.ndarray]):
        self.points, self.levels, self.graph = points, levels, graph

    @classmethod
    def build(cls, vectors: np.ndarray, seed: int = 11) -> SmallWorld:
        points, n = _lift(vectors), len(vectors)
        draw = np.random.default_rng(seed).random(n)
        levels = np.minimum((-np.log(np.maximum(draw, 1e-12)) / math.log(LEVEL_SHARE)).astype(np.int8), 6)
        order = np.argsort(-levels, kind="stable")  # nodes of high levels first
        top = int(levels.max(initial=0))
        graph = [np.full((n, 2 * M if lv == 0 else M), -1, np.int32) for lv in range(top + 1)]
        self = cls(points, levels, graph)
        done = 0
        while done < n:
            batch = order[done : done + max(1, min(done, 256) if done else 1)]
            if done:
                self._insert(batch, order[0])
            done += len(batch)
        return self

    def _insert(self, batch: np.ndarray, entry: int) -> None:
        start = np.full((len(batch), 1), entry, np.int32)
        for lv in range(len(self.graph) - 1, -1, -1):
            found, _ = beam(self.points, self.graph[lv], self.points[batch], start, EF_BUILD)
            on = self.levels[batch] >= lv
            if on.any():
                own = batch[on]
                mates = np.broadcast_to(own, (len(own), len(own))) if len(own) > 1 else np.zeros((1, 0), np.int32)
                if mates.shape[1] > 32:  # of the batch itself, the nearest ones
                    s = self.points[own] @ self.points[own].T
                    mates = own[np.argpartition(-s, 32, axis=1)[:, :32]]
                links = _choose(self.points, own, _distinct(np.concatenate([found[on], mates], axis=1).astype(np.int32)), M)
                self.graph[lv][own, :M] = links
                self._back(lv, own, links)
            start = found[:, :8]

    def _back(self, lv: int, own: np.ndarray, links: np.ndarray) -> None:
        """Links the other way; a full list is chosen anew."""
        table = self.graph[lv]
        src, dst = np.repeat(own, links.shape[1]), links.reshape(-1)
        src, dst = src[dst >= 0], dst[dst >= 0]
        by = np.argsort(dst, kind="stable")
        src, dst = src[by], dst[by]
        nodes, first, count = np.unique(dst, return_index=True, return_counts=True)
        wide = np.full((len(nodes), int(count.max(initial=0))), -1, np.int32)
        wide[np.repeat(np.arange(len(nodes)), count), np.arange(len(dst)) - np.repeat(first, count)] = src
        both = _distinct(np.concatenate([table[nodes], wide], axis=1))
        fits = (both >= 0).sum(axis=1) <= table.shape[1]
        packed = -np.sort(-both, axis=1)[:, : table.shape[1]]
        table[nodes[fits]] = packed[fits]
        if (~fits).any():
            table[nodes[~fits]] = _choose(self.points, nodes[~fits], both[~fits], table.shape[1])

    def search(self, queries: np.ndarray, width: int = EF_SEARCH) -> np.ndarray:
        """Node numbers, -1 for none, best first."""
        if not len(self.points) or not len(queries):
            return np.zeros((len(queries), 0), np.int32)
        lifted = np.concatenate([queries, np.zeros((len(queries), 1))], axis=1).astype(np.float32)
        entry = int(np.argsort(-self.levels, kind="stable")[0])
        start = np.full((len(queries), 1), entry, np.int32)
        for lv in range(len(self.graph) - 1, 0, -1):
            start, _ = beam(self.points, self.graph[lv], lifted, start, 8)
        return beam(self.points, self.graph[0], lifted, start, min(max(width, 1), max(len(self.points), 1)))[0]


def usable(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """vec_id, v (array<double>): rows whose vector isn't null, empty or zero and holds only finite numbers; a null id takes no part."""
    v = vectors[vector_col].cast("array<double>")
    rows = vectors.select(vectors[id_col].cast("long").alias("vec_id"), v.alias("v")).where("vec_id IS NOT NULL AND v IS NOT NULL")
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.where(F.coalesce(fine, F.lit(False)) & F.exists("v", lambda x: x != 0))


def build_index(rows: DataFrame, k: int, shard_nodes: int = SHARD_NODES) -> DataFrame:
    """rows: vec_id, v -> one row for each shard (INDEX), stored.

    Each node keeps its k + 1 least ids: an answer of k can't name more of equal vectors, whether or not the query is one.
    """
    zero = F.transform("v", lambda x: x + 0.0)  # -0.0 and 0.0 are one
    least = Window.partitionBy("v").orderBy("vec_id")
    few = rows.select("vec_id", zero.alias("v")).withColumn("r", F.row_number().over(least)).where(F.col("r") <= k + 1)
    nodes = stored(few.groupBy("v").agg(F.sort_array(F.collect_list("vec_id")).alias("ids")), "ann-nodes")
    shards = max(1, math.ceil(nodes.count() / shard_nodes))
    dealt = nodes.withColumn("shard", F.pmod(F.xxhash64("v"), F.lit(shards)))

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("ids", key=lambda s: s.map(lambda x: x[0]))
        out = []
        for dim, part in pdf.groupby(pdf["v"].map(len)):  # vectors of other lengths are graphs of their own
            vectors = np.array(part["v"].tolist(), np.float64)
            world = SmallWorld.build(vectors)
            out.append((int(part["shard"].iloc[0]), len(part), int(dim), vectors.tobytes(), part["ids"].tolist(), world.levels.tobytes(), b"".join(g.tobytes() for g in world.graph)))
        return pd.DataFrame(out, columns=["shard", "nodes", "dim", "vectors", "ids", "levels", "graph"])

    return stored(dealt.groupBy("shard").applyInPandas(build, INDEX), "ann-index")


def load_world(row) -> tuple[SmallWorld, np.ndarray]:
    vectors = np.frombuffer(row["vectors"], np.float64).reshape(row["nodes"], row["dim"])
    levels = np.frombuffer(row["levels"], np.int8)
    flat, graph, at = np.frombuffer(row["graph"], np.int32), [], 0
    for lv in range(int(levels.max(initial=0)) + 1):
        width = 2 * M if lv == 0 else M
        graph.append(flat[at : at + row["nodes"] * width].reshape(row["nodes"], width))
        at += row["nodes"] * width
    return SmallWorld(_lift(vectors), levels, graph), vectors


def search(index: DataFrame, queries: DataFrame, k: int, width: int = EF_SEARCH, block_queries: int = BLOCK_QUERIES) -> DataFrame:
    """queries: vec_id, v -> query_id, rank, vec_id, score: the k best found, without the query's own row.

    Ties go to the smaller vec_id. Fewer candidates give fewer rows. A query's vector is compared with vectors of its own
    length only. Queries of one id are one query if their vectors are equal, and are each answered otherwise.
    """
    spark = index.sparkSession
    ship(spark)
    blocks = max(1, math.ceil(queries.count() / block_queries))
    shards = index.select("shard").distinct()
    asked = queries.select(F.col("vec_id").alias("query_id"), "v", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("block"))
    asked = asked.withColumn("shard", F.explode(F.array(*[F.lit(r.shard).cast("long") for r in shards.collect()]))) if not shards.isEmpty() else asked.withColumn("shard", F.lit(0).cast("long")).limit(0)
    held = index.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))

    def run(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        found: list[pd.DataFrame] = []
        for row in right.to_dict("records"):
            own = left[left["v"].map(len) == row["dim"]]
            if not len(own):
                continue
            world, vectors = load_world(row)
            q = np.array(own["v"].tolist(), np.float64)
            some = max(16, min(256, VISITED // max(1, row["nodes"])))
            for a in range(0, len(q), some):
                part, who = q[a : a + some], own["query_id"].to_numpy()[a : a + some]
                nodes = world.search(part, max(width, 2 * k))
                at, col = np.nonzero(nodes >= 0)
                hit = nodes[at, col]
                score = (vectors[hit] * part[at]).sum(axis=1)
                ids = [row["ids"][h] for h in hit]
                n = np.array([len(x) for x in ids], np.int64)
                flat = np.concatenate([np.asarray(x, np.int64) for x in ids]) if len(ids) else np.zeros(0, np.int64)
                out = pd.DataFrame({"query_id": np.repeat(who[at], n), "vec_id": flat, "score": np.repeat(score, n)})
                out = out[out["query_id"] != out["vec_id"]].drop_duplicates(["query_id", "vec_id"])
                found.append(out.sort_values(["query_id", "score", "vec_id"], ascending=[True, False, True]).groupby("query_id").head(k))
        return pd.concat(found) if found else pd.DataFrame({"query_id": [], "vec_id": [], "score": []}).astype({"query_id": "int64", "vec_id": "int64"})

    hits = asked.groupBy("shard", "block").cogroup(held.groupBy("shard", "block")).applyInPandas(run, "query_id long, vec_id long, score double")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    hits = hits.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    return hits.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def exact_search(rows: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Brute force in the same form, for measuring recall on small tables."""
    pairs = queries.select(F.col("vec_id").alias("query_id"), F.col("v").alias("q")).join(rows, F.size("q") == F.size("v")).where("query_id != vec_id")
    scored = pairs.withColumn("score", F.aggregate(F.zip_with("q", "v", lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b))
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return scored.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op8_hnsw(spark: SparkSession, sf_dir: str) -> DataFrame:
    """query_id, rank, vec_id, score: the 20 nearest of every row of ``embeddings`` whose vec_id is divisible by 20."""
    rows = usable(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    with scratch() as own:
        return settled(search(build_index(rows, 20), rows.where("vec_id % 20 = 0"), 20), "ann-result", own)
