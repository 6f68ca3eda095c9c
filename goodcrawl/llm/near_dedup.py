"""Near-duplicate groups: fast similarity sketches, banding, exact verification, connected components.

Sketch. Round i hashes every shingle to a bin and a value; in rounds t..2t-1 every shingle goes to bin i - t, so no bin
stays empty. A bin keeps the least value of the first round that filled it. Coordinates of two sketches agree with the
probability that is the sets' similarity, and are concentrated around it.

Search. Rows of equal shingle sets are one class from the start. Bands of four coordinates put classes into buckets.
In three star rounds each class is compared with one class it shares buckets with: the one that shares most, the first,
the last. Links are verified and joined to components. What is left are pairs of classes that share a bucket and are still
in different components. Small buckets list them. Classes of a large bucket are described by its hub, the class that most
rows are close to: what a class has in common with the hub, and what it has beside it. Two classes that are both apart
from the hub's component are similar only if they share shingles outside the hub, which are rare, or if their sizes make
up for it; see ``meeting``. So a group of loose copies around a common text doesn't list its pairs, and no linked pair is
lost that shares a bucket (at similarity 0.8, all but 5e-8 of them do). What may still be listed are pairs of a bucket's
second group of loose copies, around another text than the hub's, that share a rare shingle and enough counts.

A pair is verified on its full shingle sets if at least ``LEAST_EQUAL`` coordinates agree; at similarity 0.8 fewer agree
with a probability under 1e-8.
"""

from __future__ import annotations

import hashlib
from collections import OrderedDict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goodcrawl.llm.common import bounded, discard, documents, numbered, only, scratch, settled, stored, without

COORDINATES = 128
BAND = 4
LEAST_EQUAL = 74
#: Shingles that are sketched together.
TOGETHER = 1_000_000
#: Sets that a verifying task keeps at hand.
KEPT_SETS = 64
#: Rows of a bucket whose pairs are listed; larger buckets take the prefix filter.
LISTED = 24
#: Shingles that are frequent enough to be looked up by broadcast, at most; the step of size classes, as a logarithm.
FREQUENT, SIZE_STEP = 10_000, 0.05

_M1, _M2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
_S = np.uint64(33)


def _mixed(x: np.ndarray) -> np.ndarray:
    """Bits of x mixed (a bijection)."""
    x = x ^ (x >> _S)
    x = x * _M1
    x = x ^ (x >> _S)
    x = x * _M2
    return x ^ (x >> _S)


def shingle_set(text: str | None, k: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the k-word shingles; of the whole sequence, if it has fewer words; empty without words."""
    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    size = min(k, len(h))
    out = np.full(len(h) - size + 1, size, np.uint64)
    for j in range(size):
        out = _mixed(out * np.uint64(0x9E3779B97F4A7C15) + h[j : len(h) - size + 1 + j])
    return np.unique(out)


def sketches(sets: list[np.ndarray], t: int = COORDINATES) -> np.ndarray:
    """One row of t coordinates for each set; rows of empty sets are 0. t is a power of two."""
    n = len(sets)
    sizes = np.array([len(s) for s in sets], np.int64)
    flat = np.concatenate(sets) if n else np.zeros(0, np.uint64)
    owner = np.repeat(np.arange(n), sizes)
    value = np.zeros(n * t, np.uint32)
    filled, least = np.zeros(n * t, bool), np.full(n * t, 0xFFFFFFFF, np.uint32)
    for i in range(2 * t):
        if not len(flat):
            break
        x = _mixed(flat ^ _mixed(np.full(1, i + 1, np.uint64)))
        bins = (x & np.uint64(t - 1)).astype(np.int64) if i < t else np.full(len(x), i - t, np.int64)
        slot = owner * t + bins
        fresh = ~filled[slot]
        slot, low = slot[fresh], (x[fresh] >> np.uint64(32)).astype(np.uint32)
        np.minimum.at(least, slot, low)
        value[slot] = least[slot] ^ np.uint32((i * 0x9E3779B1) & 0xFFFFFFFF)
        filled[slot] = True
        open_ = ~filled.reshape(n, t).all(axis=1)
        stay = open_[owner]
        flat, owner = flat[stay], owner[stay]
    return value.reshape(n, t)


def _describe(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flush(rids: list[int], sets: list[np.ndarray]) -> pa.RecordBatch:
            sk = sketches(sets)
            return pa.RecordBatch.from_arrays(
                [
                    pa.array(rids, pa.int64()),
                    pa.array([len(s) for s in sets], pa.int64()),
                    pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets], pa.binary()),
                    pa.array([x.tobytes() for x in sk], pa.binary()),
                ],
                ["rid", "n", "digest", "sketch"],
            )

        for batch in batches:
            rids, sets, size = [], [], 0
            for rid, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                s = shingle_set(text.as_py(), k)
                rids.append(rid)
                sets.append(s)
                size += len(s) + COORDINATES
                if size >= TOGETHER:
                    yield flush(rids, sets)
                    rids, sets, size = [], [], 0
            if rids:
                yield flush(rids, sets)

    return run


def _bands(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rid = batch.column(0).to_numpy()
        sk = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint32).reshape(len(rid), COORDINATES // BAND, BAND)
        key = np.full(sk.shape[:2], 1, np.uint64) * np.arange(1, sk.shape[1] + 1, dtype=np.uint64)
        for j in range(BAND):
            key = _mixed(key * np.uint64(0x9E3779B97F4A7C15) + sk[:, :, j])
        yield pa.RecordBatch.from_arrays([pa.array(key.reshape(-1).view(np.int64)), pa.array(np.repeat(rid, sk.shape[1]))], ["bucket", "rid"])


def _exploded(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rid, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                own = shingle_set(text.as_py(), k)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), rid, np.int64)), pa.array(np.full(len(own), len(own), np.int32)), pa.array(own.view(np.int64))], ["rid", "n", "shingle"])

    return run


def _alike(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        a, b = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint32).reshape(-1, COORDINATES) for i in (2, 3))
        keep = pa.array((a == b).sum(axis=1) >= LEAST_EQUAL)
        yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep)], ["a", "b"])


def _verified(k: int, percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: OrderedDict[int, np.ndarray] = OrderedDict()

        def of(rid: int, text: pa.Scalar) -> np.ndarray:
            if rid not in known:
                known[rid] = shingle_set(text.as_py(), k)
                if len(known) > KEPT_SETS:
                    known.popitem(last=False)
            known.move_to_end(rid)
            return known[rid]

        for batch in batches:
            left, right, a, b = [], [], batch.column(2), batch.column(3)
            for i, (x, y) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                p, q = of(x, a[i]), of(y, b[i])
                if min(len(p), len(q)) * 100 < percent * max(len(p), len(q)):
                    continue
                both = len(np.intersect1d(p, q, assume_unique=True))
                if 100 * both >= percent * (len(p) + len(q) - both):
                    left.append(x)
                    right.append(y)
            yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], ["a", "b"])

    return run


def components(edges: DataFrame, name: str = "component") -> DataFrame:
    """Connected components of edges (a, b): node, label (its least node), for nodes with edges only.

    Alternating star contractions: every node's larger neighbours go to its least neighbour, then its smaller ones do.
    The number of edges doesn't grow; each round is stored and the last but one is removed.
    """
    now = stored(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u != v").distinct(), name)
    state = None
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.*").where("u != v").distinct()
        after = stored(small, name)
        discard(now)
        now = after
        sums = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if sums == state:
            break
        state = sums
    return now.select(F.col("u").alias("node"), F.col("v").alias("label"))


class _Search:
    """Classes (rid, sketch), their buckets and texts; links found so far."""

    def __init__(self, classes: DataFrame, texts: DataFrame, k: int, percent: int):
        self.classes, self.texts, self.k, self.percent = classes, texts, k, percent
        bands = stored(classes.select("rid", "sketch").mapInArrow(_bands, "bucket long, rid long"), "near-bands")
        sizes = bands.groupBy("bucket").agg(F.count("*").alias("size")).where("size > 1")
        found = stored(bands.join(sizes, "bucket"), "near-shared")
        # a class that shares large buckets in many bands is close to many: a likely centre
        degree = stored(found.groupBy("rid").agg(F.sum("size").alias("degree")), "near-degrees")
        placed = found.join(degree, "rid").withColumn("hub", F.struct("degree", (-F.col("rid")).alias("k")))
        centres = placed.groupBy("bucket").agg(F.min("rid").alias("first"), F.max("rid").alias("last"), F.max("hub").alias("hub"))
        shared = found
        self.buckets = stored(shared.join(centres, "bucket").select("bucket", "rid", "size", "first", "last", (-F.col("hub.k")).alias("hub"), F.col("hub.degree").alias("degree")), "near-buckets")
        discard(bands, shared, degree)
        self.labels: DataFrame | None = None

    def labelled(self, rows: DataFrame, key: str, out: str) -> DataFrame:
        if self.labels is None:
            return rows.withColumn(out, F.col(key))
        own = self.labels.select(F.col("node").alias("_node"), F.col("label").alias("_label"))
        return rows.join(own, rows[key] == own["_node"], "left").withColumn(out, F.coalesce("_label", key)).drop("_node", "_label")

    def link(self, pairs: DataFrame) -> None:
        """Verify pairs (a, b) of classes and join their components."""
        pairs = pairs.where("a != b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        sk = self.classes.select("rid", "sketch")
        close = pairs.join(sk.select(F.col("rid").alias("a"), F.col("sketch").alias("sa")), "a").join(sk.select(F.col("rid").alias("b"), F.col("sketch").alias("sb")), "b")
        close = stored(close.select("a", "b", "sa", "sb").mapInArrow(_alike, "a long, b long"), "near-close")
        if close.isEmpty():
            return
        need = stored(close.select(F.explode(F.array("a", "b")).alias("rid")).distinct(), "near-need")
        texts = stored(only(self.texts.select("rid", "text"), need), "near-texts")
        full = close.join(texts.select(F.col("rid").alias("b"), F.col("text").alias("tb")), "b").join(texts.select(F.col("rid").alias("a"), F.col("text").alias("ta")), "a")
        links = full.select("a", "b", "ta", "tb").mapInArrow(_verified(self.k, self.percent), "a long, b long")
        if self.labels is None:
            self.labels = components(links)
        else:
            links = self.labelled(self.labelled(links, "a", "la"), "b", "lb").select(F.col("la").alias("a"), F.col("lb").alias("b"))
            merged = components(links).withColumnRenamed("node", "old").withColumnRenamed("label", "new")
            nodes = self.labels.select("node", F.col("label").alias("old")).unionByName(self.labels.select(F.col("label").alias("node"), F.col("label").alias("old")).distinct()).unionByName(merged.select(F.col("old").alias("node"), "old")).distinct()
            old = self.labels
            self.labels = stored(nodes.join(merged, "old", "left").select("node", F.coalesce("new", "old").alias("label")).where("node != label"), "near-labels")
            if hasattr(old, "_stored_at"):
                discard(old)
        discard(need, close, texts)

    def star(self, centre: str) -> None:
        """Compare each class with one centre: of its buckets' hubs, the greatest; or the first or last class it meets."""
        rows = self.labelled(self.buckets.where(f"rid != {centre}"), "rid", "lr")
        if self.labels is not None:
            rows = self.labelled(rows, centre, "lc").where("lr != lc")
        pick = {"hub": F.max_by("hub", F.struct("degree", (-F.col("hub")).alias("k"))), "first": F.min("first"), "last": F.max("last")}[centre]
        self.link(rows.groupBy("rid").agg(pick.alias("b")).select(F.col("rid").alias("a"), "b"))

    def rest(self) -> None:
        """All pairs that share a bucket and are still apart: small buckets list them, rows of large ones meet under its hub."""
        rows = self.labelled(self.buckets.select("bucket", "rid", "size", "hub", "degree"), "rid", "label")
        mixed = rows.groupBy("bucket").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo != hi").select("bucket")
        rows = stored(rows.join(mixed, "bucket"), "near-mixed")
        few = rows.where(F.col("size") <= LISTED).select("bucket", "label", "rid")
        other = few.select("bucket", F.col("label").alias("label_b"), F.col("rid").alias("b"))
        pairs = few.withColumnRenamed("rid", "a").join(other, "bucket").where("a < b AND label != label_b").select("a", "b")
        large = rows.where(F.col("size") > LISTED).drop("size", "bucket")
        # a hub's own hub, and so on: the buckets of one group come to the same one, whether or not it is in each of them
        up = stored(large.groupBy("rid").agg(F.max_by("hub", F.struct("degree", (-F.col("hub")).alias("k"))).alias("hub")), "near-hubs")
        for _ in range(2):
            up = stored(up.join(bounded(up.select(F.col("rid").alias("hub"), F.col("hub").alias("next"))), "hub").select("rid", F.col("next").alias("hub")), "near-hubs")
        many = large.select("hub", "rid", "label").distinct().join(bounded(up.select(F.col("rid").alias("hub"), F.col("hub").alias("top"))), "hub")
        many = stored(many.select(F.col("top").alias("hub"), "rid", "label").distinct(), "near-many")
        if not many.isEmpty():
            pairs = pairs.unionByName(self.meeting(many))
        self.link(pairs)

    def meeting(self, rows: DataFrame) -> DataFrame:
        """Pairs (a, b) of rows (hub, rid, label) of one hub and different labels that can be similar enough. Hubs are rows as well.

        The prefix filter: with the shingles of both sets in one order, the longer set of n has a common one among its
        first n - ceil(p n) + 1, the shorter one among its first n - ceil(2 p / (1 + p) n) + 1. The order is: shingles of
        one set alone, those outside the hub, those of the hub; rare ones first. So the first common shingle of a pair is
        outside the hub if any is. Pairs that have one there share it, and overlap by what both have inside at most, and
        by what both share with others outside. Pairs that have none overlap by what both have of the hub at most; this
        bounds the size of the partner that either can have, so the many rows of the hub's own component are met by size,
        and rows that no size fits meet none.
        """
        p = self.percent
        sets = stored(only(self.texts.select("rid", "text"), rows.select("rid").distinct()).mapInArrow(_exploded(self.k), "rid long, n int, shingle long"), "near-shingles")
        counts = stored(sets.groupBy("shingle").agg(F.count("*").alias("df")).where("df > 1"), "near-counts")
        shared = stored(_with_counts(sets, counts), "near-counted")
        inside = bounded(shared.join(bounded(rows.select(F.col("hub").alias("rid")).distinct()), "rid").select(F.col("rid").alias("hub"), "shingle", F.lit(True).alias("inside")))
        home = bounded(rows.select(F.col("rid").alias("hub"), F.col("label").alias("home")).distinct().join(bounded(rows.select("hub").distinct()), "hub"))
        placed = shared.join(rows.join(home, "hub"), "rid").join(inside, ["hub", "shingle"], "left").withColumn("inside", F.col("inside").isNotNull())
        each = Window.partitionBy("hub", "rid")
        placed = placed.withColumns({"place": F.row_number().over(each.orderBy("inside", "df", "shingle")), "met": F.count("*").over(each), "common": F.count_if("inside").over(each)})
        n = F.col("n")
        pos = n - F.col("met") + F.col("place") - 1
        first = placed.where(pos <= n - F.ceil(n * p / 100))
        first = stored(first.select("hub", "shingle", "rid", "label", "home", "n", "inside", "common", (F.col("met") - F.col("common")).alias("beside"), (pos <= n - F.ceil(n * 2 * p / (100 + p))).alias("short")), "near-first")
        side = lambda rows, k: rows.select("hub", "shingle", *["bin"] * ("bin" in rows.columns), *[F.col(c).alias(c + k) for c in ("rid", "label", "n", "common", "beside")])
        ordered = (F.col("n_a") < F.col("n_b")) | ((F.col("n_a") == F.col("n_b")) & (F.col("rid_a") < F.col("rid_b")))
        alike = (F.col("label_a") != F.col("label_b")) & ordered & (F.col("n_a") * 100 >= F.col("n_b") * p)
        enough = lambda most: most * (100 + p) >= (F.col("n_a") + F.col("n_b")) * p
        both = F.least("common_a", "common_b")
        # pairs with a common shingle outside the hub
        out = first.where(~F.col("inside"))
        out = out.join(out.groupBy("hub", "shingle").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo != hi").select("hub", "shingle"), ["hub", "shingle"])
        pairs = side(out.where("short"), "_a").join(side(out, "_b"), ["hub", "shingle"]).where(alike & enough(both + F.least("beside_a", "beside_b")))
        # pairs without: the shorter row by its size, the longer one by the sizes it can meet
        step = lambda size: F.floor(F.log(size.cast("double")) / SIZE_STEP)
        core = first.where("inside")
        small = core.where(F.col("short") & (F.col("common") * (100 + p) >= 2 * p * n)).withColumn("bin", step(n))
        least, most = F.ceil(n * p / 100), F.least(n, F.floor((F.col("common") * (100 + p) - n * p) / p))
        large = core.where(most >= least).withColumn("bin", F.explode(F.sequence(step(least), step(most))))
        strange = F.col("label") != F.col("home")
        for s, w in ((small.where(strange), large), (small.where(~strange), large.where(strange))):
            met = side(s, "_a").join(side(w, "_b"), ["hub", "shingle", "bin"]).where(alike & enough(both))
            pairs = pairs.select("rid_a", "rid_b").unionByName(met.select("rid_a", "rid_b"))
        return pairs.select(F.col("rid_a").alias("a"), F.col("rid_b").alias("b")).distinct()


def _with_counts(sets: DataFrame, counts: DataFrame) -> DataFrame:
    """sets (rid, n, shingle) with df, for the shingles of ``counts``.

    A shingle that holds more than one in ``FREQUENT`` of the rows is looked up by broadcast: there are fewer than
    ``FREQUENT`` such shingles, whatever the table, and none of the others is a large part of a task.
    """
    total = sets.count()
    often = F.col("df") * FREQUENT > total
    marked = sets.join(F.broadcast(counts.where(often).withColumnRenamed("df", "hot")), "shingle", "left")
    rest = marked.where("hot IS NULL").drop("hot").join(counts.where(~often), "shingle")
    return rest.unionByName(marked.where("hot IS NOT NULL").withColumnRenamed("hot", "df"))


def near_groups(rows: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """rows: a stored table of rid, doc_id, text -> rid, doc_id, n_shingles, component_id, stays.

    Two rows are linked if 100 * intersection >= ``percent`` * union of their k-word shingle sets. component_id is the
    least doc_id of the component (null only if all are null); one row of it stays, that of least doc_id (null last), then
    of least rid, also among repeated rows. Rows without words are components of their own and stay. ``percent`` is 80
    or more: the bands are set for it.
    """
    if percent < 80:
        raise ValueError("the bands are set for a similarity of 0.8 or more")
    described = rows.select("rid", "text").mapInArrow(_describe(k), "rid long, n long, digest binary, sketch binary")
    described = stored(described, "near-sketches")
    wordy = described.where("n > 0")
    heads_table = heads = stored(wordy.groupBy("digest").agg(F.min("rid").alias("rid")), "near-digests")  # stored, so that the join below can split a hot digest
    of_class = stored(wordy.select(F.col("rid").alias("member"), "digest").join(heads, "digest").select("member", F.col("rid").alias("head")), "near-classes")
    heads = of_class.select(F.col("head").alias("rid")).distinct()
    classes = stored(described.join(heads, "rid", "left_semi").select("rid", "sketch"), "near-heads")
    search = _Search(classes, rows, k, percent)
    for centre in ("hub", "first", "last"):
        search.star(centre)
    search.rest()
    member = search.labelled(of_class, "head", "component").select(F.col("member").alias("rid"), "component")
    out = described.select("rid", "n").join(rows.select("rid", "doc_id"), "rid").join(member, "rid", "left").withColumn("component", F.coalesce("component", "rid"))
    out = stored(out, "near-rows")
    discard(search.buckets, classes, heads_table, of_class)
    best = out.groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "rid")).alias("best"))
    return out.join(best, "component").select("rid", "doc_id", F.col("n").alias("n_shingles"), F.col("best.doc_id").alias("component_id"), (F.col("rid") == F.col("best.rid")).alias("stays"))


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row of ``documents``; 4-word shingles, similarity 0.8.

    Null, empty and blank texts have 0 shingles and are linked with nothing; a null doc_id is greater than all others and
    is never kept; repeated rows are one class and each has its row; an empty table gives no rows; very long texts are
    read whole, one at a time beyond a batch of ``TOGETHER`` shingles; further columns are ignored.
    """
    with scratch() as own:
        rows = numbered(documents(spark, sf_dir), {"doc_id": "doc_id", "text": "text"}, "near")
        found = near_groups(rows, k=4, percent=80)
        return settled(found.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)).alias("kept")), "near-result", own)


def keep_one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one row of each near-duplicate group; columns as they are, whatever their names."""
    with scratch() as own:
        rows = numbered(docs, {"doc_id": id_col, "text": text_col, "row": F.struct(*[docs[c] for c in docs.columns if c != text_col])}, "near-rows")
        gone = stored(near_groups(rows, k, percent).where(~F.col("stays")).select("rid"), "near-gone")
        own.drop(rows, gone)
    kept = without(rows, gone)
    return kept.select(*[F.col("text").alias(c) if c == text_col else F.col(f"row.`{c}`").alias(c) for c in docs.columns])
