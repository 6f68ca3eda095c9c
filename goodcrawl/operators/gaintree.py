"""A decision tree on present/absent features by gain ratio, grown level by level, with smoothed leaf confidence.

Each level is one aggregation over (node, feature, class) counts of all examples; the driver gets at most
nodes x features rows of counts and chooses the splits. The tree becomes one nested expression over a row's bit vector.
Over ``bits`` (lists of feature numbers, for vocabularies of any size) splits are chosen before the driver, which gets a row
for each node, and rows are walked down in numpy.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goodcrawl.functions.formulas import gain, gain_ratio, laplace_confidence
from goodcrawl.operators.linkfeat import by_bits, entries, has_bit
from goodcrawl.sources.tables import stored


#: Kinds of examples (bit vectors and classes) that are counted in numpy, at most; beyond it a level is an aggregation.
COUNTED_HERE = 300_000


@dataclass
class Tree:
    """nodes: id -> {n0, n1, bit, yes, no}; bit is missing at leaves. Node 0 is the root.

    A tree over ``bits`` is wide: its columns take lists of bits, its vocabulary has the names of the bits it asks for.
    """

    vocabulary: list[str] | dict[int, str]
    nodes: dict[int, dict] = field(default_factory=dict)
    wide: bool = False

    def _walk(self, mask: Column, at: int, leaf) -> Column:
        n = self.nodes[at]
        if "bit" not in n:
            return leaf(at, n)
        return F.when(has_bit(mask, n["bit"]), self._walk(mask, n["yes"], leaf)).otherwise(self._walk(mask, n["no"], leaf))

    def leaf_of(self, mask: Column) -> Column:
        if self.wide:
            return by_bits(mask, lambda *at: self.leaves_of_entries(*at).astype("int32"), "int")
        return self._walk(mask, 0, lambda i, n: F.lit(i))

    def confidence(self, mask: Column, lam: float = 1.0) -> Column:
        """Smoothed share of class 1 at the row's leaf."""
        if self.wide:
            return by_bits(mask, lambda *at: self._confidence_at(self.leaves_of_entries(*at), lam))
        return self._walk(mask, 0, lambda i, n: laplace_confidence(F.lit(float(n["n1"])), F.lit(float(n["n0"] + n["n1"])), lam))

    def confidence_of(self, masks, lam: float = 1.0):
        """``confidence`` of a numpy array of bit vectors."""
        return self._confidence_at(self.leaves_of(masks), lam)

    def _confidence_at(self, leaf, lam: float):
        import numpy as np

        by_leaf = np.zeros(len(self.nodes))
        for i in np.unique(leaf).tolist():
            n = self.nodes[i]
            by_leaf[i] = (n["n1"] + lam) / (n["n0"] + n["n1"] + 2 * lam)
        return by_leaf[leaf]

    def leaves_of(self, masks):
        """``leaf_of`` of a numpy array of bit vectors."""
        import numpy as np

        out, open_ = np.zeros(len(masks), np.int64), [(0, np.arange(len(masks)))]
        while open_:
            i, rows = open_.pop()
            n = self.nodes[i]
            if "bit" in n:
                on = masks[rows] >> n["bit"] & 1 == 1
                open_ += [(n["yes"], rows[on]), (n["no"], rows[~on])]
            else:
                out[rows] = i
        return out

    def leaves_of_entries(self, row, bit, rows: int):
        """``leaf_of`` of rows whose bits are given as entries (row, bit) in order: each level looks for one entry of a row."""
        import numpy as np

        asked, yes, no = (np.array([self.nodes[i].get(x, -1) for i in range(len(self.nodes))]) for x in ("bit", "yes", "no"))
        width = max(bit.max(initial=0), asked.max()) + 1
        held, out = np.append(row * width + bit, -1), np.zeros(rows, np.int64)
        while len(inner := np.flatnonzero(asked[out] >= 0)):
            at = out[inner]
            key = inner * width + asked[at]
            out[inner] = np.where(held[np.searchsorted(held[:-1], key)] == key, yes[at], no[at])
        return out

    def depth(self, at: int = 0) -> int:
        n = self.nodes[at]
        return 0 if "bit" not in n else 1 + max(self.depth(n["yes"]), self.depth(n["no"]))

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(i, self.vocabulary[n["bit"]] if "bit" in n else None, n.get("yes"), n.get("no"), n["n0"], n["n1"]) for i, n in sorted(self.nodes.items())]
        return spark.createDataFrame(rows, "node int, feature string, yes int, no int, n0 long, n1 long")


def _entropy(a: float, b: float) -> float:
    n = a + b
    return -sum(x / n * math.log2(x / n) for x in (a, b) if x > 0) if n else 0.0


def split_value(p1: int, p0: int, n1: int, n0: int, criterion: str = "gain_ratio") -> float:
    """Worth of a split of (n1, n0) into present (p1, p0) and absent, to 12 digits."""
    n, p = n1 + n0, p1 + p0
    won = _entropy(n1, n0) - p / n * _entropy(p1, p0) - (n - p) / n * _entropy(n1 - p1, n0 - p0)
    if criterion == "info_gain":
        return round(won, 12)
    parts = _entropy(p, n - p)
    return round(won / parts, 12) if parts else 0.0


def fit_tree(examples: DataFrame, vocabulary: list[str] | DataFrame, criterion: str = "gain_ratio", max_depth: int = 12, min_leaf: int = 2) -> Tree:
    """examples: mask, y. Equal examples are counted once with their number; up to ``COUNTED_HERE`` such rows, as counted, go to the driver, which
    splits them in numpy. Ties go to the feature first by name.

    As in the usual form of the criterion, only splits of at least mean gain compete by gain ratio. Of examples with
    ``bits`` in place of ``mask`` the vocabulary is a table (feature, bit) of any size, numbered by name.
    """
    if "bits" in examples.columns:
        return _fit_wide(examples.select("y", "bits"), vocabulary, criterion, max_depth, min_leaf)
    counted = stored(examples.groupBy("mask", "y").agg(F.count("*").alias("n")), "counted")  # every level reads them
    tree = Tree(vocabulary)
    root = {r.y: r.n for r in counted.groupBy("y").agg(F.sum("n").alias("n")).collect()}
    tree.nodes[0] = {"n0": root.get(0, 0), "n1": root.get(1, 0)}
    open_ = [0]
    bits = F.array(*[F.struct(F.lit(i).alias("bit"), has_bit(F.col("mask"), i).alias("on")) for i in range(len(vocabulary))])
    here = [c.to_numpy() for c in counted.select("mask", F.col("y").cast("long"), "n").toArrow().columns] if counted.count() <= COUNTED_HERE else None
    for _ in range(max_depth):
        open_ = [i for i in open_ if min(tree.nodes[i]["n0"], tree.nodes[i]["n1"]) > 0 and tree.nodes[i]["n0"] + tree.nodes[i]["n1"] >= 2 * min_leaf]
        if not open_ or not vocabulary:
            break
        present: dict[int, dict[int, list[int]]] = {i: {} for i in open_}
        if here:
            _count_here(tree, *here, present, len(vocabulary))
        else:
            rows = counted.withColumn("node", tree.leaf_of(F.col("mask"))).where(F.col("node").isin(open_))
            rows = rows.select("node", "y", "n", F.explode(F.transform(F.filter(bits, lambda b: b["on"]), lambda b: b["bit"])).alias("bit"))
            for r in rows.groupBy("node", "bit", "y").agg(F.sum("n").alias("n")).collect():
                present[r.node].setdefault(r.bit, [0, 0])[r.y] = r.n
        nxt = []
        for i in open_:
            n0, n1 = tree.nodes[i]["n0"], tree.nodes[i]["n1"]
            fits = {b: c for b, c in present[i].items() if sum(c) >= min_leaf and n0 + n1 - sum(c) >= min_leaf}
            gains = {b: split_value(c[1], c[0], n1, n0, "info_gain") for b, c in fits.items()}
            gains = {b: g for b, g in gains.items() if g > 0}
            if not gains:
                continue
            mean = sum(gains.values()) / len(gains)
            worth = {b: split_value(fits[b][1], fits[b][0], n1, n0, criterion) for b, g in gains.items() if g >= mean - 1e-12}
            best = min(worth, key=lambda b: (-worth[b], vocabulary[b]))
            p0, p1 = fits[best]
            yes, no = len(tree.nodes), len(tree.nodes) + 1
            tree.nodes[i] |= {"bit": best, "yes": yes, "no": no}
            tree.nodes[yes], tree.nodes[no] = {"n0": p0, "n1": p1}, {"n0": n0 - p0, "n1": n1 - p1}
            nxt += [yes, no]
        open_ = nxt
    return tree


def _fit_wide(examples: DataFrame, vocabulary: DataFrame, criterion: str, max_depth: int, min_leaf: int) -> Tree:
    """``fit_tree`` over bits. A level's counts of (node, feature) are stored; of each node the best split comes to the driver."""
    tree = Tree({}, wide=True)
    root = {r.y: r.n for r in examples.groupBy("y").agg(F.count("*").alias("n")).collect()}
    tree.nodes[0] = {"n0": root.get(0, 0), "n1": root.get(1, 0)}
    open_ = [0]
    p1, p0, n1, n0 = cells = [F.col(c) for c in ("p1", "p0", "n1", "n0")]
    for _ in range(max_depth):
        open_ = [i for i in open_ if min(tree.nodes[i]["n0"], tree.nodes[i]["n1"]) > 0 and tree.nodes[i]["n0"] + tree.nodes[i]["n1"] >= 2 * min_leaf]
        if not open_:
            break
        counts = examples.mapInArrow(_count_entries(tree, open_), "node int, bit int, n1 long, n0 long, p1 long, p0 long")
        counts = counts.groupBy("node", "bit", "n1", "n0").agg(F.sum("p1").alias("p1"), F.sum("p0").alias("p0"))
        fits = counts.where((p1 + p0 >= min_leaf) & (n1 + n0 - p1 - p0 >= min_leaf))
        fits = stored(fits.withColumn("gain", F.round(gain(*cells), 12)).where("gain > 0"), "splits")
        if criterion == "info_gain":
            worth = fits.withColumn("worth", F.col("gain"))
        else:
            mean = fits.groupBy("node").agg((F.sum(F.col("gain").cast("decimal(28,12)")).cast("double") / F.count("*")).alias("mean"))
            worth = fits.join(F.broadcast(mean), "node").where(F.col("gain") >= F.col("mean") - 1e-12).withColumn("worth", F.round(gain_ratio(*cells), 12))
        best = worth.groupBy("node").agg(F.max(F.struct("worth", (-F.col("bit")).alias("first"), "p1", "p0")).alias("b"))
        nxt = []
        for r in sorted(best.select("node", "b.*").collect(), key=lambda r: open_.index(r.node)):
            yes, no, of = len(tree.nodes), len(tree.nodes) + 1, tree.nodes[r.node]
            of |= {"bit": -r.first, "yes": yes, "no": no}
            tree.nodes[yes], tree.nodes[no] = {"n0": r.p0, "n1": r.p1}, {"n0": of["n0"] - r.p0, "n1": of["n1"] - r.p1}
            nxt += [yes, no]
        open_ = nxt
    asked = sorted({n["bit"] for n in tree.nodes.values() if "bit" in n})
    tree.vocabulary = {r.bit: r.feature for r in vocabulary.where(F.col("bit").isin(asked)).collect()}
    return tree


def _count_entries(tree: Tree, open_: list[int]):
    """Of a batch's rows at open nodes: node, bit, the node's examples of both classes, and those that hold the bit here."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        totals = {c: np.array([tree.nodes[i][c] for i in range(len(tree.nodes))]) for c in ("n1", "n0")}
        for batch in batches:
            y = batch.column("y").to_numpy(zero_copy_only=False).astype(np.int64)
            row, bit = entries(batch.column("bits"))
            node = tree.leaves_of_entries(row, bit, len(y))
            at = np.isin(node, open_)[row]
            row, bit = row[at], bit[at]
            width = bit.max(initial=0) + 1
            cell, where = np.unique(node[row] * width + bit, return_inverse=True)
            p1 = np.bincount(where, y[row], len(cell)).astype(np.int64)
            p0 = np.bincount(where, minlength=len(cell)) - p1
            node, bit = cell // width, cell % width
            columns = [node.astype(np.int32), bit.astype(np.int32), totals["n1"][node], totals["n0"][node], p1, p0]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["node", "bit", "n1", "n0", "p1", "p0"])

    return run


def _count_here(tree: Tree, masks, y, n, present: dict[int, dict[int, list[int]]], bits: int) -> None:
    """Fills in node -> bit -> examples of both classes that hold the bit."""
    import numpy as np

    node = tree.leaves_of(masks)
    held = np.isin(node, list(present))
    cell, masks, n = node[held] * 2 + y[held], masks[held], n[held]
    for bit in range(bits):
        on = masks >> bit & 1 == 1
        found = np.bincount(cell[on], n[on], 2 * len(tree.nodes)).astype(np.int64).reshape(-1, 2)
        for i in present:
            if found[i].any():
                present[i][bit] = found[i].tolist()


# Deviations of the normal law for error estimates.
DEVIATIONS = {0.25: 0.6744897501960817, 0.1: 1.2815515655446004, 0.05: 1.6448536269514722}


def pessimistic_errors(errors: float, n: float, cf: float = 0.25) -> float:
    """Upper estimate of a leaf's errors at confidence ``cf``."""
    if n == 0:
        return 0.0
    z, f = DEVIATIONS[cf], errors / n
    return n * (f + z * z / (2 * n) + z * math.sqrt(f / n - f * f / n + z * z / (4 * n * n))) / (1 + z * z / n)


def prune_pessimistic(tree: Tree, cf: float = 0.25) -> Tree:
    """A copy whose subtrees are leaves where their estimated errors aren't fewer than one leaf's."""
    out = Tree(tree.vocabulary, {i: dict(n) for i, n in tree.nodes.items()})

    def errors(i: int) -> float:
        n = out.nodes[i]
        as_leaf = pessimistic_errors(min(n["n0"], n["n1"]), n["n0"] + n["n1"], cf)
        if "bit" not in n:
            return as_leaf
        below = errors(n["yes"]) + errors(n["no"])
        if as_leaf <= below + 1e-9:
            for k in ("bit", "yes", "no"):
                n.pop(k)
            return as_leaf
        return below

    errors(0)
    return out
