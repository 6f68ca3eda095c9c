"""Evidence of links: tagged words of anchor, target address and surroundings; vocabulary; bit vectors."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from goodcrawl.functions.formulas import gain
from goodcrawl.functions.html import link_context
from goodcrawl.functions.text import words
from goodcrawl.functions.urls import url_words
from goodcrawl.operators.ranking import numbered
from goodcrawl.sources.tables import stored

#: Features of a bit vector, at most.
MAX_FEATURES = 60


def link_evidence(tagged: bool = True, whole_words: bool = True, anchor="anchor", url="dst_url", before="before", after="after") -> Column:
    """Distinct features of one link: its anchor's words, its address's words, the words around it."""
    parts = (("a:", words(F.col(anchor))), ("u:", url_words(F.coalesce(F.col(url), F.lit("")))), ("c:", words(link_context(F.col(before), F.col(after), whole_words))))
    tag = lambda t, ws: F.transform(ws, lambda w: F.concat(F.lit(t if tagged else ""), w))
    return F.array_distinct(F.concat(*[tag(t, ws) for t, ws in parts]))


def merge_evidence(links: DataFrame, target: str = "dst", features: str = "features") -> DataFrame:
    """target, features: all features of all links to a target, each once, sorted. The pairs are made distinct before they are gathered."""
    pairs = links.select(target, F.explode(features).alias("f")).distinct()
    return pairs.groupBy(target).agg(F.sort_array(F.collect_list("f")).alias("features"))


def feature_vocabulary(examples: DataFrame, max_features: int = MAX_FEATURES, min_df: int = 2) -> DataFrame:
    """feature, df, bit: the features that most examples hold, ties by name; bit numbers them from 0."""
    df = examples.select(F.explode("features").alias("feature")).groupBy("feature").agg(F.count("*").alias("df")).where(F.col("df") >= min_df)
    top = df.orderBy(F.desc("df"), "feature").limit(max_features)
    return top.withColumn("bit", (F.row_number().over(Window.orderBy(F.desc("df"), "feature")) - 1).cast("int"))


def informative_features(examples: DataFrame, max_features: int = MAX_FEATURES, min_df: int = 3) -> DataFrame:
    """feature, gain, bit: the features that tell most of y (information gain to nine digits), ties by name."""
    per = examples.select("y", F.explode("features").alias("feature")).groupBy("feature").agg(F.sum("y").alias("p1"), F.sum(1 - F.col("y")).alias("p0"))
    n = examples.agg(F.coalesce(F.sum("y"), F.lit(0)).alias("n1"), F.coalesce(F.sum(1 - F.col("y")), F.lit(0)).alias("n0"))
    rows = per.where(F.col("p1") + F.col("p0") >= min_df).crossJoin(F.broadcast(n))
    rows = rows.select("feature", F.round(gain(*[F.col(c) for c in ("p1", "p0", "n1", "n0")]), 9).alias("gain"))
    top = rows.orderBy(F.desc("gain"), "feature").limit(max_features)
    return top.withColumn("bit", (F.row_number().over(Window.orderBy(F.desc("gain"), "feature")) - 1).cast("int"))


def all_features(examples: DataFrame) -> DataFrame:
    """feature, bit: every feature that an example holds, however rare; bit numbers them from 0 by name."""
    found = stored(examples.select(F.explode("features").alias("feature")).where("feature IS NOT NULL").distinct(), "feature-names")
    return numbered(found, F.substring("feature", 1, 4), ["feature"], "_nr").select("feature", (F.col("_nr") - 1).cast("int").alias("bit"))


def with_bits(examples: DataFrame, vocabulary: DataFrame, key: str = "dst") -> DataFrame:
    """``examples`` with bits: the numbers of a row's features in a vocabulary of any size, each once, sorted."""
    pairs = examples.select(key, F.explode("features").alias("feature")).join(vocabulary, "feature")
    bits = pairs.groupBy(key).agg(F.sort_array(F.collect_set("bit")).alias("bits"))
    return examples.join(bits, key, "left").withColumn("bits", F.coalesce("bits", F.expr("CAST(array() AS ARRAY<INT>)")))


def entries(bits):
    """Row and bit of each entry of an Arrow array of ``bits``, in order."""
    import numpy as np
    import pyarrow.compute as pc

    sizes = pc.fill_null(pc.list_value_length(bits), 0).to_numpy(zero_copy_only=False)
    return np.repeat(np.arange(len(sizes)), sizes), bits.flatten().to_numpy(zero_copy_only=False).astype(np.int64)


def by_bits(bits: Column, value, kind: str = "double") -> Column:
    """A column made in numpy: ``value`` of rows' and bits' numbers, as ``entries`` gives them, and of the number of rows."""

    def run(lists: pa.Array) -> pa.Array:
        return pa.array(value(*entries(lists), len(lists)))

    return F.arrow_udf(run, kind)(bits)


def vocabulary_list(vocabulary: DataFrame) -> list[str]:
    """Features by bit; at most ``MAX_FEATURES`` rows."""
    return [r.feature for r in vocabulary.orderBy("bit").select("feature").limit(MAX_FEATURES).collect()]


def mask_of(features: Column, vocabulary: list[str]) -> Column:
    """Bit vector of the vocabulary's features in an array; vectors of several links merge by bitwise or."""
    known = F.array(*[F.lit(f) for f in vocabulary]) if vocabulary else F.expr("CAST(array() AS ARRAY<STRING>)")
    bit = lambda f: F.call_function("shiftleft", F.lit(1).cast("long"), (F.array_position(known, f) - 1).cast("int"))
    return F.aggregate(features, F.lit(0).cast("long"), lambda m, f: F.when(F.array_contains(known, f), m.bitwiseOR(bit(f))).otherwise(m))


def has_bit(mask: Column, bit: int) -> Column:
    return mask.bitwiseAND(F.lit(1 << bit).cast("long")) != 0
