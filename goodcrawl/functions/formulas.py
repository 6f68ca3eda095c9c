"""The formulas: selection values, term weights, leaf confidence, gain ratio; as columns, and under SQL names."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def selection_value(r, n, big_r, big_n, form: str = "psv") -> Column:
    """Weight of a term in r of R positive and n of N judged documents.

    The log odds with halves added (``rsj``); times the difference of the term's rates in positives and others (``psv``);
    times r (``offer``). Without negatives the rate among them is 0.
    """
    r, n, big_r, big_n = (F.col(x).cast("double") if isinstance(x, str) else x.cast("double") for x in (r, n, big_r, big_n))
    w = F.log(((r + 0.5) * (big_n - n - big_r + r + 0.5)) / ((n - r + 0.5) * (big_r - r + 0.5)))
    if form == "rsj":
        return w
    if form == "offer":
        return r * w
    if form == "psv":
        return w * (r / big_r - F.coalesce((n - r) / F.nullif(big_n - big_r, F.lit(0.0)), F.lit(0.0)))
    raise ValueError(form)


def inverse_frequency(nt: Column, big_n: Column, floor: float | None = None) -> Column:
    """Log of the odds of not holding a term; negative for terms in more than half of the documents unless floored."""
    out = F.log((big_n - nt + 0.5) / (nt + 0.5))
    return out if floor is None else F.greatest(out, F.lit(floor))


def term_weight(tf: Column, dl: Column, nt: Column, big_n: Column, avdl: Column, k: float = 2.0, b: float = 0.75, floor: float | None = None) -> Column:
    """Saturating term weight with length normalisation; 0 where the term doesn't occur."""
    return tf * inverse_frequency(nt, big_n, floor) / (F.lit(k) * (F.lit(1 - b) + F.lit(b) * dl / avdl) + tf)


def laplace_confidence(nk: Column, n: Column, lam: float = 1.0, classes: int = 2) -> Column:
    """Smoothed share of a class at a leaf."""
    return (nk + F.lit(lam)) / (n + F.lit(lam * classes))


def entropy2(a: Column, b: Column) -> Column:
    """Entropy in bits of two counts."""
    n = (a + b).cast("double")
    part = lambda x: F.when(x > 0, -(x / n) * F.log2(x / n)).otherwise(F.lit(0.0))
    return F.when(n > 0, part(a) + part(b)).otherwise(F.lit(0.0))


def gain(p1: Column, p0: Column, n1: Column, n0: Column) -> Column:
    """Information gain of splitting (n1, n0) into present (p1, p0) and absent."""
    n, p = (n1 + n0).cast("double"), (p1 + p0).cast("double")
    return entropy2(n1, n0) - (p / n) * entropy2(p1, p0) - ((n - p) / n) * entropy2(n1 - p1, n0 - p0)


def gain_ratio(p1: Column, p0: Column, n1: Column, n0: Column) -> Column:
    """Gain over the entropy of the split's sizes; 0 for a split that parts nothing."""
    p = p1 + p0
    split = entropy2(p, n1 + n0 - p)
    return F.when(split > 0, gain(p1, p0, n1, n0) / split).otherwise(F.lit(0.0))


# SQL bodies of the formulas.
SQL_FUNCTIONS = {
    "laplace(nk DOUBLE, n DOUBLE)": ("DOUBLE", "(nk + 1) / (n + 2)"),
    "bm25_w(tf DOUBLE, dl DOUBLE, avdl DOUBLE, nt DOUBLE, big_n DOUBLE)": ("DOUBLE", "tf * ln((big_n - nt + 0.5) / (nt + 0.5)) / (2 * (0.25 + 0.75 * dl / avdl) + tf)"),
    "rsj_weight(r DOUBLE, n DOUBLE, big_r DOUBLE, big_n DOUBLE)": ("DOUBLE", "ln(((r + 0.5) * (big_n - n - big_r + r + 0.5)) / ((n - r + 0.5) * (big_r - r + 0.5)))"),
}
# SQL bodies of entropy in bits and of gain ratio, which stand on each other in this order.
SQL_GAIN = {
    "entropy_bits(a DOUBLE, b DOUBLE)": ("DOUBLE", "if(a > 0, -a / (a + b) * log2(a / (a + b)), 0D) + if(b > 0, -b / (a + b) * log2(b / (a + b)), 0D)"),
    "gain_bits(p1 DOUBLE, p0 DOUBLE, n1 DOUBLE, n0 DOUBLE)": ("DOUBLE", "entropy_bits(n1, n0) - (p1 + p0) / (n1 + n0) * entropy_bits(p1, p0) - (n1 + n0 - p1 - p0) / (n1 + n0) * entropy_bits(n1 - p1, n0 - p0)"),
    "gain_ratio(p1 DOUBLE, p0 DOUBLE, n1 DOUBLE, n0 DOUBLE)": ("DOUBLE", "coalesce(gain_bits(p1, p0, n1, n0) / nullif(entropy_bits(p1 + p0, n1 + n0 - p1 - p0), 0D), 0D)"),
}


def register_sql_functions(spark: SparkSession) -> None:
    """SQL functions of the same meaning; the optimizer inlines them."""
    for head, (kind, body) in (SQL_FUNCTIONS | SQL_GAIN).items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS {kind} RETURN {body}")
