"""Entropy terms as column expressions and plain numbers; all logarithms are to base 2."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Comparisons with thresholds allow for rounding; published columns are rounded to DIGITS.
EPS, DIGITS = 1e-9, 6


def f_term(k: Column, total: Column | int) -> Column:
    """(k/K) log2(K/k), the share of a cell with k of K rows in an entropy; 0 for an empty cell."""
    total = F.lit(total) if isinstance(total, int) else total
    return F.when(k <= 0, F.lit(0.0)).otherwise(k / total * F.log2(total / k))


def f_number(k: float, total: float) -> float:
    return 0.0 if k <= 0 else k / total * math.log2(total / k)


def unit_step(total: int) -> float:
    """Entropy of a coin that falls one way once in `total` throws: the most that changing one row can move an entropy."""
    return f_number(1, total) + f_number(total - 1, total) if total > 0 else 0.0


def binary_entropy(p: Column) -> Column:
    return F.when((p <= 0) | (p >= 1), F.lit(0.0)).otherwise(-(p * F.log2(p) + (1 - p) * F.log2(1 - p)))


def binary_entropy_number(p: float) -> float:
    return 0.0 if p <= 0 or p >= 1 else -(p * math.log2(p) + (1 - p) * math.log2(1 - p))


def entropy_of(n: Column, total: int) -> Column:
    """Aggregate: the entropy of cells with n rows each, of `total` rows."""
    if total <= 0:
        return F.lit(0.0)
    return F.lit(math.log2(total)) - F.sum(n * F.log2(n)) / F.lit(float(total))


def rounded(c: Column) -> Column:
    return F.round(c, DIGITS) + F.lit(0.0)


def f_table(counts: DataFrame, *keep: str) -> DataFrame:
    """counts (k, total; k of total rows, as longs) with f(k), f(K-k), their sum and the k-fold unit step; columns in keep stay."""
    k, total = F.col("k"), F.col("total")
    unit = F.when(total > 0, f_term(F.lit(1), total) + f_term(total - 1, total)).otherwise(F.lit(0.0))
    return counts.select(
        *keep, "total", "k", f_term(k, total).alias("f"), f_term(total - k, total).alias("f_rest"),
        (f_term(k, total) + f_term(total - k, total)).alias("both"), (k * unit).alias("k_units"),
    )


def f_cases(counts: DataFrame) -> DataFrame:
    """total, rule, a, b, bad: the cases of the two inequalities of f among the different counts (k, total); none is bad.

    (1) for 0 <= a <= b <= K, moving one row out of a changes f no less, and into the other end no more: the differences f(b)-f(a) lie
    between -f(K-(b-a)) and f(b-a).  (2) f(k) + f(K-k) is at most k unit steps.  Different counts of groups of n rows are at
    most sqrt(2n), so their pairs are no more than the rows.
    """
    t = f_table(counts.select("k", "total").distinct())
    a, b = t.select("total", F.col("k").alias("a"), F.col("f").alias("fa")), t.select(F.col("total").alias("_total"), F.col("k").alias("b"), F.col("f").alias("fb"))
    gap = F.col("b") - F.col("a")
    fd, fr = f_term(gap, F.col("total")), f_term(F.col("total") - gap, F.col("total"))
    rise = F.col("fb") - F.col("fa")
    first = a.join(b, (F.col("total") == F.col("_total")) & (F.col("a") <= F.col("b")))
    first = first.select("total", F.lit(1).alias("rule"), "a", "b", ((rise > fd + EPS) | (rise < -fr - EPS)).alias("bad"))
    second = t.select("total", F.lit(2).alias("rule"), F.col("k").alias("a"), F.col("k").alias("b"), (F.col("both") > F.col("k_units") + EPS).alias("bad"))
    return first.unionByName(second)


def f_violations(spark: SparkSession, total: int) -> DataFrame:
    """rule, a, b of the cases against the two inequalities of f, among all counts 0..K; there are none."""
    return f_cases(spark.range(total + 1).select(F.col("id").alias("k"), F.lit(total).cast("long").alias("total"))).where("bad").select("rule", "a", "b")
