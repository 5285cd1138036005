"""Thresholds from sampled sets: how strong sets of a size are, and how far they rise above their subsets."""

from __future__ import annotations

from math import comb

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.durable import settled
from .info import all_sets, multi_information
from .lattice import without_each
from .layout import Dataset


def sample_sets(ds: Dataset, size: int = 3, n: int = 10_000, seed: int = 0) -> DataFrame:
    """members of n random sets (fewer where draws repeat), or of all sets if there are no more than n.

    Draw d picks its k-th member among the first m - size + k + 1 features, by a hash of (d, k, seed), and where that is picked
    already takes the last of these: each set is as likely as any other, whatever the number of features.
    """
    m = len(ds.features)
    if comb(m, size) <= n:
        return all_sets(ds, [size])
    picks = F.array().cast("array<int>")
    for k in range(size):
        last = m - size + k
        x = F.pmod(F.conv(F.substring(F.md5(F.concat_ws(":", F.col("id").cast("string"), F.lit(str(k)), F.lit(str(seed)))), 1, 12), 16, 10).cast("long"), F.lit(last + 1)).cast("int")
        picks = F.concat(picks, F.array(F.when(F.array_contains(picks, x), F.lit(last)).otherwise(x)))
    out = ds.spark.range(n).select(F.array_sort(picks).alias("members")).distinct()
    return out.select("members", F.size("members").alias("size"), ds.mask(F.col("members")).alias("mask"))


def with_gap(ds: Dataset, sets: DataFrame) -> DataFrame:
    """sets with c and gap, c less the largest c of a maximal subset: one count of all sets and subsets together."""
    subs = sets.select("members", F.explode(without_each(F.col("members"))).alias("sub"))
    parts = subs.select(F.col("sub").alias("members")).distinct()
    every = sets.select("members").unionByName(parts).distinct().select("members", F.size("members").alias("size"), ds.mask(F.col("members")).alias("mask"))
    c = settled(multi_information(ds, every).select("members", "c"), "sampled")
    most = subs.join(c.select(F.col("members").alias("sub"), F.col("c").alias("sc")), "sub").groupBy("members").agg(F.max("sc").alias("most"))
    return sets.join(c, "members").join(most, "members").withColumn("gap", F.col("c") - F.col("most"))


def cdf(df: DataFrame, column: str) -> DataFrame:
    """df with cdf, the share of rows whose value is no larger; over at most some ten thousand sampled sets."""
    return df.withColumn("cdf", F.cume_dist().over(Window.orderBy(F.round(column, 9))))


def c_cdf(ds: Dataset, size: int = 3, n: int = 10_000, seed: int = 0) -> DataFrame:
    return cdf(multi_information(ds, sample_sets(ds, size, n, seed)), "c")


def gap_cdf(ds: Dataset, size: int = 3, n: int = 10_000, seed: int = 0) -> DataFrame:
    return cdf(with_gap(ds, sample_sets(ds, size, n, seed)), "gap")


def suggest_thresholds(ds: Dataset, q: float = 0.4, size: int = 3, n: int = 10_000, seed: int = 0, exact: bool = True) -> DataFrame:
    """alpha, beta, valid: a share q of sampled sets is over beta, and the same share has a gap over beta - alpha."""
    if not 0 < q < 1:
        raise ValueError("q must be between 0 and 1")
    s = with_gap(ds, sample_sets(ds, size, n, seed))
    at = (lambda c: F.percentile(c, F.lit(1 - q))) if exact else (lambda c: F.percentile_approx(c, F.lit(1 - q), F.lit(100_000)))
    out = s.agg(at("c").alias("beta"), at("gap").alias("width")).select((F.col("beta") - F.col("width")).alias("alpha"), "beta")
    return out.withColumn("valid", (F.col("alpha") > 0) & (F.col("alpha") < F.col("beta")))
