"""Whether a set's joint distribution is more than its pairs: distance from the pairwise superposition, and a bootstrap.

The superposition of a set of n members gives a cell the product of its pair probabilities over the product of its single
probabilities to the power n - 2.  The strength of a set is the divergence of what was observed from that.  The p-value is the share of
bootstrap samples that diverge from the observed distribution at least as much.  A resample of the rows, tabulated, is one multinomial draw
over the cells, so its cost does not depend on the number of rows.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .counts import contingency
from .info import kl_divergence
from .layout import Dataset


def joint_pmf(ds: Dataset, sets: DataFrame) -> DataFrame:
    """mask, cell, at, n, p of each set's cells, empty cells included; members are binary, and bit k of `at` is the k-th of them."""
    n = F.size("members")
    cells = sets.withColumn("at", F.explode(F.sequence(F.lit(0), F.call_function("shiftleft", F.lit(1), n) - 1)))
    ones = F.filter("members", lambda m, k: F.call_function("shiftright", F.col("at"), k).bitwiseAND(F.lit(1)) == 1)
    every = cells.select("mask", ds.mask(ones).alias("cell"), "at")
    out = every.join(contingency(ds, sets), ["mask", "cell"], "left").withColumn("n", F.coalesce("n", F.lit(0)).cast("long"))
    return out.withColumn("p", F.col("n") / F.lit(float(max(ds.rows, 1))))


def pairwise_superposition(ds: Dataset, sets: DataFrame, normalize: bool = True) -> DataFrame:
    """mask, cell, q: the superposition of the pairs of each set."""
    named = lambda df: df.select("members", ds.mask(F.col("members")).alias("mask"))
    cells = joint_pmf(ds, sets).select("mask", "cell").join(sets.select("mask", "members"), "mask")
    two = sets.select(F.explode("members").alias("i"), "members").select("i", F.explode("members").alias("j")).where("i < j").distinct()
    parts = named(two.select(F.array("i", "j").alias("members")).unionByName(sets.select(F.explode("members").alias("i")).distinct().select(F.array("i").alias("members"))))
    pmf = joint_pmf(ds, parts).select(F.col("mask").alias("pm"), F.col("cell").alias("pc"), "p")
    pairs = cells.select("mask", "cell", "members", F.explode("members").alias("i")).select("mask", "cell", "i", F.explode("members").alias("j")).where("i < j")
    pairs = pairs.select("mask", "cell", ds.mask(F.array("i", "j")).alias("pm"), F.lit(1.0).alias("power"))
    singles = cells.select("mask", "cell", F.explode("members").alias("i"), (F.lit(2.0) - F.size("members")).alias("power")).select("mask", "cell", ds.mask(F.array("i")).alias("pm"), "power")
    met = pairs.unionByName(singles).withColumn("pc", ds.common(F.col("cell"), F.col("pm"))).join(pmf, ["pm", "pc"])
    product = met.groupBy("mask", "cell").agg(F.min("p").alias("_least"), F.sum(F.when(F.col("p") > 0, F.col("power") * F.ln("p")).otherwise(0.0)).alias("_s"))
    q = product.select("mask", "cell", F.when(F.col("_least") <= 0, 0.0).otherwise(F.exp("_s")).alias("q"))
    if not normalize:
        return q
    total = q.groupBy("mask").agg(F.sum("q").alias("_t"))
    return q.join(total, "mask").select("mask", "cell", F.when(F.col("_t") > 0, F.col("q") / F.col("_t")).otherwise(0.0).alias("q"))


def interaction_strength(ds: Dataset, sets: DataFrame, normalize: bool = True) -> DataFrame:
    """mask and kl, the divergence of the observed distribution from the superposition."""
    return kl_divergence(joint_pmf(ds, sets), pairwise_superposition(ds, sets, normalize))


def bootstrap(ds: Dataset, sets: DataFrame, samples: int = 1000, seed: int = 0) -> DataFrame:
    """mask, replicate, kl of a sample from the observed distribution; one task per set, with all its cells (2 to the size)."""
    rows = ds.rows
    cells = joint_pmf(ds, sets).select("mask", "at", "n")
    kind, words = ("long", 1) if ds.words == 1 else ("array<long>", ds.words)

    def draw(table):
        import numpy as np
        import pyarrow as pa

        table = table.sort_by("at")
        mask, n = table.column("mask")[0], table.column("n").to_numpy().astype(float)
        parts = [mask.as_py()] if words == 1 else mask.as_py()
        p = n / n.sum()
        x = np.random.default_rng([seed, *(x for m in parts for x in (m & 0xFFFFFFFF, m >> 32 & 0xFFFFFFFF))]).multinomial(rows, p, samples) / rows
        with np.errstate(divide="ignore", invalid="ignore"):
            kl = np.where(x > 0, x * np.log2(x / p), 0).sum(1)
        return pa.table({"mask": pa.array([mask.as_py()] * samples, pa.int64() if words == 1 else pa.list_(pa.int64())), "replicate": pa.array(np.arange(samples), pa.int32()), "kl": pa.array(np.maximum(kl, 0))})

    return cells.groupBy("mask").applyInArrow(draw, f"mask {kind}, replicate int, kl double")


def bootstrap_rows(ds: Dataset, sets: DataFrame, samples: int, seed: int = 0) -> DataFrame:
    """The literal form, for tests: each row is drawn a Poisson number of times in each replicate."""
    rows = ds.codes.select("code", F.explode(F.sequence(F.lit(1), F.col("w").cast("int"))).alias("k")).select("code", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))).alias("replicate"), "k")
    u = F.pmod(F.xxhash64("code", "k", "replicate", F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
    times, below, p = F.lit(0), 0.0, math.exp(-1.0)
    for k in range(1, 9):  # the inverse of the distribution with mean 1
        below += p
        times = times + (u >= below).cast("int")
        p /= k
    drawn = rows.withColumn("x", times).groupBy("replicate", "code").agg(F.sum("x").alias("x"))
    few = F.broadcast(sets.select("mask"))
    cells = drawn.crossJoin(few).groupBy("replicate", "mask", ds.common(F.col("code"), F.col("mask")).alias("cell")).agg(F.sum("x").alias("x"))
    total = cells.groupBy("replicate", "mask").agg(F.sum("x").alias("t"))
    p = cells.join(total, ["replicate", "mask"]).select("replicate", "mask", "cell", (F.col("x") / F.col("t")).alias("p"))
    q = joint_pmf(ds, sets).select("mask", "cell", F.col("p").alias("q"))
    return p.join(q, ["mask", "cell"]).groupBy("mask", "replicate").agg(F.sum(F.when(F.col("p") > 0, F.col("p") * F.log2(F.col("p") / F.col("q"))).otherwise(0.0)).alias("kl"))


def p_values(ds: Dataset, sets: DataFrame, samples: int = 1000, seed: int = 0, normalize: bool = True) -> DataFrame:
    """mask, kl, p_value."""
    seen = interaction_strength(ds, sets, normalize)
    drawn = bootstrap(ds, sets, samples, seed).withColumnRenamed("kl", "kl_boot")
    return drawn.join(F.broadcast(seen), "mask").groupBy("mask").agg(F.first("kl").alias("kl"), F.avg((F.col("kl_boot") >= F.col("kl")).cast("double")).alias("p_value"))


def p_value_histogram(values: DataFrame, bins: int = 20) -> DataFrame:
    """bucket (from 1), n and the share of p-values below 0.05."""
    below = values.agg(F.avg((F.col("p_value") < 0.05).cast("double")).alias("below_005"))
    b = F.least(F.width_bucket("p_value", F.lit(0.0), F.lit(1.0), F.lit(bins)), F.lit(bins)).cast("int")
    return values.groupBy(b.alias("bucket")).agg(F.count(F.lit(1)).alias("n")).join(F.broadcast(below), F.lit(True))


def pair_positions(result: DataFrame, catalogue: DataFrame, target: int, loci: DataFrame) -> DataFrame:
    """mask, the positions of its two members but the target, and the locus (name, lo, hi) that holds either, if one does."""
    pos = catalogue.select(F.col("feature").alias("m"), "position")
    each = result.select("mask", F.posexplode(F.array_remove("members", F.lit(target))).alias("k", "m")).join(F.broadcast(pos), "m")
    both = each.groupBy("mask").agg(F.max(F.when(F.col("k") == 0, F.col("position"))).alias("position_a"), F.max(F.when(F.col("k") == 1, F.col("position"))).alias("position_b"))
    inside = F.col("position_a").between(F.col("lo"), F.col("hi")) | F.col("position_b").between(F.col("lo"), F.col("hi"))
    return both.join(F.broadcast(loci), inside, "left").select("mask", "position_a", "position_b", F.col("name").alias("locus"))
