"""What the search is compared with: itemset measures and their mining, pair-based selection, decision trees."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.measures import EPS
from ..sources.durable import settled
from .counts import contingency, set_cells
from .info import all_sets, marginals
from .lattice import join_step, subset_prune
from .layout import Dataset
from .pairs import pair_stats


def itemset_measures(ds: Dataset, sets: DataFrame) -> DataFrame:
    """sets with support, union, all_confidence (support over the largest single one) and coherence (support over union)."""
    if ds.layout() == "packed":
        cells = contingency(ds, sets)
        full, some = F.col("cell") == F.col("mask"), F.col("cell") != 0
        got = cells.groupBy("mask").agg(*_sums(full, some))
        got = sets.join(got, "mask")
    else:
        cells = set_cells(ds, sets.select("members"))
        full = F.col("cell") == F.call_function("shiftleft", F.lit(1).cast("long"), F.size("members")) - 1
        got = sets.join(cells.groupBy("members").agg(*_sums(full, F.col("cell") != 0)), "members")
    ones = F.array(*[F.lit(n).cast("long") for n, _ in marginals(ds)])
    top = F.array_max(F.transform("members", lambda m: F.get(ones, m)))
    share = lambda n, d: F.when(d > 0, n / d).otherwise(F.lit(0.0))
    return got.withColumns({"all_confidence": share(F.col("support"), top), "coherence": share(F.col("support"), F.col("union"))})


def _sums(full: Column, some: Column) -> list[Column]:
    return [F.sum(F.when(c, F.col("n")).otherwise(0)).alias(name) for c, name in ((full, "support"), (some, "union"))]


def mine_patterns(ds: Dataset, measure: str, threshold: float, max_size: int) -> DataFrame:
    """Sets of two or more members with the measure at the threshold or more.  Neither measure rises with a member, so a level grows from
    the last."""
    if measure not in ("all_confidence", "coherence"):
        raise ValueError(f"unknown measure {measure}")
    level, out = all_sets(ds, [1]).select("members"), None
    for size in range(2, max_size + 1):
        grown = subset_prune(join_step(level), level) if size > 2 else join_step(level)
        sets = grown.select("members", F.size("members").alias("size"), ds.mask(F.col("members")).alias("mask"))
        kept = settled(itemset_measures(ds, sets).where(F.col(measure) >= threshold - EPS), "patterns")
        out = kept if out is None else out.unionByName(kept)
        level = kept.select("members")
        if kept.isEmpty():
            break
    return out


def measure_distribution(ds: Dataset, size: int, measure: str) -> DataFrame:
    """All sets of a size with the measure, its cdf and `below`, the number of sets with a smaller value."""
    return placed(itemset_measures(ds, all_sets(ds, [size])), measure)


def placed(df: DataFrame, column: str, buckets: int = 1024) -> DataFrame:
    """df with cdf (the share of rows whose value, rounded, is no larger) and below (how many are smaller).

    Equal values are merged first; running sums go bucket by bucket of values, so that no task sorts all rows.
    """
    df = settled(df.withColumn("_v", F.round(column, 9)), "placed")
    span = df.agg(F.min("_v").alias("_lo"), F.max("_v").alias("_hi"), F.count(F.lit(1)).alias("_all"))
    tally = df.groupBy("_v").agg(F.count(F.lit(1)).alias("_n")).join(F.broadcast(span), F.lit(True))
    tally = tally.withColumn("_b", F.when(F.col("_hi") > F.col("_lo"), F.floor((F.col("_v") - F.col("_lo")) / (F.col("_hi") - F.col("_lo")) * (buckets - 1))).otherwise(0))
    own = Window.partitionBy("_b").orderBy("_v").rowsBetween(Window.unboundedPreceding, -1)
    ahead = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)  # a row per bucket
    before = tally.groupBy("_b").agg(F.sum("_n").alias("_s")).select("_b", F.coalesce(F.sum("_s").over(ahead), F.lit(0)).alias("_ahead"))
    at = tally.withColumn("_inside", F.coalesce(F.sum("_n").over(own), F.lit(0))).join(F.broadcast(before), "_b").withColumn("below", F.col("_ahead") + F.col("_inside"))
    return df.join(at.select("_v", "below", ((F.col("below") + F.col("_n")) / F.col("_all")).alias("cdf")), "_v").drop("_v")


def histogram(df: DataFrame, column: str, low: float, high: float, bins: int) -> DataFrame:
    return df.groupBy(F.width_bucket(F.col(column), F.lit(low), F.lit(high), F.lit(bins)).cast("int").alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


def mrmr(ds: Dataset, target: int, k: int, form: str = "difference", pairs: DataFrame | None = None) -> DataFrame:
    """step, feature, score: greedy picks by relevance to the target against mean redundancy with earlier picks.

    difference: relevance - redundancy; quotient: relevance / (redundancy + 0.001).  Ties go to the smaller number.
    """
    if form not in ("difference", "quotient"):
        raise ValueError(f"unknown form {form}")
    p = (pair_stats(ds) if pairs is None else pairs).select("i", "j", "mi")
    mi = settled(p.unionByName(p.select(F.col("j").alias("i"), F.col("i").alias("j"), "mi")), "mi")
    state = mi.where(F.col("i") == target).select(F.col("j").alias("feature"), F.col("mi").alias("relevance")).withColumn("redundancy", F.lit(0.0))
    picks: list[tuple[int, int, float]] = []
    for step in range(1, min(k, len(ds.features) - 1) + 1):
        mean = F.col("redundancy") / max(step - 1, 1)
        score = F.col("relevance") - mean if form == "difference" or step == 1 else F.col("relevance") / (mean + 1e-3)
        best = state.withColumn("score", F.round(score, 12)).orderBy(F.desc("score"), "feature").first()
        picks.append((step, best["feature"], best["score"]))
        own = mi.where(F.col("i") == best["feature"]).select(F.col("j").alias("feature"), "mi")
        state = state.where(F.col("feature") != best["feature"]).join(F.broadcast(own), "feature").select("feature", "relevance", (F.col("redundancy") + F.col("mi")).alias("redundancy"))
    return ds.spark.createDataFrame(picks, "step int, feature int, score double")


def agreement(picks: DataFrame, truth: list[int]) -> DataFrame:
    """jaccard of the picked features and the true ones."""
    t = F.array(*[F.lit(x) for x in truth])
    got = picks.agg(F.collect_list("feature").alias("p"))
    return got.select((F.size(F.array_intersect("p", t)) / F.size(F.array_union("p", t))).alias("jaccard"))


def recovery(result: DataFrame, truth: list[int]) -> DataFrame:
    """true_pos, false_pos, missed against the masks of the embedded sets."""
    t = result.sparkSession.createDataFrame([(m,) for m in truth], "mask long").withColumn("t", F.lit(1))
    both = result.select("mask").withColumn("r", F.lit(1)).join(t, "mask", "full")
    one = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    return both.agg(one(F.col("r").isNotNull() & F.col("t").isNotNull()).alias("true_pos"), one(F.col("t").isNull()).alias("false_pos"), one(F.col("r").isNull()).alias("missed"))
