"""The lattice of feature sets: enumeration, join and prune steps, classes of strength, irreducibility."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.measures import EPS
from .info import multi_information, sets_frame
from .layout import Dataset


def check_thresholds(alpha: float, beta: float) -> None:
    if not 0 < alpha < beta:
        raise ValueError("thresholds must satisfy 0 < alpha < beta")


def strength(c: Column, alpha: float, beta: float) -> Column:
    """weak (at most alpha), strong (at least beta) or middle."""
    return F.when(c >= beta - EPS, "strong").when(c <= alpha + EPS, "weak").otherwise("middle")


def classify(scored: DataFrame, alpha: float, beta: float) -> DataFrame:
    check_thresholds(alpha, beta)
    return scored.withColumn("label", strength(F.col("c"), alpha, beta))


def without_each(members: Column) -> Column:
    """The subsets that lack one member."""
    return F.transform(members, lambda m: F.array_remove(members, m))


def submasks(sets: DataFrame, size: int | None = None) -> DataFrame:
    """mask and each of its proper non-empty submasks over single bits (sub), of one size if given."""
    bits = F.filter(F.sequence(F.lit(0), F.lit(61)), lambda i: F.call_function("shiftrightunsigned", F.col("mask"), i).bitwiseAND(F.lit(1)) == 1)
    n = F.size("_bits")
    picked = F.aggregate(
        F.sequence(F.lit(0), n - 1), F.lit(0).cast("long"),
        lambda a, k: a.bitwiseOR(F.when(F.call_function("shiftright", F.col("_i"), k).bitwiseAND(F.lit(1)) == 1, F.call_function("shiftleft", F.lit(1).cast("long"), F.get("_bits", k))).otherwise(F.lit(0).cast("long"))),
    )
    out = sets.where(F.bit_count("mask") > 1).select("mask", bits.alias("_bits")).withColumn("_i", F.explode(F.sequence(F.lit(1), F.call_function("shiftleft", F.lit(1), n) - 2))).select("mask", picked.alias("sub"))
    return out if size is None else out.where(F.bit_count("sub") == size)


def children(ds: Dataset, members: Sequence[int]) -> DataFrame:
    """Sets with one more, later member."""
    first = members[-1] + 1 if members else 0
    return sets_frame(ds, [[*members, x] for x in range(first, len(ds.features))])


def siblings(ds: Dataset, members: Sequence[int]) -> DataFrame:
    """Sets with another last member after the same prefix."""
    first = members[-2] + 1 if len(members) > 1 else 0
    return sets_frame(ds, [[*members[:-1], x] for x in range(first, len(ds.features)) if x != members[-1]])


def subtree(ds: Dataset, members: Sequence[int], depth: int) -> DataFrame:
    """All sets below a node of the enumeration tree, down to `depth` more members."""
    items = ds.spark.range(len(ds.features)).select(F.col("id").cast("int").alias("m"))
    level = ds.spark.createDataFrame([(list(members),)], "members array<int>")
    out = None
    for _ in range(depth):
        level = level.join(F.broadcast(items), F.col("m") > F.coalesce(F.element_at("members", -1), F.lit(-1)) if members else (F.size("members") == 0) | (F.col("m") > F.try_element_at("members", F.lit(-1)))).select(F.concat("members", F.array("m")).alias("members"))
        out = level if out is None else out.unionByName(level)
    return out.select("members", F.size("members").alias("size"), ds.mask(F.col("members")).alias("mask"))


def join_step(weak: DataFrame) -> DataFrame:
    """Candidates with one more member: weak sets of one size that share all but the last, joined on that prefix."""
    part = weak.select(F.expr("slice(members, 1, size(members) - 1)").alias("prefix"), F.element_at("members", -1).alias("last"))
    other = part.select("prefix", F.col("last").alias("new"))
    return part.join(other, "prefix").where("last < new").select(F.concat("prefix", F.array("last", "new")).alias("members"))


def subset_prune(candidates: DataFrame, weak: DataFrame, *carried: Column) -> DataFrame:
    """Candidates all of whose subsets with one member less are weak, with aggregates over the subsets.

    carried are aggregate expressions over weak's columns and `gone`, the member that the subset lacks.
    """
    subs = candidates.withColumn("gone", F.explode("members")).withColumn("sub", F.array_remove("members", F.col("gone")))
    met = subs.join(weak.withColumnRenamed("members", "sub"), "sub")
    counted = met.groupBy("members").agg(F.count(F.lit(1)).alias("_n"), *carried)
    return counted.where(F.col("_n") == F.size("members")).drop("_n")


def proper_subsets(members: Column) -> Column:
    """All non-empty proper subsets, 2 to the size less 2 of them."""
    index = F.sequence(F.lit(1), F.call_function("shiftleft", F.lit(1), F.size(members)) - 2)
    return F.transform(index, lambda i: F.filter(members, lambda m, k: F.call_function("shiftright", i, k).bitwiseAND(F.lit(1)) == 1))


def is_irreducible(ds: Dataset, sets: DataFrame, alpha: float, beta: float, mode: str = "maximal") -> DataFrame:
    """members, size, mask, c, irreducible: strong, with weak proper subsets (all of them, or the maximal ones, which suffice)."""
    check_thresholds(alpha, beta)
    if mode not in ("all", "maximal"):
        raise ValueError(f"unknown mode {mode}")
    own = multi_information(ds, sets).select("members", "size", "mask", "c")
    of = proper_subsets if mode == "all" else without_each
    subs = sets.where("size > 1").select("members", F.explode(of(F.col("members"))).alias("sub")).where(F.size("sub") > 1)
    parts = subs.select(F.col("sub").alias("members")).distinct()
    scored = multi_information(ds, parts.withColumns({"size": F.size("members"), "mask": ds.mask(F.col("members"))}))
    strong_subs = subs.join(scored.where(F.col("c") > alpha + EPS).select(F.col("members").alias("sub")), "sub", "left_semi").select("members").distinct().withColumn("_bad", F.lit(True))
    return own.join(strong_subs, "members", "left").select("members", "size", "mask", "c", ((F.col("c") >= beta - EPS) & F.col("_bad").isNull() & (F.col("size") > 1)).alias("irreducible"))


def contained_pairs(result: DataFrame) -> DataFrame:
    """inner_mask, outer_mask of results (members, mask) of which one contains the other; there are none among irreducible sets."""
    outer = result.where("size > 1").select(F.col("mask").alias("outer_mask"), F.explode(proper_subsets(F.col("members"))).alias("members"))
    return outer.join(result.select("members", F.col("mask").alias("inner_mask")), "members").select("inner_mask", "outer_mask")


def closure_counterexamples(ds: Dataset, result: DataFrame) -> DataFrame:
    """Irreducible sets with a maximal subset and with a superset of one more member, neither of which is irreducible."""
    grown = result.select("mask", "members", F.explode(F.sequence(F.lit(0), F.lit(len(ds.features) - 1))).alias("x")).where(~F.array_contains("members", F.col("x")))
    above = grown.select("mask", F.array_sort(F.concat("members", F.array("x"))).alias("other")).withColumn("side", F.lit("superset"))
    below = result.select("mask", F.explode(without_each(F.col("members"))).alias("other")).withColumn("side", F.lit("subset"))
    both = above.unionByName(below)
    return both.join(result.select(F.col("members").alias("other")), "other", "left_anti").groupBy("mask", "side").agg(F.count(F.lit(1)).alias("n"))
