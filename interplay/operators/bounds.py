"""Bounds on the multi-information of a set from what is known of its parts, and the decision that they allow.

Rows count K, u is the entropy of a one-in-K coin, d a Hamming distance.  The distance bounds come in two forms of the
conditional entropy of a feature given another that differs in d rows: d * u ("paper"), and the entropy of a d-in-K coin
("tight"), which is never larger and also serves nearly complementary features.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.measures import EPS, binary_entropy, unit_step
from .info import marginals, member_entropy_sum
from .layout import Dataset


def distance_step(ham: Column, rows: int, form: str = "tight") -> Column:
    """The most that a feature adds to the entropy of one from which it differs in `ham` rows."""
    if form == "paper":
        return ham * F.lit(unit_step(rows) if rows > 1 else 0.0)
    if form == "tight":
        return binary_entropy(ham / F.lit(float(max(rows, 1))))
    raise ValueError(f"unknown form {form}")


def own_entropies(ds: Dataset) -> Column:
    return F.array(*[F.lit(h) for _, h in marginals(ds)])


def initial(ds: Dataset) -> tuple[Column, Column]:
    """0 and the sum of all members' entropies but the largest: true of any set."""
    own = own_entropies(ds)
    return F.lit(0.0), member_entropy_sum(ds) - F.array_max(F.transform("members", lambda m: F.get(own, m)))


def pairwise(ds: Dataset, sets: DataFrame, pairs: DataFrame) -> DataFrame:
    """sets (members) with lb_pair and ub_pair: the pairs' sum over n-1, and all entropies less the largest joint one of a pair."""
    own = own_entropies(ds)
    each = sets.select("members", F.explode("members").alias("i")).select("members", "i", F.explode("members").alias("j")).where("i < j")
    met = each.join(F.broadcast(pairs.select("i", "j", "mi")), ["i", "j"]).withColumn("h2", F.get(own, F.col("i")) + F.get(own, F.col("j")) - F.col("mi"))
    sums = met.groupBy("members").agg(F.sum("mi").alias("_s"), F.max("h2").alias("_h"))
    return sets.join(sums, "members").withColumn("lb_pair", F.col("_s") / (F.size("members") - 1)).withColumn("ub_pair", member_entropy_sum(ds) - F.col("_h")).drop("_s", "_h")


def adding(ds: Dataset, grown: DataFrame, pairs: DataFrame, form: str = "paper") -> DataFrame:
    """grown (parent, x, lo, hi: the parent's interval) with lb_add and ub_add for the parent with x."""
    own = own_entropies(ds)
    p = pairs.select("i", "j", distance_step(F.col("ham"), ds.rows, form).alias("step"))
    both = p.unionByName(p.select(F.col("j").alias("i"), F.col("i").alias("j"), "step"))
    least = grown.select("parent", "x", F.explode("parent").alias("j")).join(F.broadcast(both.withColumnRenamed("i", "x")), ["x", "j"]).groupBy("parent", "x").agg(F.min("step").alias("_d"))
    out = grown.join(least, ["parent", "x"]).withColumn("ub_add", F.col("hi") + F.get(own, F.col("x")))
    return out.withColumn("lb_add", F.greatest(F.col("lo") + F.get(own, F.col("x")) - F.col("_d"), F.col("lo") if form == "tight" else F.lit(0.0))).drop("_d")


def submodular(sets: DataFrame, known: DataFrame) -> DataFrame:
    """sets (members) with lb_sub, the most that two subsets less their intersection give: c(S-x) + c(S-y) - c(S-x-y).

    known has members and c of all subsets that lack one member, and of those that lack two; sets of fewer than two members have 0.
    """
    zero = known.select("members", "c").where(F.size("members") > 1)  # smaller sets have none
    two = sets.where(F.size("members") > 2).select("members", F.explode("members").alias("x")).select("members", "x", F.explode("members").alias("y")).where("x < y")
    parts = two.select("members", *[F.array_remove("members", F.col(c)).alias(f"s{c}") for c in ("x", "y")], F.array_except("members", F.array("x", "y")).alias("sxy"))
    for c in ("sx", "sy", "sxy"):
        parts = parts.join(zero.select(F.col("members").alias(c), F.col("c").alias(f"c_{c}")), c, "left")
    lb = parts.groupBy("members").agg(F.max(F.coalesce("c_sx", F.lit(0.0)) + F.coalesce("c_sy", F.lit(0.0)) - F.coalesce("c_sxy", F.lit(0.0))).alias("lb_sub"))
    return sets.join(lb, "members", "left").withColumn("lb_sub", F.greatest(F.coalesce("lb_sub", F.lit(0.0)), F.lit(0.0)))


def replacing(ds: Dataset, swapped: DataFrame, pairs: DataFrame, form: str = "paper", as_printed: bool = False) -> DataFrame:
    """swapped (old, new, lo, hi: the interval of the set with `old`) with lb_rep and ub_rep for the set with `new` instead.

    The interval is centred on the old one plus H(new) - H(old).  as_printed has the opposite sign, which does not
    hold; it is for tests.
    """
    own = own_entropies(ds)
    p = pairs.select("i", "j", distance_step(F.col("ham"), ds.rows, form).alias("_d"))
    both = p.select(F.col("i").alias("old"), F.col("j").alias("new"), "_d").unionByName(p.select(F.col("j").alias("old"), F.col("i").alias("new"), "_d"))
    shift = (F.get(own, F.col("new")) - F.get(own, F.col("old"))) * (-1.0 if as_printed else 1.0)
    out = swapped.join(F.broadcast(both), ["old", "new"])
    return out.withColumn("lb_rep", F.greatest(F.col("lo") + shift - F.col("_d"), F.lit(0.0))).withColumn("ub_rep", F.col("hi") + shift + F.col("_d")).drop("_d")


def from_pivot(ds: Dataset, sets: DataFrame, pairs: DataFrame, form: str = "paper") -> DataFrame:
    """sets (members, c; c null where unknown) with bounds from the first sibling, of the same prefix, whose c is known."""
    w = Window.partitionBy("_prefix").orderBy(F.col("c").isNull(), "_last")
    marked = sets.withColumns({"_prefix": F.expr("slice(members, 1, size(members) - 1)"), "_last": F.element_at("members", -1)})
    marked = marked.withColumns({"old": F.first("_last").over(w), "lo": F.first("c").over(w)})
    ask = marked.where(F.col("c").isNull() & F.col("lo").isNotNull()).withColumnsRenamed({"_last": "new"}).withColumn("hi", F.col("lo"))
    return replacing(ds, ask, pairs, form).select("members", "lb_rep", "ub_rep")


def combine(df: DataFrame, lower: Sequence[str], upper: Sequence[str]) -> DataFrame:
    """lb, ub, lb_src, ub_src: the tightest of the named bounds and where they come from; nulls are unknown."""
    low = F.array_max(F.filter(F.array(*[F.struct(F.col(c).alias("v"), F.lit(c).alias("s")) for c in lower]), lambda x: x["v"].isNotNull()))
    high = F.array_min(F.filter(F.array(*[F.struct(F.col(c).alias("v"), F.lit(c).alias("s")) for c in upper]), lambda x: x["v"].isNotNull()))
    return df.withColumns({"_low": low, "_high": high}).withColumns({"lb": F.col("_low.v"), "ub": F.col("_high.v"), "lb_src": F.col("_low.s"), "ub_src": F.col("_high.s")}).drop("_low", "_high")


def decide(lb: Column, ub: Column, alpha: float, beta: float) -> Column:
    """1: strong, no count needed; 2: not weak, may be strong; 3: neither; 4: weak, no count needed; 5: may be weak,
    not strong; 6: anything."""
    strong, may_strong = lb >= beta - EPS, ub >= beta - EPS
    weak, may_weak = ub <= alpha + EPS, lb <= alpha + EPS
    return F.when(strong, 1).when(~may_weak & may_strong, 2).when(~may_weak, 3).when(weak, 4).when(~may_strong, 5).otherwise(6)


def feature_floor(ds: Dataset, alpha: float, beta: float) -> list[int]:
    """Features with entropy enough to be in an irreducible set: a strong set is at most a weak one plus the member's entropy."""
    return [m for m, (_, h) in enumerate(marginals(ds)) if h >= beta - alpha - EPS]


def distance_step_number(ham: int, rows: int, form: str) -> float:
    if form == "paper":
        return ham * unit_step(rows)
    p = ham / max(rows, 1)
    return 0.0 if p <= 0 or p >= 1 else -(p * math.log2(p) + (1 - p) * math.log2(1 - p))
