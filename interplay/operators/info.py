"""Entropy, conditional entropy, mutual information and multi-information of feature sets, in bits.

The multi-information of a set, the sum of its members' entropies less their joint entropy, is 0 for independent members and never falls when
a member is added.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.measures import EPS
from .counts import joint_entropies
from .layout import Dataset


def sets_frame(ds: Dataset, sets: Iterable[Sequence[int]]) -> DataFrame:
    """members, size, mask of given sets."""
    rows = [(sorted(int(m) for m in s),) for s in sets]
    df = ds.spark.createDataFrame(rows, "members array<int>")
    return df.select("members", F.size("members").alias("size"), ds.mask(F.col("members")).alias("mask"))


def all_sets(ds: Dataset, sizes: Iterable[int], over: Sequence[int] | None = None) -> DataFrame:
    """Every set of the given sizes, grown member by member."""
    pool = list(range(len(ds.features))) if over is None else sorted(over)
    sizes = sorted(set(sizes))
    items = ds.spark.createDataFrame([(m,) for m in pool], "m int")
    level = items.select(F.array("m").alias("members"))
    out = None
    for k in range(1, (sizes or [0])[-1] + 1):
        if k > 1:
            level = level.join(F.broadcast(items), F.col("m") > F.element_at("members", -1)).select(F.concat("members", F.array("m")).alias("members"))
        if k in sizes:
            out = level if out is None else out.unionByName(level)
    return out.select("members", F.size("members").alias("size"), ds.mask(F.col("members")).alias("mask"))


def marginals(ds: Dataset) -> list[tuple[int, float]]:
    """Rows with a value other than 0, and the entropy, of each feature; a number per feature and value goes to the driver."""
    if "marginals" not in ds._cache:
        found: list[dict[int, int]] = [{} for _ in ds.features]
        for r in ds.long().groupBy("feature", "value").agg(F.sum("w").alias("n")).collect():
            found[r["feature"]][r["value"]] = r["n"]
        from ..functions.measures import f_number

        ds._cache["marginals"] = [(sum(n for v, n in x.items() if v), sum(f_number(n, ds.rows) for n in x.values())) for x in found]
    return ds._cache["marginals"]


def member_entropy_sum(ds: Dataset, members: str = "members"):
    own = F.array(*[F.lit(h) for _, h in marginals(ds)])
    return F.aggregate(members, F.lit(0.0), lambda a, m: a + F.get(own, m))


def entropy(ds: Dataset, sets: DataFrame, layout: str = "auto") -> DataFrame:
    """sets (members, size, mask) with their joint entropy h."""
    h = joint_entropies(ds, sets, layout)
    return sets.join(h, "members", "left").withColumn("h", F.greatest(F.coalesce("h", F.lit(0.0)), F.lit(0.0)))


def multi_information(ds: Dataset, sets: DataFrame, layout: str = "auto") -> DataFrame:
    """sets with h and c, the multi-information."""
    return entropy(ds, sets, layout).withColumn("c", F.greatest(member_entropy_sum(ds) - F.col("h"), F.lit(0.0)))


def conditional_entropy(ds: Dataset, pairs: Iterable[tuple[Sequence[int], Sequence[int]]]) -> DataFrame:
    """y, x, h_y, h_given: the entropy of set y, and what is left of it when set x is known."""
    rows = [(sorted(y), sorted(x), sorted({*y, *x})) for y, x in pairs]
    asked = ds.spark.createDataFrame(rows, "y array<int>, x array<int>, both array<int>")
    every = sets_frame(ds, {tuple(s) for r in rows for s in r if s})
    h = entropy(ds, every).select("members", "h")
    get = lambda c: h.select(F.col("members").alias(c), F.col("h").alias(f"h_{c}"))
    out = asked.join(F.broadcast(get("y")), "y", "left").join(F.broadcast(get("x")), "x", "left").join(F.broadcast(get("both")), "both", "left")
    return out.select("y", "x", F.coalesce("h_y", F.lit(0.0)).alias("h_y"), (F.coalesce("h_both", F.lit(0.0)) - F.coalesce("h_x", F.lit(0.0))).alias("h_given"))


def relative_reduction(ds: Dataset, y: Sequence[int], xs: Iterable[Sequence[int]]) -> DataFrame:
    """x and the share of y's entropy that knowing x takes away; null if y is constant."""
    out = conditional_entropy(ds, [(y, x) for x in xs])
    return out.withColumn("reduction", F.when(F.col("h_y") > EPS, (F.col("h_y") - F.col("h_given")) / F.col("h_y")))


def subset_entropy_rate(ds: Dataset, members: Sequence[int]) -> DataFrame:
    """k and h_k: the mean over the k-subsets of their entropy per member."""
    sets = sets_frame(ds, [s for k in range(1, len(members) + 1) for s in combinations(sorted(members), k)])
    return entropy(ds, sets).groupBy(F.col("size").alias("k")).agg(F.avg(F.col("h") / F.col("size")).alias("rate"))


def entropy_rate_profile(ds: Dataset, members: Sequence[int]) -> DataFrame:
    """k, h_k and whether it is no larger than h_(k-1); it always is."""
    before = F.lag("rate").over(Window.orderBy("k"))  # one row per size
    return subset_entropy_rate(ds, members).withColumn("falls", F.coalesce(F.col("rate") <= before + EPS, F.lit(True)))


def added_information(ds: Dataset, pairs: Iterable[tuple[Sequence[int], int]]) -> DataFrame:
    """members, x, gain: by how much the multi-information grows when x joins the set."""
    rows = [(sorted(s), x, sorted([*s, x])) for s, x in pairs]
    asked = ds.spark.createDataFrame(rows, "members array<int>, x int, joined array<int>")
    c = multi_information(ds, sets_frame(ds, {tuple(s) for r in rows for s in (r[0], r[2])})).select("members", "c")
    return (
        asked.join(F.broadcast(c), "members").withColumnRenamed("c", "c_old")
        .join(F.broadcast(c.select(F.col("members").alias("joined"), F.col("c").alias("c_new"))), "joined")
        .select("members", "x", (F.col("c_new") - F.col("c_old")).alias("gain"))
    )


def kl_divergence(p: DataFrame, q: DataFrame, keys: Sequence[str] = ("mask",)) -> DataFrame:
    """kl by keys, of two tables of cells with probabilities p and q; infinite where q lacks a cell of p."""
    both = p.join(q, [*keys, "cell"], "left")
    term = F.when(F.col("p") <= 0, 0.0).when(F.coalesce("q", F.lit(0.0)) <= 0, float("inf")).otherwise(F.col("p") * F.log2(F.col("p") / F.col("q")))
    return both.groupBy(*keys).agg(F.sum(term).alias("kl"))
