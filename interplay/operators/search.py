"""Engines that find the irreducible sets of a data set: strong, with only weak proper subsets.

All engines give the same sets.  Level-wise works on all candidates of a size at once: a join step, a subset test, bounds, and one
counting pass for those that the bounds leave open.  Depth-first walks the enumeration tree in parallel subtrees.  Exhaustive
counts everything.  max_size is required: with many rows chance no longer stops the growth of weak sets.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterable, Sequence
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import EPS, entropy_of
from ..sources.durable import dropped, settled
from . import bounds as B
from .info import all_sets, marginals, member_entropy_sum, multi_information, sets_frame
from .lattice import check_thresholds, join_step, subset_prune, without_each
from .layout import Dataset, unpack
from .pairs import field_pairs, pair_stats

#: Bytes of merged codes that the depth-first engine broadcasts at most.
BROADCAST_BYTES = 1 << 28


@dataclass(frozen=True)
class Mined:
    """sets: members, size, mask, c, max_sub_c; profile: level, rule, n; truncated: weak sets of max_size were left to grow."""

    sets: DataFrame
    profile: DataFrame
    truncated: bool


def _pairs(ds: Dataset) -> DataFrame:
    return pair_stats(ds) if ds.binary else field_pairs(ds)


def _sized(ds: Dataset, sets: DataFrame) -> DataFrame:
    return sets.withColumns({"size": F.size("members"), "mask": ds.mask(F.col("members"))})


def _growth(weak: DataFrame) -> tuple[int, int]:
    """How many weak sets there are, and how many sets the join step makes of them."""
    prefix = F.expr("slice(members, 1, size(members) - 1)")
    r = weak.groupBy(prefix.alias("p")).agg(F.count(F.lit(1)).alias("n")).agg(F.sum("n").alias("n"), F.sum(F.expr("n * (n - 1) div 2")).alias("j")).first()
    return r["n"] or 0, r["j"] or 0


def _exact_subsets(ds: Dataset, found: DataFrame, layout: str) -> DataFrame:
    """found with max_sub_c from counts, where bounds had stood for them."""
    subs = found.select("members", F.explode(without_each(F.col("members"))).alias("sub")).where(F.size("sub") > 1)
    c = multi_information(ds, _sized(ds, subs.select(F.col("sub").alias("members")).distinct()), layout).select(F.col("members").alias("sub"), F.col("c").alias("sc"))
    most = subs.join(c, "sub").groupBy("members").agg(F.max("sc").alias("most"))
    return found.join(most, "members", "left").withColumn("max_sub_c", F.coalesce("most", F.lit(0.0))).drop("most")


def mine_levelwise(ds: Dataset, alpha: float, beta: float, max_size: int, bounds: Iterable[str] = ("pair",), hamming: str = "tight", layout: str = "auto", exact_scores: bool = True) -> Mined:
    """bounds: any of pair, add, replace.  The subset test makes every pair of a candidate weak, so it contains the conflict cut.

    A level is two tables in the shared folder, the candidates with their intervals and the same with what was counted;
    a level's tables go as soon as the next one stands, but for the rows that are found.
    """
    check_thresholds(alpha, beta)
    chosen = set(bounds)
    if chosen - {"pair", "add", "replace"}:
        raise ValueError(f"unknown bounds {sorted(chosen)}")
    if not ds.binary:
        chosen &= {"pair"}
    layout = ds.layout() if layout == "auto" else layout
    profile: list[tuple[int, str, int]] = []
    pairs = settled(_pairs(ds), "pairs")
    two = pairs.select(F.array("i", "j").alias("members"), F.col("mi").alias("c"))
    columns = ["members", "size", "mask", "c", "max_sub_c"]
    found = [_sized(ds, two.where(F.col("c") >= beta - EPS)).withColumn("max_sub_c", F.lit(0.0)).select(*columns)]
    weak = two.where(F.col("c") <= alpha + EPS).select("members", F.col("c").alias("lo"), F.col("c").alias("hi"))
    n, joined = _growth(weak)
    profile += [(2, "pairs", len(ds.features) * (len(ds.features) - 1) // 2), (2, "weak", n)]
    own, inexact, size, spent = B.own_entropies(ds), 0, 2, None
    while size < max_size and joined:
        size += 1
        step = subset_prune(join_step(weak), weak, F.max("lo").alias("lb_subset"), F.min(F.col("hi") + F.get(own, F.col("gone"))).alias("ub_subset"), F.max("hi").alias("max_sub_c"))
        level = _sized(ds, step)
        lower, upper = ["lb_subset"], ["ub_subset"]
        if "pair" in chosen:
            level = B.pairwise(ds, level, pairs)
            lower, upper = [*lower, "lb_pair"], [*upper, "ub_pair"]
        if "add" in chosen:
            level = settled(level, "candidates")
            grown = level.select("members", F.explode("members").alias("x")).withColumn("parent", F.array_remove("members", F.col("x"))).join(weak.withColumnRenamed("members", "parent"), "parent")
            add = B.adding(ds, grown, pairs, hamming).groupBy("members").agg(F.max("lb_add").alias("lb_add"), F.min("ub_add").alias("ub_add"))
            level = level.join(add, "members")
            lower, upper = [*lower, "lb_add"], [*upper, "ub_add"]
        if "replace" in chosen:  # a first wave counts one sibling of each prefix, and the others are bounded from it
            level = settled(level, "candidates")
            prefix = F.expr("slice(members, 1, size(members) - 1)")
            pivots = level.groupBy(prefix.alias("p")).agg(F.min("members").alias("members"))
            pc = multi_information(ds, _sized(ds, pivots.select("members")), layout).select("members", F.col("c").alias("pivot_c"))
            level = settled(level.join(pc, "members", "left"), "pivots")
            rep = B.from_pivot(ds, level.select("members", F.col("pivot_c").alias("c")), pairs, hamming)
            level = level.join(rep, "members", "left")
            lower, upper = [*lower, "lb_rep", "pivot_c"], [*upper, "ub_rep", "pivot_c"]
        level = settled(B.combine(level, lower, upper).withColumn("case", B.decide(F.col("lb"), F.col("ub"), alpha, beta)), "level")
        ask = level.where(F.col("case").isin([1, 2, 5, 6] if exact_scores else [2, 5, 6]))
        c = multi_information(ds, ask.select("members", "size", "mask"), layout).select("members", "c")
        done = settled(level.select("members", "size", "mask", "max_sub_c", "lb", "ub", "case").join(c, "members", "left"), "counted")
        dropped(level)
        is_weak = F.when(F.col("c").isNull(), F.col("case") == 4).otherwise(F.col("c") <= alpha + EPS)
        tally = {r["case"]: r for r in done.groupBy("case").agg(F.count(F.lit(1)).alias("n"), F.count("c").alias("counted")).collect()}
        profile += [(size, "joined", joined), (size, "candidates", sum(r["n"] for r in tally.values()))]
        profile += [(size, f"case {k}", r["n"]) for k, r in sorted(tally.items())]
        profile.append((size, "counted", sum(r["counted"] for r in tally.values())))
        inexact += tally[4]["n"] if 4 in tally else 0
        score = F.col("c") if exact_scores else F.coalesce("c", F.when(F.col("case") == 1, F.col("lb")))
        found.append(done.withColumn("c", score).where(F.col("c") >= beta - EPS).select(*columns))
        weak = done.where(is_weak).select("members", F.coalesce("c", "lb").alias("lo"), F.coalesce("c", "ub").alias("hi"))
        n, joined = _growth(weak)
        profile.append((size, "weak", n))
    sets = found[0]
    for f in found[1:]:
        sets = sets.unionByName(f)
    if inexact:
        sets = _exact_subsets(ds, sets, layout)
    return Mined(sets, ds.spark.createDataFrame(profile, "level int, rule string, n long"), joined > 0)


@dataclass(frozen=True)
class Walked:
    """What all subtrees share: the merged codes, and the features' entropies, pair informations and distances.

    Binary features of codes that all occur once are bit strings besides, one number each.
    """

    values: np.ndarray
    w: np.ndarray
    widths: tuple[int, ...]
    h: np.ndarray
    mi: np.ndarray
    ham: np.ndarray | None
    bits: tuple[int, ...] = ()

    @cached_property
    def rows(self) -> int:
        return int(self.w.sum())

    def entropy(self, members: tuple[int, ...]) -> float:
        """Joint entropy of a set."""
        if not (rows := self.rows):
            return 0.0
        if self.bits:
            parts = [(1 << rows) - 1]
            for m in members:
                ones = [x & self.bits[m] for x in parts]
                parts = [x for x in ones if x] + [y for x, z in zip(parts, ones, strict=True) if (y := x ^ z)]
            return math.log2(rows) - sum(n * math.log2(n) for n in map(int.bit_count, parts)) / rows
        cell, at = np.zeros(len(self.w), np.int64), 0
        for m in members:
            cell |= self.values[:, m].astype(np.int64) << at
            at += self.widths[m]
        n = np.bincount(cell, self.w, 1 << at)
        n = n[n > 0]
        return float(np.log2(rows) - (n * np.log2(n)).sum() / rows)

    @classmethod
    def of(cls, values: np.ndarray, w: np.ndarray, widths: Sequence[int]) -> Walked:
        rows, m = int(w.sum()), values.shape[1]
        if max(widths, default=1) > 1:
            bare = cls(values, w, tuple(widths), np.zeros(0), np.zeros(0), None)
            own = np.array([bare.entropy((i,)) for i in range(m)])
            mi = np.zeros((m, m))
            for i in range(m):
                for j in range(i + 1, m):
                    mi[i, j] = mi[j, i] = max(own[i] + own[j] - bare.entropy((i, j)), 0.0)
            return cls(values, w, tuple(widths), own, mi, None)
        both = np.zeros((m, m))
        for s in range(0, len(w), 1 << 16):
            x = values[s : s + (1 << 16)].astype(float)
            both += (x * w[s : s + (1 << 16), None]).T @ x
        ones = np.diag(both)
        part = lambda n: np.where(n > 0, n / max(rows, 1) * np.log2(max(rows, 1) / np.maximum(n, 1)), 0.0)
        own = part(ones) + part(rows - ones)
        mi = np.maximum(own[:, None] + own - sum(map(part, (both, ones[:, None] - both, ones - both, rows - ones[:, None] - ones + both))), 0.0)
        np.fill_diagonal(mi, 0.0)
        once = len(w) and int(w.max()) == 1
        bits = tuple(int.from_bytes(np.packbits(values[:, i].astype(np.uint8), bitorder="little").tobytes(), "little") for i in range(m)) if once else ()
        return cls(values, w, tuple(widths), own, mi, np.rint(ones[:, None] + ones - 2 * both), bits)


class Explorer:
    """A walk of the enumeration tree with a memo of counted sets; the counters tell what was cut and why."""

    def __init__(self, data: Walked, alpha: float, beta: float, max_size: int, bounds: set[str], conflict_prune: bool, hamming: str, order: str = "suffix_first"):
        self.data, self.rows, self.m = data, data.rows, len(data.widths)
        self.alpha, self.beta, self.max_size, self.bounds, self.conflict_prune, self.hamming, self.order = alpha, beta, max_size, bounds, conflict_prune, hamming, order
        self.memo: dict[tuple[int, ...], float] = {}
        self.profile: Counter = Counter()
        self.found: list[tuple[tuple[int, ...], float, float]] = []
        self.h, self.mi, self.ham = data.h.tolist(), data.mi, data.ham

    def c(self, members: tuple[int, ...]) -> float:
        if len(members) < 2:
            return 0.0
        if len(members) == 2:
            return float(self.mi[members])
        if members not in self.memo:
            self.profile[len(members), "counted"] += 1
            self.memo[members] = max(sum(self.h[m] for m in members) - self.data.entropy(members), 0.0)
        return self.memo[members]

    def largest_subset(self, members: tuple[int, ...]) -> float:
        """The largest c of a maximal subset, or the first that is not weak."""
        self.profile[len(members), "subset tests"] += 1
        most = 0.0
        for i in range(len(members)):
            most = max(most, self.c(members[:i] + members[i + 1 :]))
            if most > self.alpha + EPS:
                break
        return most

    def interval(self, v: tuple[int, ...], lo: float, hi: float, sibling: tuple[int, float, float] | None) -> tuple[float, float]:
        n, x = len(v), v[-1]
        total = sum(self.h[m] for m in v)
        lb, ub = 0.0, total - max(self.h[m] for m in v)
        if "pair" in self.bounds or n == 2:
            ps = [(i, j) for k, i in enumerate(v) for j in v[k + 1 :]]
            lb = max(lb, sum(self.mi[p] for p in ps) / (n - 1))
            ub = min(ub, total - max(self.h[i] + self.h[j] - self.mi[i, j] for i, j in ps))
        if "add" in self.bounds and self.ham is not None:
            step = min(B.distance_step_number(int(self.ham[x, m]), self.rows, self.hamming) for m in v[:-1])
            lb, ub = max(lb, lo + self.h[x] - step), min(ub, hi + self.h[x])
            if self.hamming == "tight":
                lb = max(lb, lo)
        if "replace" in self.bounds and sibling is not None and self.ham is not None:
            old, slo, shi = sibling
            step = B.distance_step_number(int(self.ham[x, old]), self.rows, self.hamming)
            lb, ub = max(lb, slo + self.h[x] - self.h[old] - step), min(ub, shi + self.h[x] - self.h[old] + step)
        return lb, ub

    def visit(self, v: tuple[int, ...], lo: float, hi: float, sibling: tuple[int, float, float] | None) -> tuple[float, float] | None:
        """Visits a node below a weak parent within [lo, hi]; gives the interval of its c if it got one."""
        n = len(v)
        self.profile[n, "nodes"] += 1
        a, b = self.alpha + EPS, self.beta - EPS
        if self.conflict_prune and n > 2 and any(self.mi[v[-1], m] > a for m in v[:-1]):
            self.profile[n, "conflict cut"] += 1
            return None
        lb, ub = self.interval(v, lo, hi, sibling)
        if lb >= b:
            case = 1
        elif lb > a:
            case = 2 if ub >= b else 3
        elif ub <= a:
            case = 4
        else:
            case = 6 if ub >= b else 5
        self.profile[n, f"case {case}"] += 1
        if case in (2, 5, 6):
            if case == 2 and self.largest_known(v) > a:
                return lb, ub
            lb = ub = self.c(v)
        if case != 4 and lb >= b:
            if (most := self.largest_subset(v)) <= a:
                self.found.append((v, self.c(v), most))
        elif ub <= a:
            self.descend(v, lb, ub)
        return lb, ub

    def largest_known(self, v: tuple[int, ...]) -> float:
        """The largest c among maximal subsets that have been counted."""
        return max((self.memo.get(v[:i] + v[i + 1 :], 0.0) if len(v) > 3 else float(self.mi[v[:i] + v[i + 1 :]]) for i in range(len(v))), default=0.0) if len(v) > 2 else 0.0

    def descend(self, v: tuple[int, ...], lo: float, hi: float) -> None:
        if len(v) >= self.max_size:
            self.profile[len(v), "left to grow"] += v[-1] + 1 < self.m
            return
        sibling = None
        later = range(v[-1] + 1, self.m)
        for x in reversed(later) if self.order == "suffix_first" else later:
            if (got := self.visit((*v, x), lo, hi, sibling)) is not None:
                sibling = (x, *got)


def mine_depth_first(ds: Dataset, alpha: float, beta: float, max_size: int, bounds: Iterable[str] = ("pair", "add", "replace"), conflict_prune: bool = True, order: str = "suffix_first", hamming: str = "paper") -> Mined:
    """A subtree for each pair of first members, dealt over tasks; the merged codes are broadcast, so they must be few (BROADCAST_BYTES).

    A subset outside of a task's subtree is counted on demand and kept while the subtree lasts.
    """
    check_thresholds(alpha, beta)
    if order not in ("suffix_first", "lexicographic"):
        raise ValueError(f"unknown order {order}")
    features, words, widths, chosen, m = ds.features, ds.words, [f.width for f in ds.features], set(bounds), len(ds.features)
    if ds.distinct_codes() * (m + 8) > BROADCAST_BYTES or max(widths, default=1) > 8:
        raise ValueError("too many distinct codes to broadcast; use mine_levelwise")
    got = [(v.astype(np.uint8), w) for v, w in (unpack(b, features, words) for b in ds.codes.select("code", "w").toArrow().to_batches())]
    values = np.concatenate([v for v, _ in got]) if got else np.zeros((0, m), np.uint8)
    w = np.concatenate([x for _, x in got]) if got else np.zeros(0, np.int64)
    shared = ds.spark.sparkContext.broadcast(Walked.of(values, w, widths))

    def run(batches):
        for batch in batches:
            found, profile = [], Counter()
            for first, second in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                walk = Explorer(shared.value, alpha, beta, max_size, chosen, conflict_prune, hamming, order)
                if max_size > 1:
                    walk.visit((first, second), 0.0, 0.0, None)
                else:
                    walk.descend((first,), 0.0, 0.0)
                found += walk.found
                profile.update(walk.profile)
            out = [(list(s), c, most, None, None, None) for s, c, most in found] + [(None, None, None, level, rule, int(n)) for (level, rule), n in profile.items()]
            kinds = [pa.list_(pa.int32()), pa.float64(), pa.float64(), pa.int32(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], k) for i, k in enumerate(kinds)], names=["members", "c", "max_sub_c", "level", "rule", "n"])

    # subtrees shrink with their first members, so a hash mixes long and short ones
    parts = max(1, min(m * (m - 1) // 2, 4 * ds.spark.sparkContext.defaultParallelism))
    firsts = ds.spark.range(m).select(F.col("id").cast("int").alias("i")).withColumn("j", F.explode(F.filter(F.sequence(F.lit(0), F.lit(max(m - 1, 0))), lambda j: j > F.col("i"))))
    rows = settled(firsts.repartition(parts, "i", "j").mapInArrow(run, "members array<int>, c double, max_sub_c double, level int, rule string, n long"), "walk")
    sets = _sized(ds, rows.where("members is not null").select("members", "c", "max_sub_c")).select("members", "size", "mask", "c", "max_sub_c")
    profile = rows.where("rule is not null").groupBy("level", "rule").agg(F.sum("n").alias("n"))
    return Mined(sets, profile, bool(profile.where("rule = 'left to grow' and n > 0").count()))


def mine_exhaustive(ds: Dataset, alpha: float, beta: float, max_size: int) -> DataFrame:
    """Counts every set up to max_size and applies the definition."""
    check_thresholds(alpha, beta)
    c = settled(multi_information(ds, all_sets(ds, range(1, max_size + 1))).select("members", "size", "mask", "c"), "all")
    return _defined(c, alpha, beta)


def _defined(c: DataFrame, alpha: float, beta: float) -> DataFrame:
    """The irreducible ones among sets that are all scored."""
    strong = c.where((F.col("size") > 1) & (F.col("c") >= beta - EPS))
    subs = strong.select("members", F.explode("members").alias("x")).select("members", F.array_remove("members", F.col("x")).alias("sub"))
    worst = subs.join(c.select(F.col("members").alias("sub"), F.col("c").alias("sc")), "sub").groupBy("members").agg(F.max("sc").alias("max_sub_c"))
    return strong.join(worst, "members").where(F.col("max_sub_c") <= alpha + EPS).select("members", "size", "mask", "c", "max_sub_c")


def mine_cube(ds: Dataset, alpha: float, beta: float, max_size: int) -> DataFrame:
    """The exhaustive engine by GROUP BY CUBE over the feature columns; for a dozen features."""
    check_thresholds(alpha, beta)
    m = len(ds.features)
    if m > 14 or not ds.binary:
        raise ValueError("a cube is for at most 14 binary features")
    names = [f.name for f in ds.features]
    absent = F.grouping_id(*names)  # the first column is the highest bit; 1: not grouped by
    cells = ds.wide().cube(*names).agg(absent.alias("g"), F.sum("w").alias("n"))
    members = F.filter(F.sequence(F.lit(0), F.lit(m - 1)), lambda i: F.call_function("shiftright", F.col("g"), F.lit(m - 1) - i).bitwiseAND(F.lit(1)) == 0)
    h = cells.groupBy("g").agg(entropy_of(F.col("n"), ds.rows).alias("h")).withColumn("members", members).where(F.size("members").between(1, max_size))
    c = _sized(ds, h).withColumn("c", F.greatest(member_entropy_sum(ds) - F.col("h"), F.lit(0.0)))
    return _defined(settled(c.select("members", "size", "mask", "c"), "cube"), alpha, beta)


def mine_targeted(ds: Dataset, target: int, alpha: float, beta: float, max_size: int) -> DataFrame:
    """Irreducible sets that contain the target, growing only sets that do.

    A set grows from weak ones, so its subsets with the target are weak; the one without it is tested at the end.
    """
    check_thresholds(alpha, beta)
    marginals(ds)
    rests = ds.spark.createDataFrame([([m],) for m in range(len(ds.features)) if m != target], "rest array<int>")
    full = lambda df: _sized(ds, df.withColumn("members", F.array_sort(F.concat("rest", F.array(F.lit(target))))))
    strong, out = None, ["members", "size", "mask", "c", "max_sub_c"]
    for size in range(2, max_size + 1):
        c = settled(multi_information(ds, full(rests)).select("rest", "members", "size", "mask", "c", *(["sub_c"] if size > 2 else [F.lit(0.0).alias("sub_c")])), "scored")
        some = c.where(F.col("c") >= beta - EPS)
        strong = some if strong is None else strong.unionByName(some)
        weak = c.where(F.col("c") <= alpha + EPS).select(F.col("rest").alias("members"), "c")
        if size == max_size or not _growth(weak)[1]:
            break
        rests = settled(subset_prune(join_step(weak), weak, F.max("c").alias("sub_c")).withColumnRenamed("members", "rest"), "rests")
    lone = strong.where("size = 2").select("members", "size", "mask", "c", F.lit(0.0).alias("max_sub_c"))
    wide = settled(strong.where("size > 2"), "strong")
    below = multi_information(ds, _sized(ds, wide.select(F.col("rest").alias("members")).distinct())).select(F.col("members").alias("rest"), F.col("c").alias("rest_c"))
    tested = wide.join(below, "rest").withColumn("max_sub_c", F.greatest("sub_c", "rest_c")).where(F.col("max_sub_c") <= alpha + EPS)
    return lone.unionByName(tested.select(*out))


def mine_cross_regions(ds: Dataset, region_a: str, region_b: str, target: int, alpha: float, beta: float) -> DataFrame:
    """Irreducible triples of a feature of each region and the target.

    The pair passes come first: |A| + |B| pairs with the target, then the cross pairs of what is left; only triples of
    three weak pairs are counted.
    """
    check_thresholds(alpha, beta)
    region = {f.index: f.group for f in ds.features}
    weak = F.col("c") <= alpha + EPS
    sides = multi_information(ds, sets_frame(ds, [[x, target] for x in region if region[x] in (region_a, region_b) and x != target])).where(weak)
    sides = settled(sides.select(F.get(F.array_remove("members", F.lit(target)), F.lit(0)).alias("x"), F.col("c").alias("xt")), "sides")
    groups = F.array(*[F.lit(region[m]) for m in sorted(region)])
    a = sides.where(F.get(groups, F.col("x")) == region_a)
    b = sides.where(F.get(groups, F.col("x")) == region_b).select(F.col("x").alias("y"), F.col("xt").alias("yt"))
    cross = _sized(ds, a.join(F.broadcast(b), F.col("x") != F.col("y")).withColumn("members", F.array_sort(F.array("x", "y"))))  # of two catalogues
    pairs = settled(multi_information(ds, cross).where(weak).select("x", "y", F.greatest("xt", "yt", "c").alias("max_sub_c")), "cross")
    triples = _sized(ds, pairs.withColumn("members", F.array_sort(F.array("x", "y", F.lit(target)))))
    return multi_information(ds, triples).where(F.col("c") >= beta - EPS).select("members", "size", "mask", "c", "max_sub_c")


def top_k(result: DataFrame, k: int) -> DataFrame:
    return result.orderBy(F.desc("c"), "mask").limit(k)


def sample_features(ds: Dataset, n: int, seed: int = 0) -> Dataset:
    """A data set of n features, taken by a hash of their names."""
    order = ds.spark.createDataFrame([(f.index, f.name) for f in ds.features], "m int, name string").orderBy(F.xxhash64("name", F.lit(seed)), "m").limit(n)
    return ds.select(sorted(r["m"] for r in order.collect()))


def sample_rows(df: DataFrame, key: Sequence[str], n: int, seed: int = 0) -> DataFrame:
    """n rows, taken by a hash of their key, however the rows are partitioned."""
    return df.orderBy(F.md5(F.concat_ws(":", *[F.col(k).cast("string") for k in key], F.lit(str(seed)))), *key).limit(n)
