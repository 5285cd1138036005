"""All pairs from one scan: co-occurrence, Hamming distance, mutual information, and what is read from them."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.measures import EPS, f_term
from .layout import Dataset, unpack


def _information(n11: Column, ni: Column, nj: Column, rows: int) -> Column:
    """Mutual information from the four cells of a pair."""
    if rows <= 0:
        return F.lit(0.0)
    joint = f_term(n11, rows) + f_term(ni - n11, rows) + f_term(nj - n11, rows) + f_term(F.lit(rows) - ni - nj + n11, rows)
    single = lambda n: f_term(n, rows) + f_term(F.lit(rows) - n, rows)
    return F.greatest(single(ni) + single(nj) - joint, F.lit(0.0))


def _with_measures(counts: DataFrame, rows: int) -> DataFrame:
    """i, j, n11, ham, mi, ni, nj from counts with i, j, n11, ni, nj."""
    n11, ni, nj = F.col("n11"), F.col("ni"), F.col("nj")
    return counts.select("i", "j", "n11", (ni + nj - 2 * n11).alias("ham"), _information(n11, ni, nj, rows).alias("mi"), "ni", "nj")


def pair_stats(ds: Dataset) -> DataFrame:
    """i < j, n11, ham, mi, ni, nj of all pairs of binary features: one weighted Gram matrix per task, then sums."""
    if not ds.binary:
        raise ValueError("pair_stats needs binary features; use field_pairs")
    features, words, m = ds.features, ds.words, len(ds.features)

    def gram(batches):
        total = np.zeros((m, m))
        for batch in batches:
            x, w = unpack(batch, features, words)
            x = x.astype(float)
            total += (x * w[:, None]).T @ x
        i, j = np.triu_indices(m, 1)
        both, ones = np.rint(total[i, j]).astype("int64"), np.rint(np.diag(total)).astype("int64")
        for s in range(0, len(i), 1 << 16):
            e = s + (1 << 16)
            yield pa.RecordBatch.from_arrays([pa.array(i[s:e].astype("int32")), pa.array(j[s:e].astype("int32")), *(pa.array(c[s:e]) for c in (both, ones[i], ones[j]))], names=["i", "j", "n11", "ni", "nj"])

    counts = ds.codes.select("code", "w").mapInArrow(gram, "i int, j int, n11 long, ni long, nj long")
    return _with_measures(counts.groupBy("i", "j").agg(*[F.sum(c).alias(c) for c in ("n11", "ni", "nj")]), ds.rows)


def pair_stats_sparse(presence: DataFrame, row: str, item: str, rows: int, unmet: bool = True) -> DataFrame:
    """The same from transactions (row, item), by a self-join on the row; items are numbers.

    Without unmet only pairs that occur together are listed.  The work is the sum of squared row lengths, so rows should be short.
    """
    one = presence.select(F.col(row).alias("r"), F.col(item).alias("f")).distinct()
    own = one.groupBy("f").agg(F.count(F.lit(1)).alias("n"))
    other = one.select("r", F.col("f").alias("j"))
    met = one.withColumnRenamed("f", "i").join(other, "r").where("i < j").groupBy("i", "j").agg(F.count(F.lit(1)).alias("n11"))
    i, j = own.select(F.col("f").alias("i"), F.col("n").alias("ni")), own.select(F.col("f").alias("j"), F.col("n").alias("nj"))
    if not unmet:
        return _with_measures(met.join(i, "i").join(j, "j"), rows)
    every = i.join(j, F.col("i") < F.col("j"))  # of the items, all pairs of which are asked for
    return _with_measures(every.join(met, ["i", "j"], "left").withColumn("n11", F.coalesce("n11", F.lit(0).cast("long"))), rows)


def field_pairs(ds: Dataset) -> DataFrame:
    """i < j and mi for features of any cardinality."""
    from .info import all_sets, multi_information

    out = multi_information(ds, all_sets(ds, [2]))
    return out.select(F.get("members", F.lit(0)).alias("i"), F.get("members", F.lit(1)).alias("j"), F.col("c").alias("mi"))


def conflict_edges(pairs: DataFrame, alpha: float) -> DataFrame:
    """Pairs that are not weak: no irreducible set has both of them among three or more members."""
    return pairs.where(F.col("mi") > alpha + EPS).select("i", "j", "mi")


def conflict_lists(pairs: DataFrame, alpha: float) -> DataFrame:
    """feature and its conflicts, in order."""
    e = conflict_edges(pairs, alpha)
    both = e.select("i", "j").unionByName(e.select(F.col("j").alias("i"), F.col("i").alias("j")))
    return both.groupBy(F.col("i").alias("feature")).agg(F.array_sort(F.collect_list("j")).alias("conflicts"))  # at most a row of the catalogue


def strong_pairs(pairs: DataFrame, threshold: float) -> DataFrame:
    """The baseline that looks at pairs only."""
    return pairs.where(F.col("mi") >= threshold - EPS).select("i", "j", "mi")


def pair_measure(pairs: DataFrame, rows: int, kind: str = "pearson") -> DataFrame:
    """i, j, value: pearson (on 0/1 data also Spearman and phi) or chi2 (rows times its square); null for a constant feature."""
    n = F.lit(float(rows))
    below = F.sqrt(F.col("ni") * (n - F.col("ni")) * F.col("nj") * (n - F.col("nj")))
    phi = F.when(below > 0, (n * F.col("n11") - F.col("ni") * F.col("nj")) / below)
    if kind in ("pearson", "spearman"):
        value = phi
    elif kind == "chi2":
        value = n * phi * phi
    else:
        raise ValueError(f"unknown measure {kind}")
    return pairs.select("i", "j", value.alias("value"))
