"""Found sets as features of a decision tree: members merged into one categorical feature, and cross-validated accuracy."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.durable import settled
from .layout import Dataset


def combine_features(ds: Dataset, sets: Sequence[Sequence[int]]) -> DataFrame:
    """code, w and, for each set, level_<i>: its members' values as one number, densely ranked by the values that occur.

    The levels of a set are at most 2 to its width, so their table is small."""
    out = ds.codes
    for i, s in enumerate(sets):
        cell, at = F.lit(0).cast("long"), 0
        for m in sorted(s):
            cell = cell.bitwiseOR(F.call_function("shiftleft", ds.value(m).cast("long"), F.lit(at)))
            at += ds.features[m].width
        cells = ds.codes.select(cell.alias(f"_cell_{i}")).distinct()
        table = cells.select(f"_cell_{i}", (F.row_number().over(Window.orderBy(f"_cell_{i}")) - 1).alias(f"level_{i}"))  # 2 to the set's width rows at most
        out = out.withColumn(f"_cell_{i}", cell).join(F.broadcast(table), f"_cell_{i}").drop(f"_cell_{i}")
    return out


def combined_levels(ds: Dataset, members: Sequence[int]) -> DataFrame:
    """level, n: how many rows each combined level has."""
    return combine_features(ds, [members]).groupBy(F.col("level_0").alias("level")).agg(F.sum("w").alias("n"))


def design_matrix(rows: DataFrame, ds: Dataset, kind: str, sets: Sequence[Sequence[int]], target: int) -> DataFrame:
    """features (vector with categorical slots), label and the row's own columns.

    kind: all (every feature singly), members (those of the sets, singly) or combined (one slot per set).
    rows has code, a row's packed features, and anything else.
    """
    from pyspark.ml.feature import VectorAssembler, VectorIndexer

    inputs = {"all": [[f.index] for f in ds.features if f.index != target], "members": [[m] for m in sorted({m for s in sets for m in s if m != target})], "combined": [[m for m in s if m != target] for s in sets]}
    if kind not in inputs:
        raise ValueError(f"unknown kind {kind}")
    slots = inputs[kind]
    out = rows
    for i, s in enumerate(slots):
        value, at = F.lit(0).cast("long"), 0
        for m in s:
            value = value.bitwiseOR(F.call_function("shiftleft", ds.value(m).cast("long"), F.lit(at)))
            at += ds.features[m].width
        out = out.withColumn(f"_x{i}", value.cast("double"))
    out = out.withColumn("label", ds.value(target).cast("double"))
    out = VectorAssembler(inputCols=[f"_x{i}" for i in range(len(slots))], outputCol="_raw").transform(out)
    levels = max(2 ** sum(ds.features[m].width for m in s) for s in slots)
    return VectorIndexer(inputCol="_raw", outputCol="features", maxCategories=levels, handleInvalid="keep").fit(out).transform(out).select(*rows.columns, "features", "label")


def fit_cart(df: DataFrame, max_depth: int = 3, bins: int = 32, seed: int = 0):
    from pyspark.ml.classification import DecisionTreeClassifier

    tree = DecisionTreeClassifier(impurity="gini", maxDepth=max_depth, maxBins=bins, seed=seed)
    return (tree.setWeightCol("w") if "w" in df.columns else tree).fit(df)


def cv_accuracy(df: DataFrame, key: Sequence[str], folds: int = 10, max_depth: int = 3, seed: int = 0) -> DataFrame:
    """accuracy over all rows, each judged by a tree that has not seen its fold, and the share of the largest class."""
    each = df.withColumn("fold", F.pmod(F.xxhash64(*key, F.lit(seed)), F.lit(folds)).cast("int"))
    each = settled(each, "folds")
    out = None
    for k in range(folds):
        tree = fit_cart(each.where(F.col("fold") != k), max_depth, seed=seed)
        got = tree.transform(each.where(F.col("fold") == k)).agg(F.sum((F.col("prediction") == F.col("label")).cast("long")).alias("right"), F.count(F.lit(1)).alias("n"))
        out = got if out is None else out.unionByName(got)
    share = majority_share(each.select(F.col("label"), F.lit(1).alias("w")), "label")
    return out.agg((F.sum("right") / F.sum("n")).alias("accuracy")).join(F.broadcast(share), F.lit(True))


def majority_share(df: DataFrame, label: str) -> DataFrame:
    n = df.groupBy(label).agg(F.sum("w").alias("n"))
    return n.agg((F.max("n") / F.sum("n")).alias("majority_share"))
