"""SQL surface: scalar functions, an aggregate and table functions over packed codes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())
def entropy_agg(n: pd.Series) -> float:
    """Aggregate: the entropy of cells with n rows each; the built-in form is measures.entropy_of."""
    x = n[n > 0].to_numpy(dtype=float)
    return float(np.log2(x.sum()) - (x * np.log2(x)).sum() / x.sum()) if len(x) else 0.0


@F.pandas_udf(T.IntegerType())
def popcount(mask: pd.Series) -> pd.Series:
    """Bits set in a mask; a fallback for engines without bit_count."""
    return pd.Series(np.bitwise_count(mask.to_numpy(dtype=np.uint64)).astype("int32"))


@F.udtf(returnType=T.StructType().add("sub", T.LongType()).add("size", T.IntegerType()))
class Submasks:
    """submasks(mask): every proper non-empty subset of a set's bits."""

    def eval(self, mask: int):
        sub = (mask - 1) & mask
        while sub:
            yield sub, sub.bit_count()
            sub = (sub - 1) & mask


@F.udtf(returnType=T.StructType().add("mask", T.LongType()).add("size", T.IntegerType()).add("c", T.DoubleType()))
class IrreducibleSets:
    """irreducible_sets(TABLE(codes) WITH SINGLE PARTITION, alpha, beta, max_size): codes has code and w.

    The table is read into one task, so it is for merged codes of a few features.
    """

    def __init__(self):
        self.codes: list[int] = []
        self.w: list[int] = []
        self.args = (0.0, 0.0, 0)

    def eval(self, row, alpha: float, beta: float, max_size: int):
        self.codes.append(row["code"])
        self.w.append(row["w"])
        self.args = (alpha, beta, max_size)

    def terminate(self):
        from ..operators.search import Explorer, Walked

        if not self.codes:
            return
        code, w = np.array(self.codes, np.int64), np.array(self.w, np.int64)
        m = int(code.max()).bit_length()
        data = Walked.of(code[:, None] >> np.arange(m) & 1, w, [1] * m)
        walk = Explorer(data, float(self.args[0]), float(self.args[1]), int(self.args[2]), {"pair"}, True, "tight")
        for root in reversed(range(m)):
            walk.descend((root,), 0.0, 0.0)
        for members, c, _ in walk.found:
            yield sum(1 << i for i in members), len(members), float(c)


def register_sql(spark: SparkSession) -> None:
    """Installs f_term, binary_entropy, set_label, entropy_agg, popcount, submasks and irreducible_sets in the session."""
    for text in (
        "f_term(k DOUBLE, total DOUBLE) RETURNS DOUBLE RETURN CASE WHEN k <= 0 THEN 0D ELSE k / total * log2(total / k) END",
        "binary_entropy(p DOUBLE) RETURNS DOUBLE RETURN CASE WHEN p <= 0 OR p >= 1 THEN 0D ELSE -(p * log2(p) + (1 - p) * log2(1 - p)) END",
        "set_label(mask BIGINT) RETURNS STRING RETURN array_join(transform(filter(sequence(0, 61), i -> (shiftright(mask, i) & 1) = 1), i -> CAST(i AS STRING)), '+')",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    spark.udf.register("entropy_agg", entropy_agg)
    spark.udf.register("popcount", popcount)
    spark.udtf.register("submasks", Submasks)
    spark.udtf.register("irreducible_sets", IrreducibleSets)
