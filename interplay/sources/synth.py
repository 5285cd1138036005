"""Generated data sets.  Coins are hash bits of (row, feature, seed), so that every partitioning gives the same rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.layout import Dataset, bind
from .encoders import FeatureSpec

#: The embedded parities of the effectiveness experiment, target <- members, features counted from 1.
EMBEDDED = {10: (5, 15), 2: (4, 8, 13), 3: (6, 7, 9, 11)}


def _draw(feature: Column, seed: int) -> Column:
    """The first 20 bits of a digest of (row, feature, seed), which any SQL engine has."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.col("row").cast("string"), feature, F.lit(str(seed)))), 1, 5), 16, 10).cast("int")


def coin(feature: int, seed: int, p: float = 0.5) -> Column:
    """True with probability p."""
    return _draw(F.lit(str(feature)), seed) < int(p * (1 << 20))


def _dataset(rows: DataFrame, names: list[str]) -> Dataset:
    return bind(rows, [FeatureSpec(n, n, position=float(i)) for i, n in enumerate(names)])


def embedded_patterns(spark: SparkSession, rows: int = 150, features: int = 15, noise: float = 0.02, seed: int = 0) -> Dataset:
    """Fair coins with three parities, then every element flipped with probability `noise`."""
    clean: dict[int, Column] = {}
    for f in range(1, features + 1):
        if f not in EMBEDDED:
            clean[f] = coin(f, seed)
    for f, members in EMBEDDED.items():
        x = clean[members[0]]
        for m in members[1:]:
            x = x != clean[m]
        clean[f] = x
    names = [f"f{f}" for f in range(1, features + 1)]
    df = spark.range(rows).withColumnRenamed("id", "row")
    return _dataset(df.select("row", *[(clean[f] != coin(1000 + f, seed, noise)).alias(n) for f, n in enumerate(names, 1)]), names)


def embedded_masks() -> list[int]:
    return [sum(1 << (m - 1) for m in (f, *members)) for f, members in EMBEDDED.items()]


def xor_triple(spark: SparkSession, rows: int, seed: int = 0) -> Dataset:
    """Two independent coins and their parity."""
    df = spark.range(rows).withColumnRenamed("id", "row").select(coin(1, seed).alias("a"), coin(2, seed).alias("b"))
    return _dataset(df.withColumn("c", F.col("a") != F.col("b")), ["a", "b", "c"])


def marker_chain(spark: SparkSession, rows: int, features: int, flip: float, seed: int = 0, copies: int = 1) -> Dataset:
    """Neighbouring columns differ with probability `flip`, as linked markers do; each row occurs `copies` times."""
    names = [f"m{f}" for f in range(features)]
    start, turn = 1 << 19, int(flip * (1 << 20))
    coins = F.transform(F.sequence(F.lit(0), F.lit(features - 1)), lambda f: F.when(_draw(f.cast("string"), seed) < F.when(f == 0, start).otherwise(turn), 1).otherwise(0))
    steps = F.aggregate(coins, F.array().cast("array<int>"), lambda a, c: F.concat(a, F.array((F.coalesce(F.try_element_at(a, F.lit(-1)), F.lit(0)) + c) % 2)))
    df = scale_up(spark.range(rows).withColumnRenamed("id", "row").select(steps.alias("x")), copies)
    return bind(df, [FeatureSpec(n, f"(x[{i}] = 1)", position=float(i)) for i, n in enumerate(names)])


def scale_up(df: DataFrame, factor: int) -> DataFrame:
    """Every row `factor` times."""
    return df.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.lit(factor)))).drop("_copy")
