"""Rendezvous hashing of stable record keys over weighted shards.

Every (key, shard) pair has a pseudo-random mark; a row goes to the shard with the best mark.  A further shard can
only win rows for itself, and a removed one only gives its own rows away.  Weights enter as w / -ln(u), under which
a shard wins a share of the keys in proportion to its weight.

Nulls: a null key is a key like any other (all its rows share a shard); a null text counts no bytes.  Repeated rows
go to the same shard and get slots of their own.  An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import need, ranked, spread, text_of


def _mark(key: list[str], shard: Column, weight: Column) -> Column:
    bits = F.shiftrightunsigned(F.xxhash64(*key, shard), 11).cast("double")
    return weight / -F.log((bits + F.lit(0.5)) / F.lit(float(2**53)))


def shard_of(key: Sequence[str], weights: Sequence[float]) -> Column:
    """The winning shard's number; shards with a weight of 0 win nothing."""
    if not weights or min(weights) < 0 or max(weights) <= 0:
        raise ValueError("weights must be non-negative, one at least positive")
    marks = [F.struct(_mark(list(key), F.lit(i), F.lit(float(w))).alias("m"), F.lit(-i).alias("s")) for i, w in enumerate(weights) if w > 0]
    best = F.array_max(F.array(*marks))
    return (-best["s"]).cast("int")


def assign(df: DataFrame, key: Sequence[str], weights: Sequence[float], shard: str = "shard", slot: str | None = "slot") -> DataFrame:
    """df with its shard and, if asked for, a gapless place in that shard, in place of columns of these names."""
    need(df, *key)
    out = df.withColumn(shard, shard_of(key, weights))
    if slot is None:
        return out
    return ranked(out, [shard], spread(df, *key), list(key), slot)


def moved(df: DataFrame, key: Sequence[str], before: Sequence[float], after: Sequence[float]) -> DataFrame:
    """How many rows go from which shard to which when the weights change."""
    return df.select(shard_of(key, before).alias("from_shard"), shard_of(key, after).alias("to_shard")).groupBy("from_shard", "to_shard").agg(F.count(F.lit(1)).alias("n"))


def sharded_documents(docs: DataFrame, shards: int = 40) -> DataFrame:
    need(docs, "doc_id", "text")
    rows = docs.select(
        "doc_id",
        (F.octet_length(text_of()) + F.lit(16)).cast("long").alias("size"),
        F.crc32(F.encode(text_of(), "UTF-8")).cast("long").alias("text_crc32"),
        F.lit("key").alias("law"),
        shard_of(["doc_id"], [1.0] * (shards + 1)).alias("grown_shard"),
    )
    return assign(rows, ["doc_id"], [1.0] * shards).select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")
