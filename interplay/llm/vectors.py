"""What both vector searches share: valid rows, equal vectors as one entry, and the answers of each query from its best entries.

The queries are a stated set, one row in a hundred.  Equal vectors, be they a third of the table, are one entry of the
index with the smallest ids that can be asked for, and one search if any of them is a query.  Vectors of each length are searched
among themselves.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.durable import dropped
from .common import lookup, need, written

QUERY_ROWS = 1024


def valid_rows(vectors: DataFrame, id_: str, vector: str, component: Callable[[Column], Column], zero: bool) -> DataFrame:
    """rid, vec_id, dim, v of the rows that take part; written, so that rid is settled once.

    Out are vectors that are null or empty, or hold a null or non-finite component, or (unless zero) are all zero; a null id
    never takes part.
    """
    need(vectors, id_, vector)
    x = F.transform(F.col(vector), lambda c: c.cast("double"))
    rows = vectors.where(F.col(id_).isNotNull() & F.col(vector).isNotNull()).select(F.col(id_).cast("long").alias("vec_id"), x.alias("x"))
    rows = rows.where(F.forall("x", lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < F.lit(float("inf")))) & (F.size("x") > 0))
    if not zero:
        rows = rows.where(F.exists("x", lambda c: c != 0))
    return written(rows.select(F.monotonically_increasing_id().alias("rid"), "vec_id", F.size("x").alias("dim"), F.transform("x", component).alias("v")), "vectors")


def entries(rows: DataFrame, every: int, top: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(gid, dim, v, first, ids): an entry per different vector with the ids (vec_id, rid) of its first top + 1 rows; (gid, dim, v) of the
    entries that are asked for; and (gid, rid, vec_id, n) of the queries, n being how many ask for the entry."""
    key = [F.xxhash64("v").alias("ha"), F.xxhash64(F.lit(1), "v").alias("hb"), "dim"]  # 128 bits stand for a vector
    named = rows.select("rid", "vec_id", *key)
    order = Window.partitionBy("ha", "hb", "dim").orderBy("vec_id", "rid")
    few = named.withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= top + 1)  # limited before the shuffle, too
    groups = few.groupBy("ha", "hb", "dim").agg(F.array_sort(F.collect_list(F.struct("vec_id", "rid"))).alias("ids"))
    groups = written(groups.select("ha", "hb", "dim", F.col("ids")[0]["rid"].alias("gid"), F.col("ids")[0]["vec_id"].alias("first"), "ids"), "groups")
    whole = written(rows.join(groups.select("gid", "first", "ids"), rows["rid"] == F.col("gid")).select("gid", "dim", "v", "first", "ids"), "entries")
    asks = named.where(F.pmod("vec_id", F.lit(every)) == 0)
    sizes = asks.groupBy("ha", "hb", "dim").agg(F.count(F.lit(1)).alias("n"))
    named_groups = written(groups.join(sizes, ["ha", "hb", "dim"]).select("ha", "hb", "dim", "gid", "n"), "asked")
    total = named_groups.agg(F.sum("n")).first()[0] or 0
    queries = written(lookup(asks, named_groups, ["ha", "hb", "dim"], "n", total).select("gid", "rid", "vec_id", "n"), "queries")
    asked = written(whole.join(named_groups.select("gid"), "gid", "left_semi").select("gid", "dim", "v"), "asked")
    dropped(groups, named_groups)
    return whole, asked, queries


def meet(index: DataFrame, asks: DataFrame, search: Callable[[pa.Table, pa.Table], pa.Table], schema: str, query_rows: int = QUERY_ROWS) -> DataFrame:
    """search(index rows of a block, what is asked of it) for each block of the index and each part of at most about query_rows asks.

    index and asks have a column block.
    """
    n = asks.groupBy("block").agg(F.ceil(F.count(F.lit(1)) / query_rows).cast("int").alias("parts"))
    n = F.broadcast(written(n, "parts"))  # a row per block
    left = index.join(n, "block").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")
    right = asks.join(n, "block").withColumn("part", F.pmod(F.xxhash64("gid"), F.col("parts")).cast("int")).drop("parts")
    right = right.toDF(*right.columns)  # columns of its own, though the asks may come from the index
    return left.groupBy("block", "part").cogroup(right.groupBy("block", "part")).applyInArrow(search, schema)


def best(found: DataFrame, k: int, *order: Column) -> DataFrame:
    """The k best hits of each asked entry (qgid) by order."""
    return found.withColumn("_r", F.row_number().over(Window.partitionBy("qgid").orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def answers(queries: DataFrame, hits: DataFrame, whole: DataFrame, top: int, falling: bool) -> DataFrame:
    """query_id, rank, vec_id, score and `about` of each query from hits (qgid, gid, score, about; the best top + 1 entries of each)."""
    score = -F.col("score") if falling else F.col("score")
    rows = hits.join(whole.select("gid", "ids"), "gid").select("qgid", "score", score.alias("by"), "about", F.inline("ids"))
    lists = rows.groupBy("qgid").agg(F.max("about").alias("about"), F.array_sort(F.collect_list(F.struct("by", "vec_id", "rid", "score"))).alias("list"))  # at most (top + 1) squared
    sizes = queries.select(F.col("gid").alias("qgid"), "n").distinct()
    lists = written(lists.join(sizes, "qgid"), "lists")
    each = lookup(queries.select(F.col("gid").alias("qgid"), F.col("rid").alias("own"), F.col("vec_id").alias("query_id")), lists, ["qgid"], "n", queries.count())
    kept = F.slice(F.filter("list", lambda x: x["rid"] != F.col("own")), 1, top)
    return each.select("query_id", "about", F.posexplode(kept).alias("at", "x")).select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("x.vec_id").alias("vec_id"), F.col("x.score").alias("score"), "about")


def matrix(column: pa.ChunkedArray | pa.Array, kind: str) -> np.ndarray:
    """A list column as a matrix."""
    n = len(column)
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = (flat.combine_chunks() if isinstance(flat, pa.ChunkedArray) else flat).flatten()
    return np.asarray(flat.to_numpy(zero_copy_only=False), dtype=kind).reshape(n, -1) if n else np.zeros((0, 0), kind)
