"""Shared helpers: durable intermediate tables, skew-proof look-ups, gapless ranks, tokenizer files."""

from __future__ import annotations

import ctypes
import gc

import pyarrow as pa
from py4j.protocol import Py4JError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..sources.durable import settled

#: A key that holds more than one in HOT_SHARE rows is hot; there are fewer than HOT_SHARE such keys.
HOT_SHARE = 1000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def written(df: DataFrame, hint: str) -> DataFrame:
    """Cut the lineage: df as a parquet table in the folder that all executors share.

    Task retries are safe (the committer publishes whole tasks only), and a lost executor loses nothing.
    """
    return settled(df, hint)


def trimmed() -> None:
    """Gives memory that this Python process has freed back to the system."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def jvm_trimmed(spark: SparkSession) -> str:
    """Gives memory outside of its heap that the driver's JVM has freed back to the system; what the JVM says to that, nothing where it can't.

    Many short jobs leave some hundred MB there, from compiled code and threads that have ended.
    """
    sc = spark.sparkContext
    jvm, objects = sc._jvm, sc._gateway.new_array(sc._jvm.java.lang.Object, 4)
    try:
        objects[0] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
        objects[1] = "systemTrimNativeHeap"
        invoke = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
        return invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), objects)
    except Py4JError:
        return ""


def tidied(spark: SparkSession) -> None:
    """Lets the driver forget plans and broadcasts that nothing refers to any more, after a part with many small jobs.

    Their memory would otherwise be held until the driver's heap is full.
    """
    gc.collect()
    trimmed()
    spark.sparkContext._jvm.System.gc()
    jvm_trimmed(spark)


def rested(spark: SparkSession) -> None:
    """tidied(), and the same on the executors, by a task for each core: before a part that leaves little of their memory to Python.

    An executor's heap otherwise stays as large as an earlier part made it, beside the workers of the present one.
    """
    tidied(spark)
    n = spark.sparkContext.defaultParallelism
    collected = F.call_function("java_method", F.lit("java.lang.System"), F.lit("gc"))
    spark.range(0, n, 1, n).select(collected.alias("done")).write.format("noop").mode("overwrite").save()


#: Session settings, free to change while running: batches between Spark and Python stay small whatever the texts' length, and what is
#: broadcast without being asked for, through the driver's memory, is small too.
SETTINGS = {
    "spark.sql.execution.arrow.maxRecordsPerBatch": "1000", "spark.sql.execution.arrow.maxBytesPerBatch": "4m",
    "spark.sql.autoBroadcastJoinThreshold": "1m", "spark.sql.adaptive.autoBroadcastJoinThreshold": "1m",
}


def need(df: DataFrame, *columns: str) -> None:
    """Checks df for columns that an operator reads, and puts the settings in force under which it will read them."""
    for k, v in SETTINGS.items():
        df.sparkSession.conf.set(k, v)
    lost = [c for c in columns if c not in df.columns]
    if lost:
        raise ValueError(f"missing columns: {', '.join(lost)}")


def text_of(column: str = "text") -> Column:
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def lookup(left: DataFrame, right: DataFrame, keys: list[str], n: str, total: int, how: str = "inner") -> DataFrame:
    """left joined to right, whose keys are unique and whose column n counts the left rows of the key.

    Keys with more than total/HOT_SHARE rows number fewer than HOT_SHARE, so their hashes fit in a filter: their part of right is
    broadcast and their left rows stay where they are; all others are an ordinary shuffled join.  right should be a written table.
    """
    key = F.xxhash64(*keys)
    hot = [r[0] for r in right.where(F.col(n) > max(1, total // HOT_SHARE)).select(key).distinct().collect()]
    if not hot:
        return left.join(right, keys, how)
    near = left.where(key.isin(hot)).join(F.broadcast(right.where(key.isin(hot))), keys, how)
    return near.unionByName(left.where(~key.isin(hot)).join(right.where(~key.isin(hot)), keys, how))


def unused(df: DataFrame, *names: str) -> list[str]:
    """The names, each with as many underscores before it as make it different from all columns of df."""
    taken, out = {c.lower() for c in df.columns}, []
    for n in names:
        while n.lower() in taken:
            n = "_" + n
        out.append(n)
    return out


def ranked(df: DataFrame, group: list[str], bucket: Column, order: list[str], out: str) -> DataFrame:
    """Gapless ranks from 0 within each group, though a group may hold most rows; a column `out` of df is replaced.

    Rows of a group are spread over buckets; bucket sizes are summed into offsets, and only a bucket is sorted at once.
    """
    b, r, off, n, gb, *keys = unused(df, "_b", "_r", "_off", "_n", "_gb", *[f"_g_{c}" for c in group])
    put = df.withColumn(b, bucket)
    sizes = put.groupBy(*group, b).agg(F.count(F.lit(1)).alias(n))
    before = Window.partitionBy(*group).orderBy(b).rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select(*[F.col(c).alias(k) for c, k in zip(group, keys, strict=True)], F.col(b).alias(gb), F.coalesce(F.sum(n).over(before), F.lit(0)).alias(off))
    own = Window.partitionBy(*group, b).orderBy(*order)
    numbered = put.withColumn(r, F.row_number().over(own) - 1)
    cond = F.col(b) == F.col(gb)
    for c, k in zip(group, keys, strict=True):
        cond = cond & F.col(c).eqNullSafe(F.col(k))
    return numbered.join(offsets, cond).withColumn(out, (F.col(off) + F.col(r)).cast("long")).drop(b, r, off, gb, *keys)


def spread(df: DataFrame, *columns: str) -> Column:
    """A bucket for ranked(): as many as there are shuffle partitions, a setting that follows the size of the data."""
    return F.pmod(F.xxhash64(*columns), F.lit(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))))


def field(df: DataFrame, name: str) -> T.StructField:
    return df.schema[name]


def tokenizer_file(name: str) -> str:
    from interplay import _tokenizer_assets

    return _tokenizer_assets.path(name)
