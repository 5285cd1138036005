"""Reading and writing: the given tables, 0/1 matrices, transactions, event streams, results and data sets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.layout import Dataset, Feature, from_codes

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_tables(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    return {name: table(spark, sf_dir, name) for name in TABLES}


def read_matrix(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """A 0/1 matrix, one column per feature; the schema is given, so that nothing is read to infer it."""
    if kind not in ("csv", "json", "parquet", "orc"):
        raise ValueError(f"unknown format {kind}")
    reader = spark.read.schema(schema)
    return reader.option("header", "true").csv(path) if kind == "csv" else reader.format(kind).load(path)


def read_transactions(df: DataFrame, row: str, item: str, items: list[str]) -> DataFrame:
    """Long (row, item) to one row with a 0/1 column per listed item."""
    return df.groupBy(row).agg(*[F.max((F.col(item) == i).cast("int")).alias(i) for i in items])


def read_event_stream(spark: SparkSession, folder: str, schema: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def write_result(df: DataFrame, path: str) -> None:
    """Found sets, a folder per size."""
    df.write.mode("overwrite").partitionBy("size").parquet(path)


def write_profile(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").partitionBy("level").parquet(path)


def save_dataset(ds: Dataset, path: str) -> None:
    ds.codes.write.mode("overwrite").parquet(f"{path}/codes")
    rows = [(f.index, f.name, f.word, f.shift, f.width, f.cardinality, f.group, f.position) for f in ds.features]
    ds.spark.createDataFrame(rows, "i int, name string, word int, shift int, width int, cardinality int, grp string, position double").coalesce(1).write.mode("overwrite").parquet(f"{path}/features")


def load_dataset(spark: SparkSession, path: str) -> Dataset:
    rows = spark.read.parquet(f"{path}/features").orderBy("i").collect()
    return from_codes(spark.read.parquet(f"{path}/codes"), [Feature(*r) for r in rows])
