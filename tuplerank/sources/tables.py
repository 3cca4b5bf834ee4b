"""Reading tables and tuple files, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplerank.space import tuple_columns


def load(spark: SparkSession, folder: str, name: str, cols: list[str] | None = None) -> DataFrame:
    """A Parquet table of a folder, with only the wanted columns in the scan."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    return df.select(*cols) if cols else df


def tensor_schema(n: int) -> T.StructType:
    return T.StructType([T.StructField(c, T.LongType()) for c in tuple_columns(n)])


def read_tuples(spark: SparkSession, path: str, fmt: str = "csv", n: int = 3, **options) -> DataFrame:
    """Tuples i1..iN from csv, json, orc, parquet or text (one tuple a line, tab-separated)."""
    if fmt == "text":
        fmt, options = "csv", {"sep": "\t", **options}
    return spark.read.format(fmt).schema(tensor_schema(n)).options(**options).load(path)


def force(df: DataFrame) -> None:
    """Run a plan completely and throw its rows away."""
    df.write.format("noop").mode("overwrite").save()


def save_model(factors: list[DataFrame], folder: str) -> None:
    """One Parquet folder per mode, range-partitioned and sorted by idx."""
    for n, f in enumerate(factors):
        f.repartitionByRange("idx").sortWithinPartitions("idx").write.mode("overwrite").parquet(f"{folder}/mode{n + 1}")


def save_blocks(ranked: list[DataFrame], folder: str, group: int = 16) -> None:
    """Ranked and cut modes (idx, g, vec, rank, block), partitioned by groups of ``group`` blocks.

    A reader that wants some blocks opens only their groups' folders (partition pruning).
    """
    for n, r in enumerate(ranked):
        out = r.select("idx", "g", "vec", "rank", "block", F.floor(F.col("block") / F.lit(group)).cast("int").alias("block_group"))
        out.repartition("block_group").sortWithinPartitions("rank").write.mode("overwrite").partitionBy("block_group").parquet(f"{folder}/mode{n + 1}")


def load_blocks(spark: SparkSession, folder: str, n: int, blocks: list[int] | None = None, group: int = 16) -> DataFrame:
    """Mode ``n`` (from 0) of ``save_blocks``; with ``blocks`` only these, read from their groups alone."""
    df = spark.read.parquet(f"{folder}/mode{n + 1}")
    if blocks is not None:
        df = df.where(F.col("block_group").isin(sorted({b // group for b in blocks})) & F.col("block").isin(list(blocks)))
    return df.drop("block_group")


def save_bucketed(factors: DataFrame, table: str, buckets: int = 64) -> None:
    """A factor table of the catalog, bucketed and sorted by idx: joins on idx need no shuffle of it."""
    factors.write.mode("overwrite").bucketBy(buckets, "idx").sortBy("idx").saveAsTable(table)


def load_model(spark: SparkSession, folder: str, n: int) -> list[DataFrame]:
    return [spark.read.parquet(f"{folder}/mode{k + 1}") for k in range(n)]


def register_views(spark: SparkSession, folder: str, names: list[str]) -> None:
    for name in names:
        load(spark, folder, name).createOrReplaceTempView(name)
