"""Ordering a mode by potential, without a global window."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tuplerank.storage import cut


def rank_mode(potentials: DataFrame, partitions: int | None = None) -> DataFrame:
    """Adds rank (from 1) by g descending, then idx.

    Rows are range-partitioned by the order itself, numbered inside their partition
    and shifted by the sizes of the partitions before; the only thing that reaches
    the driver is one size per partition. The result is materialised.
    """
    order = [F.desc("g"), F.asc("idx")]
    ranged = potentials.repartitionByRange(partitions, *order) if partitions else potentials.repartitionByRange(*order)
    placed = cut(ranged.withColumn("__p", F.spark_partition_id()))
    sizes = {r["__p"]: r["n"] for r in placed.groupBy("__p").agg(F.count("*").alias("n")).collect()}
    before, shift = 0, []
    for p in sorted(sizes):
        shift += [F.lit(p), F.lit(before).cast("long")]
        before += sizes[p]
    if not shift:
        return placed.drop("__p").withColumn("rank", F.lit(1).cast("long")).limit(0)
    local = F.row_number().over(Window.partitionBy("__p").orderBy(*order))
    return cut(placed.withColumn("rank", (local + F.create_map(*shift)[F.col("__p")]).cast("long")).drop("__p"))


def cut_blocks(ranked: DataFrame, b: int) -> DataFrame:
    """Adds block (from 0): runs of b consecutive ranks."""
    return ranked.withColumn("block", F.floor((F.col("rank") - 1) / F.lit(b)).cast("int"))


def block_maxima(blocks: DataFrame) -> DataFrame:
    """(block, g_max, n_rows), one row per block."""
    return blocks.groupBy("block").agg(F.max("g").alias("g_max"), F.count("*").alias("n_rows"))


def pack_blocks(blocks: DataFrame, n: int) -> DataFrame:
    """One row per block with its rows as arrays in rank order; a block has at most b rows.

    A column ``att`` (attribute of a tuple predicate), if there is one, is packed along.
    """
    att = [c for c in blocks.columns if c == "att"]
    rows = F.sort_array(F.collect_list(F.struct("rank", "idx", "g", "vec", *att)))
    packed = blocks.groupBy(F.col("block").alias(f"j{n}")).agg(rows.alias("r"))
    return packed.select(
        f"j{n}", F.col("r.idx").alias(f"idx{n}"), F.col("r.g").alias(f"g{n}"),
        F.flatten(F.transform("r.vec", lambda v: v.cast("array<double>"))).alias(f"vec{n}"),
        *[F.col("r.att").alias(f"att{n}") for _ in att],
    )
