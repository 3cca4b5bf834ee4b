"""Factor matrices: count profiles, pseudo-random integers, given vectors, quantised reals."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.space import tuple_columns


def count_factors(observed: DataFrame, n: int, rank: int = 8, centred: bool = True) -> list[DataFrame]:
    """Integer profiles (idx, vec ARRAY<BIGINT>) of each mode over the distinct tuples.

    Component r counts an entity's tuples whose next mode (cyclic) leaves r when
    divided by ``rank``; centred profiles are rank * count_r - count.
    """
    cols, out = tuple_columns(n), []
    for k, c in enumerate(cols):
        follow = cols[(k + 1) % n]
        parts = [F.sum(F.when(F.col(follow) % rank == r, 1).otherwise(0)).cast("long").alias(f"c{r}") for r in range(rank)]
        table = observed.groupBy(F.col(c).alias("idx")).agg(*parts, F.count("*").alias("n"))
        vec = [F.lit(rank) * F.col(f"c{r}") - F.col("n") if centred else F.col(f"c{r}") for r in range(rank)]
        out.append(table.select("idx", F.array(*[v.cast("long") for v in vec]).alias("vec")))
    return out


def hashed_factors(modes: list[DataFrame], rank: int = 8, span: int = 201) -> list[DataFrame]:
    """Pseudo-random integers from md5 of (mode, idx, component), centred on 0."""
    out = []
    for n, m in enumerate(modes):
        def value(r: int):
            text = F.concat_ws(":", F.lit(str(n)), F.col("idx").cast("string"), F.lit(str(r)))
            return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") % span - span // 2

        out.append(m.select("idx", F.array(*[value(r) for r in range(rank)]).alias("vec")))
    return out


def given_vectors(table: DataFrame, key: str, vector: str) -> DataFrame:
    """(idx, vec ARRAY<DOUBLE>) from a table of given vectors."""
    return table.select(F.col(key).cast("long").alias("idx"), F.col(vector).cast("array<double>").alias("vec"))


def quantised(factors: list[DataFrame], scale: int = 10_000) -> list[DataFrame]:
    """Reals rounded to integers for replays that must not depend on rounding."""
    return [f.select("idx", F.transform("vec", lambda x: F.round(x * scale).cast("long")).alias("vec")) for f in factors]
