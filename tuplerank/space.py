"""The candidate space: all tuples over the modes that the mask does not contain."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def tuple_columns(n: int) -> list[str]:
    return [f"i{k + 1}" for k in range(n)]


@dataclass(frozen=True)
class TensorSpace:
    """``modes``: one table per axis with column idx (and attributes); ``observed``: i1..iN.

    Duplicate and null tuples of ``observed`` are dropped. ``mask`` (default: the
    observed tuples) is what a result must not contain; evaluation passes the
    training part only.
    """

    modes: list[DataFrame]
    observed: DataFrame
    mask: DataFrame | None = None
    names: list[str] = field(default_factory=list)
    #: Attribute column of each mode that a predicate over several modes reads, and the predicate.
    tuple_filter: tuple[dict[int, str], Callable] | None = None
    #: ``observed`` is known to hold no duplicate or null tuple, so it is not aggregated again at every use.
    distinct: bool = False

    def __post_init__(self):
        cols = tuple_columns(self.arity)
        if not self.distinct:
            object.__setattr__(self, "observed", self.observed.dropna(subset=cols).dropDuplicates(cols))
            object.__setattr__(self, "distinct", True)
        if self.mask is None:
            object.__setattr__(self, "mask", self.observed)

    @property
    def arity(self) -> int:
        return len(self.modes)

    @property
    def columns(self) -> list[str]:
        return tuple_columns(self.arity)

    def where(self, mode: int, predicate: Column | str) -> TensorSpace:
        """Restrict one mode; the predicate reaches the scan of that mode's table."""
        modes = list(self.modes)
        modes[mode] = modes[mode].where(predicate)
        return replace(self, modes=modes)

    def pin(self, mode: int, key: int) -> TensorSpace:
        """Fix one mode to a single entity."""
        return self.where(mode, F.col("idx") == key)

    def where_tuple(self, attributes: dict[int, str], keep: Callable) -> TensorSpace:
        """Restrict tuples by attributes of several modes, e.g. customer nation = supplier nation.

        ``attributes``: whole-number column of each mode that is read; ``keep`` gets a dict of
        aligned arrays by mode and returns booleans. Block-wise retrieval applies it between
        pre-filter and scoring; the other operators refuse such a space.
        """
        return replace(self, tuple_filter=(dict(attributes), keep))

    def with_mask(self, mask: DataFrame) -> TensorSpace:
        return replace(self, mask=mask)

    def mode_sizes(self) -> list[int]:
        return [m.count() for m in self.modes]

    def size(self) -> int:
        """Cells minus masked cells (masked tuples outside the modes do not count)."""
        return prod(self.mode_sizes()) - self.masked().count()

    def masked(self) -> DataFrame:
        out = self.mask.select(*self.columns).dropna().dropDuplicates()
        for c, m in zip(self.columns, self.modes):
            out = out.join(m.select(F.col("idx").alias(c)), c, "left_semi")
        return out

    def stats(self) -> DataFrame:
        """One row: mode sizes, observed tuples, cells, density."""
        sizes = [m.agg(F.count("*").alias(f"n{k + 1}")) for k, m in enumerate(self.modes)]
        out = self.observed.agg(F.count("*").alias("observed"))
        for s in sizes:
            out = out.crossJoin(s)  # single rows
        cells = F.lit(1).cast("long")
        for k in range(self.arity):
            cells = cells * F.col(f"n{k + 1}")
        return out.withColumn("cells", cells).withColumn("unobserved", F.col("cells") - F.col("observed"))


def bucket10(cols: list[str]) -> Column:
    """0..9 from the md5 of the tuple, the same in any engine that has md5."""
    text = F.concat_ws(":", *[F.col(c).cast("string") for c in cols])
    return (F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") % 10).cast("int")


def split_tuples(observed: DataFrame, n: int) -> DataFrame:
    """Adds split: train (6 of 10), valid (2), test (2)."""
    b = bucket10(tuple_columns(n))
    return observed.withColumn("split", F.when(b < 6, "train").when(b < 8, "valid").otherwise("test"))
