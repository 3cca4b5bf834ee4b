"""Data source ``implicit_tuples``: the virtual candidate relation of a stored CP model.

Partitions are block combinations in order of falling bound. Equality and IN filters on
i1.., and a lower limit on bound, are pushed down: combinations that cannot satisfy
them are never planned. Ranked mode files are read with pyarrow in the workers, so
the folder must be one that workers can open. Options: path (of ``save_ranked``), n, b.
"""

from __future__ import annotations

from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, In, InputPartition

from tuplerank.scorers.base import SLACK

MAX_PARTITIONS = 100_000


def save_ranked(ranked: list[DataFrame], folder: str) -> None:
    """Write ranked modes (idx, g, vec, rank) for the source, sorted by rank."""
    for n, r in enumerate(ranked):
        out = r.selectExpr("idx", "g", "cast(vec as array<double>) as vec", "rank")
        out.repartitionByRange("rank").sortWithinPartitions("rank").write.mode("overwrite").parquet(f"{folder}/mode{n + 1}")


def _open(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


def _mode(path: str, n: int, columns: list[str], low: int | None = None, high: int | None = None) -> pa.Table:
    import pyarrow.dataset as ds

    store, root = _open(path)
    data = ds.dataset(f"{root}/mode{n + 1}", filesystem=store, format="parquet")
    keep = None if low is None else (ds.field("rank") > low) & (ds.field("rank") <= high)
    return data.to_table(columns=columns, filter=keep).sort_by("rank")


class _Combo(InputPartition):
    def __init__(self, j: tuple[int, ...]):
        self.j = j


class ImplicitReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.n, self.b = options["path"], int(options.get("n", 3)), int(options.get("b", 200))
        self.wanted: dict[int, set[int]] = {}
        self.floor = -np.inf

    def pushFilters(self, filters):
        for f in filters:
            name = f.attribute[0] if hasattr(f, "attribute") else ""
            if name[:1] == "i" and name[1:].isdigit() and isinstance(f, (EqualTo, In)):
                n = int(name[1:]) - 1
                values = {f.value} if isinstance(f, EqualTo) else set(f.value)
                self.wanted[n] = self.wanted.get(n, values) & values
            elif name == "bound" and isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                self.floor = max(self.floor, float(f.value))
                yield f  # the source widens bounds by the slack, so Spark checks them again
            else:
                yield f

    def partitions(self):
        tops, blocks = [], []
        for n in range(self.n):
            t = _mode(self.path, n, ["idx", "g", "rank"])
            g, idx = t["g"].to_numpy(), t["idx"].to_numpy()
            live = np.isin(idx, list(self.wanted[n])) if n in self.wanted else np.ones(len(idx), bool)
            tops.append(g[:: self.b])
            blocks.append(sorted({int(x) for x in np.flatnonzero(live) // self.b}))
        kept = []
        for j in product(*blocks):
            bound = float(np.prod([t[k] for t, k in zip(tops, j)]))
            if bound * SLACK >= self.floor:
                kept.append((-bound, j))
            if len(kept) > MAX_PARTITIONS:
                raise ValueError("too many block combinations; use a larger b or block_topk")
        return [_Combo(j) for _, j in sorted(kept)] or [_Combo(())]

    def read(self, partition):
        if not partition.j:
            return
        ids, g, vec = [], [], []
        for n, j in enumerate(partition.j):
            t = _mode(self.path, n, ["idx", "g", "vec", "rank"], j * self.b, (j + 1) * self.b)
            i = t["idx"].to_numpy()
            live = np.isin(i, list(self.wanted[n])) if n in self.wanted else np.ones(len(i), bool)
            ids.append(i[live])
            g.append(t["g"].to_numpy()[live])
            vec.append(np.array(t["vec"].to_pylist(), float).reshape(len(i), -1)[live])
        rest = vec[1]
        for v in vec[2:]:
            rest = (rest[:, None, :] * v[None]).reshape(-1, v.shape[1])
        tail = [x.ravel() for x in np.meshgrid(*ids[1:], indexing="ij")]
        gtail = g[1]
        for x in g[2:]:
            gtail = np.multiply.outer(gtail, x).ravel()
        for a in range(len(ids[0])):  # one slice of the first mode at a time
            bound = g[0][a] * gtail
            keep = bound * SLACK >= self.floor
            if keep.any():
                cols = [np.full(int(keep.sum()), ids[0][a]), *[t[keep] for t in tail], rest[keep] @ vec[0][a], bound[keep]]
                names = [*[f"i{k + 1}" for k in range(self.n)], "score", "bound"]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=names)


class ImplicitTuples(DataSource):
    @classmethod
    def name(cls) -> str:
        return "implicit_tuples"

    def schema(self) -> str:
        return ", ".join(f"i{k + 1} long" for k in range(int(self.options.get("n", 3)))) + ", score double, bound double"

    def reader(self, schema):
        return ImplicitReader(self.options)


def register_source(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(ImplicitTuples)
