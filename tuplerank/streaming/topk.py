"""A top-k list that stays right while tuples are being observed.

Factors are fixed, so scores and bounds are too; an observed tuple can only leave the list.
``k + reserve`` verified tuples are kept. When fewer than k remain, retrieval runs again
with all tuples observed so far in the mask. With a folder the list is durable: every batch
is one Parquet folder that a repeated batch overwrites, nothing is rewritten per batch but
the list, and a new driver process goes on from there. Tuples that arrive late are masked like
any others, as the mask has no watermark.
"""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.operators.blockwise import block_topk
from tuplerank.operators.enumeration import number_rows
from tuplerank.scorers.base import Scorer
from tuplerank.space import TensorSpace
from tuplerank.storage import cut, new_folder


class StreamingTopK:
    def __init__(self, space: TensorSpace, scorer: Scorer, k: int, reserve: int | None = None, b: int = 200, folder: str | None = None):
        self.space, self.scorer, self.k, self.b = space, scorer, k, b
        self.reserve = k if reserve is None else reserve
        self.spark = space.observed.sparkSession
        self.folder = folder or new_folder(self.spark, "topk")
        self.done: set[int] = set()
        self.refreshes = 0
        if not self._resume():
            self._retrieve()

    def _batches(self) -> DataFrame | None:
        """All tuples absorbed so far."""
        paths = [f"{self.folder}/batch={i}" for i in sorted(self.done)]
        return self.spark.read.schema(self.space.observed.schema).parquet(*paths) if paths else None

    def _resume(self) -> bool:
        """Take up the newest list that an earlier process left in the folder."""
        try:
            saved = self.spark.read.parquet(f"{self.folder}/lists").orderBy(F.desc("version")).first()
        except AnalysisException:  # nothing was saved
            return False
        self.done, self.complete, self.refreshes = set(saved["done"]), saved["complete"], saved["refreshes"]
        self.version = saved["version"]
        schema = ", ".join(f"{c} long" for c in self.space.columns) + ", score double"
        self.rows = self.spark.createDataFrame([tuple(r) for r in saved["rows"]], schema)
        return True

    def _save(self) -> None:
        """The list (at most k + reserve rows), what it has absorbed and a rising version, as one row."""
        self.version = getattr(self, "version", 0) + 1
        held = self.rows.select(*self.space.columns, "score").collect()
        row = ", ".join(f"{c}: bigint" for c in self.space.columns) + ", score: double"
        schema = f"version long, done array<long>, complete boolean, refreshes int, rows array<struct<{row}>>"
        saved = [(self.version, sorted(self.done), self.complete, self.refreshes, [tuple(r) for r in held])]
        self.spark.createDataFrame(saved, schema).coalesce(1).write.mode("append").parquet(f"{self.folder}/lists")

    def _retrieve(self) -> None:
        mask, seen = self.space.mask.select(*self.space.columns), self._batches()
        mask = mask if seen is None else mask.unionByName(seen.select(*self.space.columns))
        report = block_topk(self.space.with_mask(mask), self.scorer, self.k + self.reserve, self.b)
        self.complete = report.stop_reason == "exhausted" or len(report.rows) < self.k + self.reserve
        self.rows = cut(report.topk.select(*self.space.columns, "score"))
        self.refreshes += 1
        self._save()

    def absorb(self, observed: DataFrame, batch_id: int) -> None:
        """Take in a micro-batch of observed tuples; repeated batch ids change nothing."""
        if batch_id in self.done:
            return
        path = f"{self.folder}/batch={batch_id}"
        observed.select(*self.space.columns).dropna().distinct().write.mode("overwrite").parquet(path)
        self.done.add(batch_id)
        self.rows = cut(self.rows.join(self.spark.read.parquet(path), self.space.columns, "left_anti"))
        if self.rows.count() < self.k and not self.complete:
            self._retrieve()
        else:
            self._save()

    def current(self) -> DataFrame:
        best = self.rows.orderBy(F.desc("score"), *self.space.columns).limit(self.k)
        return number_rows(best, self.space.columns)

    def run(self, stream: DataFrame, checkpoint: str) -> None:
        """Consume what is available of a stream of tuples."""
        query = (
            stream.writeStream.foreachBatch(lambda df, i: self.absorb(df, i))
            .option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
        )
        query.awaitTermination()
