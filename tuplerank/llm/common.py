"""Shared plumbing of the training-data operators."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the operators' contracts: space and \x09-\x0D. ``bytes.split()``
#: and ``bytes.strip()`` use exactly this set.
ASCII_SPACE = " \t\n\x0b\x0c\r"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir`` of the session.

    A folder of our own is made only where that setting is missing (tests on one
    machine).
    """
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        path = spark.sparkContext.getCheckpointDir()
    if not path:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        path = "file://" + tempfile.mkdtemp(prefix="shared-")
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(path)
    return path


def new_folder(spark: SparkSession, label: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"


def small_batches(spark: SparkSession) -> None:
    """Arrow batches bounded by bytes, so that very long texts meet in small numbers.

    Both are session settings that any query may set; Python workers and Arrow
    buffers then hold some 8 MB of text at a time instead of 10,000 texts.
    """
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "2000")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(8 << 20))


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared folder and forget the lineage."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def broadcast_values(spark: SparkSession, values):
    return spark.sparkContext.broadcast(values)


def runs(batches, size: int = 1 << 24):
    """Lists of texts of about ``size`` characters from consecutive batches, nulls as None.

    Work on distinct pieces is the cheaper the more text it sees at a time; a run holds at
    most ``size`` characters and one batch.
    """
    run, chars = [], 0
    for texts in batches:
        for t in texts:
            run.append(t if isinstance(t, str) else None)
            chars += len(t) if isinstance(t, str) else 0
        if chars >= size:
            yield run
            run, chars = [], 0
    if run:
        yield run


def blank_pieces(texts: list[str | None]) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """Distinct blank-separated pieces, each piece's number in order, and each text's first.

    Text i has the numbers ``index[offsets[i]:offsets[i + 1]]``; null is an empty text.
    """
    parts = pc.split_pattern(pa.array([t or "" for t in texts], pa.string()), " ")
    coded = parts.values.dictionary_encode()
    return coded.dictionary, coded.indices.to_numpy().astype(np.int64), parts.offsets.to_numpy().astype(np.int64)


def take_runs(data: np.ndarray, start: np.ndarray, size: np.ndarray, index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Runs data[start:start + size] strung together in the order of ``index``; and their ends."""
    n = size[index]
    stop = np.cumsum(n)
    total = int(stop[-1]) if len(stop) else 0
    return data[np.repeat(start[index] - (stop - n), n) + np.arange(total)], stop


def split_words(data: np.ndarray, stop: np.ndarray, offsets: np.ndarray) -> list[bytes]:
    """Bytes of 32-bit words per text: text i has the runs offsets[i] to offsets[i + 1]."""
    raw = data.astype("<u4", copy=False).tobytes()
    edge = (4 * np.concatenate([[0], stop])[offsets]).tolist()
    return [raw[a:b] for a, b in zip(edge, edge[1:])]


def lookup_join(
    left: DataFrame,
    right: DataFrame,
    key: str,
    counts: DataFrame,
    total: int,
    share: int = 1000,
) -> DataFrame:
    """Left join of ``left`` to ``right`` (unique on ``key``) that no hot key can stall.

    ``counts`` has (key, n): how many rows of ``left`` carry the key. A key with
    more than ``total / share`` rows is heavy; there are fewer than ``share``
    such keys by arithmetic, so they are broadcast. All other keys go through
    an ordinary shuffle join in which no key exceeds ``total / share`` rows.
    A null key finds no partner.
    """
    floor = max(1, total // share)
    heavy_keys = counts.where(F.col("n") > F.lit(floor)).select(key)
    heavy = right.join(F.broadcast(heavy_keys), key, "left_semi")
    marked = left.join(
        F.broadcast(heavy.withColumn("__heavy", F.lit(True))), key, "left"
    )
    payload = [c for c in right.columns if c != key]
    near = marked.where(F.col("__heavy")).drop("__heavy")
    far = marked.where(F.col("__heavy").isNull()).drop("__heavy", *payload)
    far = far.join(right, key, "left")
    return near.select(*far.columns).unionByName(far)
