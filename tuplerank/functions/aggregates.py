"""Grouped top-k as an aggregate, and block pairs evaluated by cogroup."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def topk_agg(idx: str, g: str, k: int) -> Column:
    """Grouped-aggregate pandas UDF: the ids of the k largest ``g`` of a group, ties to the smaller id.

    A group is in one worker's memory; for unbounded groups use ranked modes.
    """

    @F.pandas_udf("array<long>")
    def best(i: pd.Series, x: pd.Series) -> list:
        order = np.lexsort((i.to_numpy(), -x.to_numpy(float)))[:k]
        return [int(v) for v in i.to_numpy()[order]]

    return best(F.col(idx), F.col(g))


def score_pairs(wave: DataFrame, left: DataFrame, right: DataFrame, tau: float) -> DataFrame:
    """(i1, i2, score >= tau) of pairs of blocks, by cogroup: factor block of the first mode x wave.

    ``wave`` has (j1, j2); ``left`` and ``right`` are packed modes 1 and 2. A group is one block
    of the first mode with the blocks that it meets in this wave.
    """

    def run(key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, x in a.iterrows():
            u = np.asarray(x["vec1"], float).reshape(len(x["idx1"]), -1)
            for _, y in b.iterrows():
                s = u @ np.asarray(y["vec2"], float).reshape(len(y["idx2"]), -1).T
                p, q = np.nonzero(s >= tau)
                out.append(pd.DataFrame({"i1": np.asarray(x["idx1"])[p], "i2": np.asarray(y["idx2"])[q], "score": s[p, q]}))
        return pd.concat(out) if out else pd.DataFrame({"i1": [], "i2": [], "score": []})

    met = wave.select(F.col("j1").alias("w1"), F.col("j2").alias("w2")).join(right, F.col("w2") == F.col("j2"))
    return left.groupBy("j1").cogroup(met.groupBy("w1")).applyInPandas(run, "i1 long, i2 long, score double")
