"""Exact top-k inner products by the threshold algorithm over sorted lists.

Candidates are read in blocks of ``ROW_BLOCK`` rows of a task. A block sorts its rows by every dimension once.
For a query, all lists are read in step from their favourable ends (largest first
where the query is positive, smallest first where negative); rows met for the first
time are scored by random access. The bound of every unmet row is the query times
the list values at the current depth. Reading stops when the k-th best score, kept
from block to block, is above the bound: a bound that ties reads on, because an unmet
row with a smaller id would win the tie.

Queries are broadcast in blocks of bounded size, so the query set may grow with the
table.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

QUERY_BLOCK = 4096
#: Rows of one set of sorted lists; batches are gathered until there are as many.
ROW_BLOCK = 1 << 15
#: Blocks hold components of up to one of these sizes; what is larger is scored in Python's integers.
TIERS = (1 << 26, 1 << 53)
#: A product sum below this bound fits a long.
ROOM = 1 << 62
#: Order of scores beyond a long: shifted to be positive, as many bytes as any sum of doubles' products needs.
SHIFT, BYTES = 1 << 4000, 504


def integer_vector(vector: str, scale: int = 256) -> Column:
    """floor(scale * x) of every component, as doubles; null where the vector takes no part.

    That is: null vectors and null or non-finite components (after scaling). A double holds
    every such value exactly.
    """
    x = F.transform(F.col(vector), lambda v: v.cast("double") * scale)
    bad = F.exists(x, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    whole = F.transform(x, lambda v: F.when(F.abs(v) < float(1 << 53), F.floor(v).cast("double")).otherwise(v))
    return F.when(x.isNotNull() & ~F.coalesce(bad, F.lit(True)), whole)


def stack(rows, width: int) -> np.ndarray:
    """Rows as one matrix; shorter rows end in zeros."""
    out = np.zeros((len(rows), width), dtype=np.int64)
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    return out


class Block:
    """Sorted lists of one block of candidates."""

    def __init__(self, ids: np.ndarray, data: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.data = ids[order], data[order]
        self.lists = np.argsort(-self.data, axis=0, kind="stable")  # (rank, dimension)
        self.values = np.take_along_axis(self.data, self.lists, axis=0)
        top = float(np.abs(self.data).max(initial=0))
        self.floats = self.data.astype(np.float64) if top < 2**26 else None
        self.top = top

    def scores(self, rows: np.ndarray, q: np.ndarray) -> np.ndarray:
        if self.floats is not None and self.top * float(np.abs(q).max(initial=0)) * len(q) < 2**53:
            return (self.floats[rows] @ q.astype(np.float64)).astype(np.int64)
        return self.data[rows] @ q

    def search(self, qid, q: np.ndarray, k: int, best: tuple[np.ndarray, np.ndarray]):
        """Best k (scores, ids) of ``best`` and this block; also rows scored and depth read."""
        n = len(self.ids)
        plus, minus = np.flatnonzero(q > 0), np.flatnonzero(q < 0)
        score, ids = best
        if not len(plus) and not len(minus):
            rows = np.flatnonzero(self.ids != qid)[:k]  # all scores are 0: smallest ids
            return *_best(score, ids, np.zeros(len(rows), np.int64), self.ids[rows], k), len(rows), 0
        met = np.zeros(n, dtype=bool)
        scored = depth = 0
        step = 8
        while depth < n:
            stop = min(n, depth + step)
            fresh = np.zeros(n, dtype=bool)
            fresh[self.lists[depth:stop, plus]] = True
            fresh[self.lists[n - stop : n - depth, minus]] = True
            fresh &= ~met
            met |= fresh
            rows = np.flatnonzero(fresh)
            scored += len(rows)
            if len(rows):
                new, who = self.scores(rows, q), self.ids[rows]
                keep = who != qid
                if len(score) == k:
                    keep &= new >= score[-1]
                score, ids = _best(score, ids, new[keep], who[keep], k)
            bound = int(self.values[stop - 1, plus] @ q[plus]) + int(self.values[n - stop, minus] @ q[minus])
            depth = stop
            if len(score) == k and score[-1] > bound or scored == n:
                break
            step *= 2
        return score, ids, scored, depth


def _best(score, ids, new, who, k):
    if not len(new):
        return score, ids
    score, ids = np.concatenate([score, new]), np.concatenate([ids, who])
    order = np.lexsort((ids, -score))[:k]
    return score[order], ids[order]


def peak(v) -> float:
    return float(np.abs(v).max(initial=0))


def exact_best(best: list, ids, rows: list[list[int]], qid, q: list[int], k: int) -> list:
    """Best k (-score, id) of ``best`` and the rows, in Python's integers; shorter vectors end in zeros."""
    return sorted(best + [(-sum(a * b for a, b in zip(r, q)), int(i)) for i, r in zip(ids, rows) if i != qid])[:k]


def tiers(ids: np.ndarray, rows: list, width: int):
    """(ids, rows, block) by size of the largest component; no block beyond the last tier."""
    top, low = np.array([peak(v) for v in rows]), -1.0
    for high in (*TIERS, float("inf")):
        at = np.flatnonzero((top > low) & (top <= high))
        low = high
        if len(at):
            mine = [rows[j] for j in at]
            yield ids[at], mine, Block(ids[at], stack(mine, width)) if high in TIERS else None


def gathered(batches, size: int):
    """Consecutive batches as frames of ``size`` rows, the last one shorter."""
    held, n = [], 0
    for pdf in batches:
        held.append(pdf)
        n += len(pdf)
        while n >= size:
            whole = pd.concat(held, ignore_index=True)
            yield whole.iloc[:size]
            held, n = [whole.iloc[size:]], n - size
    if n:
        yield pd.concat(held, ignore_index=True)


def top_k(
    candidates: DataFrame,
    queries: DataFrame,
    k: int = 5,
    key: str = "vec_id",
    vector: str = "embedding",
    scale: int = 256,
    query_block: int = QUERY_BLOCK,
) -> DataFrame:
    """(query_id, rank, key, score): the k best other rows of every query.

    Scores are inner products of the floored vectors; ties go to the smaller id. A
    score that no long can hold is null, and its row has the rank of its exact score.
    Rows with a null id, and vectors null or holding null or non-finite components,
    take no part. Rows of unequal length are padded with zeros. A query finds fewer
    than k rows only if there are fewer; rows sharing its id are its own.
    Repeated query rows are answered once.
    """
    spark = candidates.sparkSession
    rows = candidates.select(F.col(key).alias("i"), integer_vector(vector, scale).alias("v")).where("i is not null and v is not null")
    asked = queries.select(F.col(key).alias("i"), integer_vector(vector, scale).alias("v")).where("i is not null and v is not null")
    blocks = max(1, -(-asked.count() // query_block))
    found = None
    for b in range(blocks):
        part = asked if blocks == 1 else asked.where(F.pmod(F.xxhash64("i"), F.lit(blocks)) == b)
        mine = part.groupBy("i").agg(F.min("v").alias("v")).collect()  # about query_block rows
        held = spark.sparkContext.broadcast(([r["i"] for r in mine], [list(r["v"]) for r in mine]))

        def search(batches, held=held):
            names, vectors = held.value
            if not names:
                return
            none = (np.empty(0, np.int64), np.empty(0, np.int64))
            best, wide = [none] * len(names), [[] for _ in names]
            tops = [peak(v) for v in vectors]
            longest = max(map(len, vectors))
            for part in gathered(batches, ROW_BLOCK):
                width = max(max(map(len, part["v"])), longest)
                asked = stack([v if top <= TIERS[-1] else [] for v, top in zip(vectors, tops)], width)
                for ids, mine, block in tiers(part["i"].to_numpy(np.int64), part["v"].tolist(), width):
                    exact = None
                    for j, qid in enumerate(names):
                        if block is not None and tops[j] <= TIERS[-1] and block.top * tops[j] * width < ROOM:
                            best[j] = block.search(qid, asked[j], k, best[j])[:2]
                        else:
                            exact = exact or [[int(x) for x in v] for v in mine]
                            wide[j] = exact_best(wide[j], ids, exact, qid, [int(x) for x in vectors[j]], k)
            for j, qid in enumerate(names):
                score, ids = best[j]
                if len(ids):
                    yield pd.DataFrame({"query_id": qid, "i": ids, "score": score, "beyond": 0, "place": None})
                for minus, i in wide[j]:
                    beyond = int(-minus >= 1 << 63) - int(-minus < -(1 << 63))
                    yield pd.DataFrame({
                        "query_id": [qid], "i": [i], "score": pd.Series([None if beyond else -minus], dtype="Int64"),
                        "beyond": [beyond], "place": [(SHIFT - minus).to_bytes(BYTES) if beyond else None],
                    })

        got = rows.mapInPandas(search, "query_id long, i long, score long, beyond int, place binary")
        found = got if found is None else found.unionByName(got)
    order = Window.partitionBy("query_id").orderBy(F.desc("beyond"), F.desc("score"), F.desc("place"), F.asc("i"))
    return (
        found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
        .select("query_id", "rank", F.col("i").alias(key), "score")
    )


ORACLE_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.e::DOUBLE[], c.e::DOUBLE[])::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0
)
SELECT query_id, rank::INT AS rank, vec_id, score FROM (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s
) WHERE rank <= 5
"""
