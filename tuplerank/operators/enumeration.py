"""Full enumeration: score every candidate, sort, keep k. The reference for exactness."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.scorers.base import Scorer
from tuplerank.space import TensorSpace


def mode_vectors(space: TensorSpace, scorer: Scorer) -> list[DataFrame]:
    """(i_n, v_n) of each mode's candidates."""
    return [
        f.join(m.select("idx"), "idx", "left_semi").select(F.col("idx").alias(c), F.col("vec").alias(f"v{n + 1}"))
        for n, (f, m, c) in enumerate(zip(scorer.factors, space.modes, space.columns))
    ]


def masked_by_first(space: TensorSpace) -> DataFrame:
    """(i1, taken): per entity of the first mode a map from its second entity to all third ones and on (arrays).

    Joined to the first mode before the product is formed, it tells masked cells in place: no
    cell is shuffled for the anti join.
    """
    first, second, *rest = space.columns
    rows = space.mask.select(*space.columns).dropna().distinct()
    tail = F.collect_list(F.struct(*rest)) if rest else F.array(F.struct(F.lit(True).alias("i")))
    pairs = rows.groupBy(first, second).agg(tail.alias("tail"))
    return pairs.groupBy(first).agg(F.map_from_entries(F.collect_list(F.struct(second, "tail"))).alias("taken"))


def spread(rows: DataFrame, key: str) -> DataFrame:
    """Rows in a number of partitions that is not lowered for their few bytes, as each makes many cells."""
    return rows.repartition(8 * rows.sparkSession.sparkContext.defaultParallelism, key)


def full_enumeration(space: TensorSpace, scorer: Scorer, k: int) -> DataFrame:
    """(rank, i1.., score) of the k best; the whole product is scored, by definition.

    Scorers with a column form stay in generated code; networks score Arrow batches.
    """
    if space.tuple_filter:
        raise ValueError("predicates over several modes need block_topk")
    parts = mode_vectors(space, scorer)
    first, *others = space.columns
    cells = parts[0].join(masked_by_first(space), first, "left") if others else parts[0]
    cells = spread(cells, first)  # before it grows
    for n, p in enumerate(parts[1:]):
        cells = cells.crossJoin(p)
        if n == 0:  # only what the pair itself masks goes on
            cells = cells.withColumn("taken", F.col("taken")[F.col(others[0])])
    if others:
        rest = F.struct(*others[1:]) if others[1:] else F.struct(F.lit(True).alias("i"))
        cells = cells.where(~F.coalesce(F.array_contains("taken", rest), F.lit(False)))
    else:
        cells = cells.join(space.mask.select(first), first, "left_anti")
    vectors = [f"v{n + 1}" for n in range(space.arity)]
    column = scorer.score_column(vectors)
    if column is not None:
        scored = cells.select(*space.columns, column.alias("score"))
    else:
        kernel, names = scorer.kernel(), space.columns

        def run(batches):
            import numpy as np

            for pdf in batches:
                rows = [np.array(pdf[v].tolist(), dtype=float).reshape(len(pdf), -1) for v in vectors]
                out = pdf[names].copy()
                out["score"] = kernel(rows)
                yield out

        scored = cells.mapInPandas(run, ", ".join(f"{c} long" for c in names) + ", score double")
    best = scored.orderBy(F.desc("score"), *space.columns).limit(k)
    return number_rows(best, space.columns)


def number_rows(best: DataFrame, columns: list[str]) -> DataFrame:
    """Adds rank to a list of at most k rows."""
    from pyspark.sql import Window

    order = Window.orderBy(F.desc("score"), *columns)  # k rows only
    return best.withColumn("rank", F.row_number().over(order)).select("rank", *[c for c in best.columns])


