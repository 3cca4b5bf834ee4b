"""Accuracy and cost measures."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.operators.blockwise import Report
from tuplerank.operators.enumeration import mode_vectors
from tuplerank.operators.ranking import rank_mode
from tuplerank.scorers.base import SLACK, Scorer, bound_column
from tuplerank.space import TensorSpace, bucket10


# -- accuracy ------------------------------------------------------------------------------


def precision_at_k(topk: DataFrame, test: DataFrame, k: int, columns: list[str]) -> DataFrame:
    """(hits, p_at_k): members of the list found in the test tuples, over k even if the list is shorter."""
    hits = topk.join(test.select(*columns).distinct(), columns, "left_semi")
    return hits.agg(F.count("*").alias("hits")).withColumn("p_at_k", F.col("hits") / F.lit(float(k)))


def agreement(found: DataFrame, exact: DataFrame, columns: list[str]) -> DataFrame:
    """(shared, recall, worst_gap): overlap with an exact list (recall is null if that is empty) and the largest rank-wise score gap."""
    both = exact.select(*columns).join(found.select(*columns), columns, "inner").agg(F.count("*").alias("shared"))
    gap = (
        exact.select("rank", F.col("score").alias("a")).join(found.select("rank", F.col("score").alias("b")), "rank", "full")
        .agg(F.max(F.col("a") - F.col("b")).alias("worst_gap"), F.count("a").alias("n"))
    )
    return both.crossJoin(gap).select("shared", F.try_divide("shared", "n").alias("recall"), "worst_gap")  # two single rows


# -- time and counts -----------------------------------------------------------------------


def time_retrieval(fn: Callable[[], object], runs: int = 5) -> dict:
    """Mean and spread of end-to-end seconds."""
    took = []
    for _ in range(runs):
        t = time.perf_counter()
        fn()
        took.append(time.perf_counter() - t)
    return {"mean": float(np.mean(took)), "std": float(np.std(took)), "runs": took}


def repeat(fn: Callable[[int], float], seeds: list[int]) -> dict:
    """Mean and spread of a measure over seeds."""
    got = [fn(s) for s in seeds]
    return {"mean": float(np.mean(got)), "std": float(np.std(got)), "values": got}


def speedup(baseline_seconds: float, seconds: float) -> float:
    return baseline_seconds / seconds if seconds else math.inf


def reduction_factor(space: TensorSpace, report: Report) -> float:
    """Unobserved tuples per evaluated interaction."""
    return space.size() / max(1, report.evaluated)


def space_model(sizes: list[int], rank: int, b: int, k: int, score_bytes: int = 8) -> dict[str, int]:
    """Peak working bytes by term: factors, potentials, combination list, block buffer, list."""
    n = len(sizes)
    combos = math.prod(-(-i // b) for i in sizes)
    parts = {
        "factors": sum(sizes) * rank * 8, "potentials": sum(sizes) * 8, "combinations": n * combos * 8,
        "block": min(b**n, math.prod(sizes)) * score_bytes, "list": k * (n + 1) * 8,
    }
    return parts | {"total": sum(parts.values())}


# -- the shape of scores -------------------------------------------------------------------


def scored_cells(space: TensorSpace, scorer: Scorer, sample: int | None = None) -> DataFrame:
    """All cells (or one in ``sample`` by md5) with bound, score and interaction; a diagnostic."""
    cells = None
    for n, (m, c) in enumerate(zip(space.modes, space.columns)):
        p = scorer.potentials(n).join(m.select("idx"), "idx", "left_semi")
        p = p.select(F.col("idx").alias(c), F.col("vec").alias(f"v{n + 1}"), F.col("g").alias(f"g{n + 1}"))
        cells = p if cells is None else cells.crossJoin(p)
    if sample:
        text = F.concat_ws(":", *[F.col(c).cast("string") for c in space.columns])
        cells = cells.where(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") % sample == 0)
    vectors = [f"v{n + 1}" for n in range(space.arity)]
    bound = bound_column([f"g{n + 1}" for n in range(space.arity)])
    column = scorer.score_column(vectors)
    if column is not None:
        out = cells.select(*space.columns, bound.alias("bound"), column.cast("double").alias("score"))
    else:
        kernel, names = scorer.kernel(), space.columns

        def run(batches):
            for pdf in batches:
                rows = [np.array(pdf[v].tolist(), float).reshape(len(pdf), -1) for v in vectors]
                yield pd.DataFrame({c: pdf[c] for c in names} | {"bound": pdf["bound"], "score": kernel(rows)})

        schema = ", ".join(f"{c} long" for c in names) + ", bound double, score double"
        out = cells.withColumn("bound", bound).select(*names, *vectors, "bound").mapInPandas(run, schema)
    return out.withColumn("interaction", F.when(F.col("bound") > 0, F.col("score") / F.col("bound")).otherwise(F.lit(0.0)))


def interaction_profile(space: TensorSpace, scorer: Scorer, sample: int | None = None) -> DataFrame:
    """(cells, mean_f, std_f, max_f) of the interaction over the space or a sample."""
    f = F.col("interaction")
    return scored_cells(space, scorer, sample).agg(
        F.count("*").alias("cells"), F.avg(f).alias("mean_f"), F.stddev_pop(f).alias("std_f"), F.max(f).alias("max_f")
    )


def audit_admissibility(space: TensorSpace, scorer: Scorer, sample: int | None = None) -> DataFrame:
    """(cells, violations, max_f, mean_slack): how often a score exceeds its bound."""
    rows = scored_cells(space, scorer, sample)
    over = F.col("score") > F.col("bound") * SLACK + 1e-12
    return rows.agg(
        F.count("*").alias("cells"), F.sum(over.cast("long")).alias("violations"),
        F.max("interaction").alias("max_f"), F.avg(F.col("bound") - F.col("score")).alias("mean_slack"),
    )


def margins(tuples: DataFrame, scorer: Scorer) -> DataFrame:
    """(reach, room) of each tuple under a network: |w||o| + |b|, and the product of its potentials.

    The penalty of training is lambda * softplus(beta * reach - room).
    """
    rows, n = tuples, scorer.arity
    for m in range(n):
        f = scorer.potentials(m).select(F.col("idx").alias(f"i{m + 1}"), F.col("vec").alias(f"v{m}"), F.col("g").alias(f"g{m}"))
        rows = rows.join(f, f"i{m + 1}")
    net, params = type(scorer), scorer.params

    def run(batches):
        for pdf in batches:
            x = [np.array(pdf[f"v{m}"].tolist(), float).reshape(len(pdf), -1) for m in range(n)]
            o = np.asarray(net.forward(params, x)[1])
            reach = np.sqrt((o * o).sum(axis=1)) * np.linalg.norm(params["out.w"]) + abs(float(params["out.b"][0]))
            room = np.prod([pdf[f"g{m}"].to_numpy() for m in range(n)], axis=0)
            yield pd.DataFrame({"reach": reach, "room": room})

    return rows.mapInPandas(run, "reach double, room double")


def entity_frequency(tuples: DataFrame, column: str) -> DataFrame:
    """(idx, n, position): how often each entity of a mode occurs, most frequent first."""
    counts = tuples.groupBy(F.col(column).alias("idx")).agg(F.count("*").alias("n"))
    ranked = rank_mode(counts.withColumnRenamed("n", "g"))  # range partitions and offsets, no single window
    return ranked.select("idx", F.col("g").alias("n"), F.col("rank").cast("int").alias("position"))


def fit_decay(ranked: DataFrame) -> DataFrame:
    """(gamma, n): exponent of a power law through log g against log rank; zeros are left out."""
    rows = ranked.where("g > 0").select(F.log("g").alias("y"), F.log(F.col("rank").cast("double")).alias("x"))
    return rows.agg((-F.regr_slope("y", "x")).alias("gamma"), F.count("*").alias("n"))


def signal_exponent(s_star: float, size: int, gamma_min: float, n: int) -> float:
    """rho with s* = size ** (-rho * gamma_min * n), for potentials scaled to a maximum of 1."""
    return -math.log(s_star) / (gamma_min * n * math.log(size))


def survivor_bound(size: int, rho: float, n: int) -> float:
    """size ** (rho n) * log(size) ** (n - 1): growth of the surviving tuples."""
    return size ** (rho * n) * math.log(size) ** (n - 1)


def explain_topk(topk: DataFrame, ranked: list[DataFrame], test: DataFrame, columns: list[str]) -> DataFrame:
    """The list with each entity's place in its mode's potential order and a test flag."""
    out = topk
    for n, (c, r) in enumerate(zip(columns, ranked)):
        out = out.join(r.select(F.col("idx").alias(c), F.col("rank").alias(f"place{n + 1}")), c, "left")
    flag = test.select(*columns).distinct().withColumn("in_test", F.lit(True))
    return out.join(flag, columns, "left").withColumn("in_test", F.coalesce("in_test", F.lit(False)))


def subsample_modes(space: TensorSpace, shares: list[float]) -> TensorSpace:
    """Each mode cut to about the given share of its entities, by md5 of the entity."""
    out = space
    for n, share in enumerate(shares):
        if share < 1:
            keep = F.conv(F.substring(F.md5(F.col("idx").cast("string")), 1, 8), 16, 10).cast("double") < share * 2.0**32
            out = out.where(n, keep)
    return out


__all__ = [
    "agreement", "audit_admissibility", "bucket10", "entity_frequency", "explain_topk", "fit_decay", "interaction_profile",
    "margins", "mode_vectors", "precision_at_k", "reduction_factor", "repeat", "scored_cells", "signal_exponent", "space_model", "speedup",
    "subsample_modes", "survivor_bound", "time_retrieval",
]
