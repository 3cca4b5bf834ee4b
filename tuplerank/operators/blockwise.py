"""Block-wise retrieval in waves: exact, anytime, budgeted, resumable.

Every mode is ranked by potential and cut into blocks. Block combinations are taken
from a lazy frontier in order of their bound, several per wave; a wave is one Spark
job that joins the combinations with the packed blocks and with the masked tuples of
the same combinations, scores what the potentials let through and returns k rows. The
threshold that a wave is planned with can only be too low, which admits rows but
loses none. A combination is worked on in strips of ``STRIP`` rows of its first block, each
with the masked tuples of its own, so the combination of the most frequent entities,
which holds the most masked tuples, is many rows and many tasks.

Exact mode stops when the best open bound is below the k-th score. Anytime mode also
stops when the k-th score exceeds m * alpha**c * bound, where m is the largest
interaction seen and c counts the combinations taken.
"""

from __future__ import annotations

import pickle
import time
from concurrent.futures import ThreadPoolExecutor
from copy import deepcopy
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.operators.evaluate import Task, best_rows, wave_function, wave_schema
from tuplerank.operators.frontier import BlockFrontier
from tuplerank.operators.ranking import cut_blocks, pack_blocks, rank_mode
from tuplerank.scorers.base import SLACK, Scorer
from tuplerank.space import TensorSpace
from tuplerank.storage import cut


#: Rows of the first block in one piece of work.
STRIP = 25
#: Most combinations of a wave, in exact mode and else; the first waves are small, and each is twice the one before.
WAVE, SHORT_WAVE = 2048, 64


@dataclass(frozen=True)
class Budget:
    """Limits of a run; None: no limit."""

    blocks: int | None = None
    candidates: int | None = None
    seconds: float | None = None


@dataclass
class Report:
    """A result and what it cost."""

    rows: list[tuple] = field(default_factory=list)
    evaluated: int = 0
    expanded: int = 0
    blocks_visited: int = 0
    waves: int = 0
    tau: float = -np.inf
    m_max: float = 0.0
    gap: float | None = None
    m_b: int = 0
    stop_reason: str = ""
    certificate: str = ""
    seconds: float = 0.0
    peak_bytes: int = 0
    topk: DataFrame | None = None
    state: object = None


@dataclass
class _Plan:
    """Everything of a run that does not change from wave to wave."""

    space: TensorSpace
    scorer: Scorer
    k: int
    b: int
    packed: list[DataFrame]
    masked: DataFrame
    maxima: list[list[float]]
    symmetric: bool


@dataclass
class _State:
    plan: _Plan
    frontier: BlockFrontier
    score: np.ndarray
    tuples: np.ndarray
    extra: np.ndarray
    report: Report


def rank_modes(space: TensorSpace, scorer: Scorer, b: int, shared: bool = False) -> list[DataFrame]:
    """Ranked and cut tables of all modes; one table for all where they share entities."""


    def one(n: int) -> DataFrame:
        read = space.tuple_filter[0] if space.tuple_filter else {}
        if n in read:
            pots = scorer.potentials(n).join(space.modes[n].select("idx", F.col(read[n]).cast("long").alias("att")), "idx")
        else:
            pots = scorer.potentials(n).join(space.modes[n].select("idx"), "idx", "left_semi")
        return cut_blocks(rank_mode(pots), b).withColumn("size", F.lit(b))

    if shared:
        return [one(0)] * space.arity
    return _side_by_side(one, range(space.arity))


def _side_by_side(fn, items) -> list:
    """Independent chains of small jobs, submitted together so that their latencies overlap."""
    with ThreadPoolExecutor(max_workers=8) as pool:
        return list(pool.map(fn, items))


def mask_by_combination(space: TensorSpace, ranked: list[DataFrame]) -> DataFrame:
    """Masked tuples keyed by block combination and strip of the first block, flattened per key.

    A key has at most STRIP * b**(N - 1) tuples, whatever the skew.
    """
    rows = space.mask.select(*space.columns).dropna()
    keys = [f"j{n + 1}" for n in range(space.arity)]
    for n, (c, r) in enumerate(zip(space.columns, ranked)):
        strip = [_strip(r).alias("strip")] if n == 0 else []
        rows = rows.join(r.select(F.col("idx").alias(c), F.col("block").alias(keys[n]), *strip), c)
    return cut(rows.groupBy(*keys, "strip").agg(F.flatten(F.collect_set(F.array(*space.columns))).alias("masked")))


def _strip(ranked: DataFrame):
    """Number of the strip of a row inside its block."""
    first = F.col("rank") - 1
    return F.floor((first - F.col("block") * F.col("size")) / F.lit(STRIP)).cast("int")


def _symmetric_mask(space: TensorSpace, ranked: DataFrame) -> DataFrame:
    """As above for unordered tuples: members sorted by rank give the combination."""
    n = space.arity
    rows = space.mask.select(F.sort_array(F.array(*space.columns)).alias("t")).distinct()
    members = rows.select("t", F.explode("t").alias("idx")).join(ranked.select("idx", "rank", "block"), "idx")
    placed = members.groupBy("t").agg(F.sort_array(F.collect_list(F.struct("rank", "block"))).alias("p")).where(F.size("p") == n)
    keys = [F.col("p")[k]["block"].alias(f"j{k + 1}") for k in range(n)]
    size = ranked.select("size").first()  # the block size, the same in all rows
    strip = F.floor((F.col("p")[0]["rank"] - 1 - F.col("p")[0]["block"] * F.lit(size[0] if size else 1)) / F.lit(STRIP)).cast("int")
    flat = placed.select(*keys, strip.alias("strip"), "t").groupBy(*[f"j{k + 1}" for k in range(n)], "strip")
    return cut(flat.agg(F.flatten(F.collect_list("t")).alias("masked")))


def _prepare(space: TensorSpace, scorer: Scorer, k: int, b: int, lazy: bool, symmetric: bool) -> _State:
    ranked = rank_modes(space, scorer, b, shared=symmetric)

    def pack(n: int) -> tuple[DataFrame, list[float]]:
        p = pack_blocks(ranked[n], n + 1)
        if symmetric:
            p = p.withColumn(f"start{n + 1}", F.col(f"j{n + 1}").cast("long") * b)
        p = cut(p)
        # the first row of a block has its largest potential; one row per block
        tops = p.select(f"j{n + 1}", F.col(f"g{n + 1}")[0].alias("g")).collect()
        return p, [x["g"] for x in sorted(tops, key=lambda x: x[0])]

    def mask(_: int) -> DataFrame:
        return _symmetric_mask(space, ranked[0]) if symmetric else mask_by_combination(space, ranked)

    steps = _side_by_side(lambda n: mask(n) if n < 0 else pack(n), [*range(space.arity), -1])
    packed, maxima, masked = [s[0] for s in steps[:-1]], [s[1] for s in steps[:-1]], steps[-1]
    plan = _Plan(space, scorer, k, b, packed, masked, maxima, symmetric)
    frontier = BlockFrontier(maxima, lazy, symmetric)
    report = Report(m_b=frontier.combinations, certificate=scorer.certificate)
    n = space.arity
    return _State(plan, frontier, np.empty(0), np.empty((0, n), np.int64), np.empty((0, 2)), report)


def _wave(state: _State, combos: list[tuple[int, float, tuple[int, ...]]], strict: bool, serial: bool, exact: bool) -> None:
    """Evaluate combinations in one job and merge the outcome into the state.

    The stop of exact mode does not read the largest interaction, so there rows are also cut by the scorer's own
    bound of prefixes; counts stay those of the potentials.
    """
    plan, n = state.plan, state.plan.space.arity
    spark = plan.space.observed.sparkSession
    keys = [f"j{k + 1}" for k in range(n)]
    schema = "c long, " + ", ".join(f"{j} int" for j in keys) + ", strip int"
    strips = -(-plan.b // STRIP)
    work = [(c, *j, s) for c, _, j in combos for s in range(strips)]
    df = F.broadcast(spark.createDataFrame(work, schema))  # at most a wave's strips
    rows = df.join(plan.masked, [*keys, "strip"], "left")
    for key, packed in zip(keys, plan.packed):
        # only the blocks that the wave touches are read past the filter
        wanted = sorted({j[keys.index(key)] for _, _, j in combos})
        rows = rows.join(packed.where(F.col(key).isin(wanted)), key)
    begin = F.col("strip") * STRIP + 1
    rows = rows.where(F.size("idx1") >= begin)
    wide = (F.size("vec1") / F.size("idx1")).cast("int")
    cut_1 = {"vec1": F.slice("vec1", F.col("strip") * STRIP * wide + 1, wide * STRIP), "idx1": F.slice("idx1", begin, STRIP), "g1": F.slice("g1", begin, STRIP)}
    if "att1" in rows.columns:
        cut_1["att1"] = F.slice("att1", begin, STRIP)
    if plan.symmetric:
        cut_1["start1"] = F.col("start1") + F.col("strip") * STRIP
    rows = rows.select(*[cut_1.get(c, F.col(c)).alias(c) for c in rows.columns if c != "strip"], "strip")
    kernel, grid = plan.scorer.kernel(), plan.scorer.grid_kernel()
    task = Task(n, kernel, grid, plan.k, float(state.report.tau), strict, symmetric=plan.symmetric, fixed=serial, keep=plan.space.tuple_filter, reach=plan.scorer.prefix_bound() if exact else None)
    tasks = max(spark.sparkContext.defaultParallelism * 4, len(work) // 256)  # a task holds its rows' blocks
    out = rows.repartition(min(len(work), tasks), "c", "strip").mapInPandas(wave_function(task), wave_schema(n))
    ids = [f"i{k + 1}" for k in range(n)]
    got = out.orderBy(F.desc("kind"), F.desc("score"), *ids).limit(len(work) + plan.k).collect()
    r = state.report
    for x in got:
        if x["kind"] == 1:
            r.expanded += x["expanded"]
            r.evaluated += x["survivors"]
            r.m_max = max(r.m_max, x["interaction"])
    new = [x for x in got if x["kind"] == 0]
    if new:
        state.score, state.tuples, state.extra = best_rows(
            np.concatenate([state.score, [x["score"] for x in new]]),
            np.concatenate([state.tuples, np.array([[x[i] for i in ids] for x in new], np.int64)]),
            np.concatenate([state.extra, [[x["bound"], x["interaction"]] for x in new]]), plan.k,
        )
    if len(state.score) == plan.k:
        r.tau = float(state.score[-1])
    r.waves += 1
    r.blocks_visited += len(combos)


def _stop(state: _State, mode: str, alpha: float, m_fixed: float | None, budget: Budget, began: float) -> str:
    r, head = state.report, state.frontier.head()
    if head is None:
        return "exhausted"
    if head * SLACK < r.tau:
        return "certified"
    c = state.frontier.taken
    m = r.m_max if m_fixed is None else m_fixed
    if mode == "anytime" and r.tau > m * alpha**c * head:
        return "anytime"
    if budget.blocks is not None and c >= budget.blocks:
        return "block budget"
    if budget.candidates is not None and r.evaluated >= budget.candidates:
        return "candidate budget"
    if budget.seconds is not None and time.time() - began >= budget.seconds:
        return "time budget"
    return ""


def _run(state: _State, mode: str, alpha: float, m_fixed: float | None, budget: Budget, wave: int | None, ties: str) -> Report:
    began, width = time.time(), 1
    plan, r = state.plan, state.report
    if wave is None:  # what is checked between waves wants short ones
        wave = WAVE if mode == "exact" and budget.candidates is None and budget.seconds is None else SHORT_WAVE
    while not (why := _stop(state, mode, alpha, m_fixed, budget, began)):
        combos: list = []
        limit = min(width, wave)
        if budget.blocks is not None:
            limit = min(limit, budget.blocks - state.frontier.taken)
        while len(combos) < limit and state.frontier.head() is not None and not state.frontier.head() * SLACK < r.tau:
            c = state.frontier.taken
            bound, j = state.frontier.take()
            combos.append((c, bound, j))
        _wave(state, combos, ties == "strict", wave == 1, mode == "exact")
        width *= 2
    r.stop_reason = why
    head = state.frontier.head()
    r.gap = None if head is None or r.tau == -np.inf else head - r.tau
    r.seconds += time.time() - began
    n, cells = plan.space.arity, plan.b**plan.space.arity
    r.peak_bytes = min(cells, 2_000_000) * 8 * (n + 3) + sum(len(m) for m in plan.maxima) * 8 + len(state.frontier.heap) * 64 + plan.k * (n + 3) * 8
    r.rows = [(i + 1, *map(int, t), float(s), float(e[0]), float(e[1])) for i, (t, s, e) in enumerate(zip(state.tuples, state.score, state.extra))]
    ids = ", ".join(f"{c} long" for c in plan.space.columns)
    schema = f"rank int, {ids}, score double, bound double, interaction double"
    r.topk = plan.space.observed.sparkSession.createDataFrame(r.rows, schema)
    r.state = state
    return r


def block_topk(
    space: TensorSpace,
    scorer: Scorer,
    k: int,
    b: int = 200,
    mode: str = "exact",
    alpha: float = 0.99,
    m_fixed: float | None = None,
    budget: Budget | None = None,
    wave: int | None = None,
    ties: str = "total",
    lazy: bool = True,
    symmetric: bool = False,
) -> Report:
    """The k best unmasked tuples by (score descending, tuple ascending).

    ``wave``: most combinations of a wave. ``wave=1`` follows the serial method combination by combination. ``ties='strict'``
    keeps only scores strictly above the threshold. ``symmetric`` searches unordered
    tuples of distinct entities of one shared mode. Fewer than k candidates: all are
    returned. Spaces with an empty mode return nothing.
    """
    if mode not in ("exact", "anytime"):
        raise ValueError(mode)
    began = time.time()
    state = _prepare(space, scorer, k, b, lazy, symmetric)
    state.report.seconds = time.time() - began
    return _run(state, mode, alpha, m_fixed, budget or Budget(), wave, ties)


def resume(report: Report, mode: str = "exact", alpha: float = 0.99, budget: Budget | None = None, wave: int | None = None, ties: str = "total") -> Report:
    """Continue a stopped run from its frontier, list and threshold; ``report`` stays as it is."""
    old = report.state
    kept = replace(old.report, topk=None, state=None, rows=list(old.report.rows))
    state = _State(old.plan, deepcopy(old.frontier), old.score.copy(), old.tuples.copy(), old.extra.copy(), kept)
    return _run(state, mode, alpha, None, budget or Budget(), wave, ties)


def save_state(report: Report, folder: str) -> None:
    """Write a stopped run to a folder of the cluster: blocks and masks as Parquet, the rest as one row.

    A later driver process goes on from there with ``load_state`` and ``resume``. The scorer
    and the space are not written; ``load_state`` is given them.
    """
    state, plan = report.state, report.state.plan
    spark = plan.space.observed.sparkSession
    for n, p in enumerate(plan.packed):
        p.write.mode("overwrite").parquet(f"{folder}/mode{n + 1}")
    plan.masked.write.mode("overwrite").parquet(f"{folder}/masked")
    kept = replace(state.report, topk=None, state=None)
    small = pickle.dumps((plan.k, plan.b, plan.maxima, plan.symmetric, state.frontier, state.score, state.tuples, state.extra, kept))
    spark.createDataFrame([(small,)], "state binary").coalesce(1).write.mode("overwrite").parquet(f"{folder}/state")


def load_state(space: TensorSpace, scorer: Scorer, folder: str) -> Report:
    """A run as ``save_state`` left it, ready for ``resume``."""
    spark = space.observed.sparkSession
    k, b, maxima, symmetric, frontier, score, tuples, extra, kept = pickle.loads(bytes(spark.read.parquet(f"{folder}/state").first()[0]))
    packed = [spark.read.parquet(f"{folder}/mode{n + 1}") for n in range(space.arity)]
    plan = _Plan(space, scorer, k, b, packed, spark.read.parquet(f"{folder}/masked"), maxima, symmetric)
    return replace(kept, state=_State(plan, frontier, score, tuples, extra, kept))
