"""Block products: retrieval where potentials do not prune, as with vectors of one length.

Two modes are cut into blocks by a hash of their entities, the smallest one is held by every
task. A task forms all scores of two blocks as matrix products in single precision, keeps the
cells that reach its threshold within the error of that product, and scores only these anew
by the scorer's kernel. Where both modes are the same table a pair of blocks is formed once
and read in both directions. It is one job, and k rows per task leave it.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.operators.blockwise import Budget, block_topk, resume
from tuplerank.operators.enumeration import number_rows
from tuplerank.operators.evaluate import Member, best_rows
from tuplerank.scorers.base import SLACK
from tuplerank.scorers.multilinear import CPScorer
from tuplerank.space import TensorSpace
from tuplerank.storage import cut

#: Rows of the mode that every task holds.
MAX_HELD = 10_000
#: Scores of one matrix product.
PRODUCT = 2_000_000


def dense_topk(space: TensorSpace, scorer: CPScorer, k: int, b: int = 4096) -> DataFrame:
    """(rank, i1.., score): the k best unmasked tuples of three modes by (score descending, tuple ascending).

    Exact: the first threshold is the k-th score of one block combination, so it can only be
    too low, and block-wise retrieval goes on alone where that has fewer than k tuples.
    """
    if space.arity != 3:
        raise ValueError("three modes")
    seed = block_topk(space, scorer, k, budget=Budget(blocks=1))
    if len(seed.rows) < k:
        return resume(seed).topk.select("rank", *space.columns, "score")
    spark, ids = space.observed.sparkSession, space.columns
    sizes = space.mode_sizes()
    held = int(np.argmin(sizes))
    if sizes[held] > MAX_HELD:
        raise ValueError(f"no mode has at most {MAX_HELD} entities")
    one, two = [n for n in range(3) if n != held]
    twin = space.modes[one] is space.modes[two] and scorer.factors[one] is scorer.factors[two]
    read, keep = space.tuple_filter or ({}, None)
    twin = twin and read.get(one) == read.get(two)

    def rows(n: int) -> DataFrame:
        att = F.col(read[n]).cast("long") if n in read else F.lit(0).cast("long")
        return scorer.factors[n].join(space.modes[n].select("idx", att.alias("att")), "idx").select("idx", "att", F.col("vec").cast("array<double>").alias("vec"))

    def number(idx, n: int):
        return F.pmod(F.xxhash64(idx.cast("long")), F.lit(-(-sizes[n] // b))).cast("int")

    def pack(n: int, name: str) -> DataFrame:
        p = rows(n).groupBy(number(F.col("idx"), n).alias(f"j{name}")).agg(F.collect_list(F.struct("idx", "att", "vec")).alias("r"))
        return p.select(f"j{name}", F.col("r.idx").alias(f"idx{name}"), F.col("r.att").alias(f"att{name}"), F.flatten("r.vec").alias(f"vec{name}"))

    first = cut(pack(one, "a"))
    second = first.toDF("jb", "idxb", "attb", "vecb") if twin else cut(pack(two, "b"))
    small = rows(held).orderBy("idx").collect()  # at most MAX_HELD rows
    ends = [number(F.col(ids[one]), one), number(F.col(ids[two]), two)]
    ends = [F.least(*ends), F.greatest(*ends)] if twin else ends
    masked = space.mask.select(*ids).dropna().distinct().groupBy(ends[0].alias("ja"), ends[1].alias("jb")).agg(F.flatten(F.collect_list(F.array(*ids))).alias("masked"))
    pairs = first.select("ja").crossJoin(second.select("jb"))  # numbers of blocks only
    pairs = cut(pairs.where("ja <= jb") if twin else pairs)
    n_pairs = pairs.count()
    work = pairs.join(masked, ["ja", "jb"], "left").join(first, "ja").join(second, "jb")
    work = work.repartition(max(1, min(n_pairs, max(n_pairs // 4, 4 * spark.sparkContext.defaultParallelism))), "ja", "jb")
    search = _search(k, float(seed.tau), scorer.kernel(), (one, two, held), twin, read, keep, [(r["idx"], r["att"]) for r in small], np.array([r["vec"] for r in small], float))
    got = work.mapInPandas(search, ", ".join(f"{c} long" for c in ids) + ", score double")
    return number_rows(got.orderBy(F.desc("score"), *ids).limit(k), ids)


def _search(k, tau, kernel, order, twin, read, keep, names, held_vec):
    """A mapInPandas function over pairs of packed blocks."""
    one, two, held = order

    def run(batches):
        score, tuples = np.empty(0), np.empty((0, 3), np.int64)
        bar = tau - abs(tau) * (SLACK - 1)  # that of another order of additions
        names_, atts_ = (np.array([x[i] for x in names], np.int64) for i in (0, 1))

        def offer(value, a, b, c, att_a, att_b, known):
            nonlocal score, tuples, bar
            rows = np.empty((len(value), 3), np.int64)
            rows[:, one], rows[:, two], rows[:, held] = a, b, names_[c]
            ok = np.ones(len(value), bool)
            if keep is not None:
                have = {one: att_a, two: att_b, held: np.full(len(value), atts_[c])}
                ok &= keep({m: have[m] for m in read})
            if known is not None:
                ok &= ~known(rows)
            score, tuples, _ = best_rows(np.concatenate([score, value[ok]]), np.concatenate([tuples, rows[ok]]), np.empty((len(score) + ok.sum(), 0)), k)
            if len(score) == k:
                bar = max(bar, float(score[-1]))

        for pdf in batches:
            for row in pdf.itertuples(index=False):
                ia, ib, aa, ab = (np.asarray(x, np.int64) for x in (row.idxa, row.idxb, row.atta, row.attb))
                va, vb = np.asarray(row.veca, float).reshape(len(ia), -1), np.asarray(row.vecb, float).reshape(len(ib), -1)
                known = None if row.masked is None else Member(np.asarray(row.masked, np.int64).reshape(-1, 3))
                right, reach = np.ascontiguousarray(vb.T, np.float32), np.linalg.norm(vb, axis=1).max()
                step = max(1, PRODUCT // len(ib))
                for c, vc in enumerate(held_vec):
                    for at in range(0, len(ia), step):
                        left = va[at : at + step] * vc
                        # rounding of the factors and of a sum of that many products, in single precision
                        error = (left.shape[1] + 8) * 2.0**-23 * np.linalg.norm(left, axis=1).max() * reach
                        i, j = np.nonzero(left.astype(np.float32) @ right >= np.float32(bar - 2 * error - 1e-6 * abs(bar)))
                        if not len(i):
                            continue
                        i += at
                        sides = [(i, j, ia, ib, aa, ab, va, vb)]
                        if twin and row.ja != row.jb:
                            sides.append((j, i, ib, ia, ab, aa, vb, va))
                        for x, y, ix, iy, ax, ay, vx, vy in sides:
                            parts = {one: vx[x], two: vy[y], held: np.broadcast_to(vc, (len(x), len(vc)))}
                            value = np.asarray(kernel([parts[n] for n in range(3)]), float)
                            good = np.flatnonzero(value >= bar)
                            x, y = x[good], y[good]
                            offer(value[good], ix[x], iy[y], c, ax[x], ay[y], known)
        if len(score):
            yield pd.DataFrame({f"i{n + 1}": tuples[:, n] for n in range(3)} | {"score": score})

    return run
