"""Connected components of an edge table by alternating star contraction.

Each round every node points its larger neighbours (large star) and then itself
and its smaller neighbours (small star) to the least node it knows. The edge set
shrinks to one star per component. Every round is cut in the shared folder. No
edge, node or component list reaches the driver.

Before the first round every task replaces runs of its own edges by the stars of their
components, so the rounds, whose plans the driver has to hold, only join what different
runs know. A graph that fits one run needs two rounds, whatever its diameter.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.llm.common import cut


#: Edges of one run.
RUN = 1 << 20


def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges (least node, other node) of the components of the edges (a, b)."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    top = np.arange(len(nodes))
    while True:
        new = top.copy()
        low = np.minimum(top[u], top[v])
        for end in (u, v, top[u], top[v]):
            np.minimum.at(new, end, low)
        new = new[new]
        if (new == top).all():
            break
        top = new
    other = np.flatnonzero(top != np.arange(len(nodes)))
    return nodes[top[other]], nodes[other]


def _contract(edges: DataFrame) -> DataFrame:
    """The stars of runs of each task's edges."""
    if not all(edges.schema[c].dataType.typeName() in ("long", "integer") for c in "ab"):
        return edges

    def run(batches):
        held, size = [], 0
        for pdf in batches:
            held.append(pdf)
            size += len(pdf)
            if size >= RUN:
                yield pd.DataFrame(dict(zip("ab", stars(*(np.concatenate([x[c].to_numpy() for x in held]) for c in "ab")))))
                held, size = [], 0
        if size:
            yield pd.DataFrame(dict(zip("ab", stars(*(np.concatenate([x[c].to_numpy() for x in held]) for c in "ab")))))

    return edges.select("a", "b").mapInPandas(run, edges.select("a", "b").schema)


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return (
        both.where("b > a").join(least, "a").where("b <> m")
        .select(F.col("m").alias("a"), "b").distinct()
    )


def _small_star(edges: DataFrame) -> DataFrame:
    # every edge is directed from the larger node (b) to the smaller (a)
    least = edges.groupBy("b").agg(F.min("a").alias("m"))
    moved = edges.join(least, "b").where("a <> m").select(F.col("m").alias("x"), F.col("a").alias("y"))
    own = least.select(F.col("m").alias("x"), F.col("b").alias("y"))
    return moved.unionByName(own).select(F.col("x").alias("a"), F.col("y").alias("b")).distinct()


def components(edges: DataFrame, max_rounds: int = 50) -> DataFrame:
    """(node, root) for every node of ``edges`` (columns a < b); root is the least node.

    An empty table gives an empty table. Repeated edges and self links are harmless.
    """
    now = cut(_contract(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()))
    mark = None
    for _ in range(max_rounds):
        now = cut(_small_star(_large_star(now)))
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % F.lit(1 << 40))).first()
        if tuple(seen) == mark:
            break
        mark = tuple(seen)
    else:
        raise RuntimeError(f"no fixed point in {max_rounds} rounds")
    return now.select(F.col("b").alias("node"), F.col("a").alias("root")).unionByName(
        now.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct()
    )
