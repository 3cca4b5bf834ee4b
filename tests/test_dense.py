"""Block products against enumeration."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.helpers import space_for, tables
from tuplerank.operators import block_topk
from tuplerank.operators.dense import dense_topk
from tuplerank.scorers import CPScorer
from tuplerank.space import TensorSpace


def same(dense, block):
    cols = ["rank", "i1", "i2", "i3", "score"]
    assert sorted(map(tuple, dense.select(*cols).collect())) == sorted(map(tuple, block.select(*cols).collect()))


@pytest.mark.parametrize("b", [7, 4096])
def test_masked_modes_of_their_own(spark, b):
    rng = np.random.default_rng(3)
    factors = tables(spark, [rng.integers(-3, 4, (s, 5)) for s in (40, 30, 4)])
    seen = {(int(i), int(j), int(c)) for i, j, c in zip(rng.integers(0, 40, 900), rng.integers(0, 30, 900), rng.integers(0, 4, 900))}
    space, scorer = space_for(spark, factors, seen), CPScorer(factors, 5)
    same(dense_topk(space, scorer, 60, b), block_topk(space, scorer, 60, b=8).topk)


@pytest.mark.parametrize("b", [7, 4096])
def test_one_table_twice_with_ties_mask_and_predicate(spark, b):
    rng = np.random.default_rng(5)
    vec, label = tables(spark, [rng.integers(-2, 3, (40, 4)), rng.integers(-2, 3, (3, 4))])
    vec = vec.cache()
    nodes = vec.select("idx", (F.col("idx") % 3).alias("label"))
    names = label.select("idx", F.col("idx").alias("label"))
    seen = spark.createDataFrame([(int(i), int(j), int(c)) for i, j, c in zip(rng.integers(0, 40, 500), rng.integers(0, 40, 500), rng.integers(0, 3, 500))], "i1 long, i2 long, i3 long")
    space = TensorSpace([nodes, nodes, names], seen).where_tuple({0: "label", 2: "label"}, lambda a: a[0] != a[2])
    for chosen in (space, space.where_tuple({0: "label", 1: "label", 2: "label"}, lambda a: ~((a[0] == a[2]) & (a[1] < a[2])))):
        scorer = CPScorer([vec, vec, label], 4)
        same(dense_topk(chosen, scorer, 50, b), block_topk(chosen, scorer, 50, b=8).topk)


def test_fewer_than_listed(spark):
    factors = tables(spark, [np.ones((2, 2), int)] * 3)
    space, scorer = space_for(spark, factors, {(0, 0, 0)}), CPScorer(factors, 2)
    same(dense_topk(space, scorer, 20), block_topk(space, scorer, 20).topk)
