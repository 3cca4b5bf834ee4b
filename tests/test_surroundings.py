import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.helpers import brute, cp, random_case, space_for, tables
from tuplerank import measures as M
from tuplerank.functions import register_functions
from tuplerank.operators import block_topk, rank_mode
from tuplerank.operators import hyperedge as H
from tuplerank.plans import create_topk_view, pushed_filters, read_columns, register_udtfs
from tuplerank.scorers import CPScorer
from tuplerank.sources.implicit import register_source, save_ranked
from tuplerank.sources.tables import load, load_model, read_tuples, save_model
from tuplerank.space import TensorSpace
from tuplerank.streaming import StreamingTopK, deduplicated, session_baskets, slot_state, stream_events, tumbling_counts
from tuplerank.streaming.events import tuples


@pytest.fixture(scope="module")
def case(spark):
    arrays, seen = random_case(21, (9, 7, 5))
    f = tables(spark, arrays)
    return arrays, seen, space_for(spark, f, seen), CPScorer(f, 3)


def test_view_and_udtf(spark, case):
    arrays, seen, space, scorer = case
    create_topk_view(spark, "best", space, scorer, 6, b=3)
    got = spark.sql("SELECT i1, i2, i3, score FROM best ORDER BY rank").collect()
    assert [tuple(r) for r in got] == [r[1:] for r in brute(arrays, cp, seen, 6)]
    register_udtfs(spark)
    a, b = arrays[0], arrays[1]
    rows = [(q, 2, 0, i, [float(x) for x in v]) for q in (1, 2) for i, v in enumerate(a)] + [(q, 2, 1, i, [float(x) * q for x in v]) for q in (1, 2) for i, v in enumerate(b)]
    spark.createDataFrame(rows, "query long, k int, mode int, idx long, vec array<double>").createOrReplaceTempView("lists")
    got = spark.sql("SELECT * FROM lattice_walk(TABLE(lists) PARTITION BY query) ORDER BY query, rank").collect()
    want = sorted(((-float(x @ y), i, j) for i, x in enumerate(a) for j, y in enumerate(b)))[:2]
    assert [(r["query"], r["i"], r["j"], r["score"]) for r in got] == [(q, i, j, -s * q) for q in (1, 2) for s, i, j in want]


def test_implicit_source(spark, case, tmp_path):
    arrays, _, space, scorer = case
    save_ranked([rank_mode(scorer.potentials(n)) for n in range(3)], str(tmp_path))
    register_source(spark)
    df = spark.read.format("implicit_tuples").option("n", 3).option("b", 3).load(str(tmp_path))
    assert df.count() == 9 * 7 * 5
    top = [tuple(r) for r in df.orderBy(F.desc("score"), "i1", "i2", "i3").limit(5).select("i1", "i2", "i3", "score").collect()]
    assert top == [r[1:] for r in brute(arrays, cp, set(), 5)]
    part = df.where("i1 = 4 AND i2 IN (1, 2) AND bound >= 20")
    bound = np.einsum("a,b,c->abc", *[np.linalg.norm(a, axis=1) for a in arrays])
    assert part.count() == int((bound[4][[1, 2]] >= 20).sum())


def test_sql_functions(spark):
    register_functions(spark)
    row = spark.sql("SELECT vec_dot(array(1D,2D), array(3D,4D)) a, vec_cp3(array(1D,2D), array(3D,4D), array(5D,6D)) b, vec_norm(array(3D,4D), 2D) c, vec_softplus(0D) d").first()
    assert (row.a, row.b, row.c) == (11.0, 63.0, 5.0) and abs(row.d - np.log(2)) < 1e-12


def test_files(spark, case, tmp_path):
    _, _, space, scorer = case
    save_model(scorer.factors, str(tmp_path / "m"))
    back = load_model(spark, str(tmp_path / "m"), 3)
    assert [b.count() for b in back] == [9, 7, 5]
    for fmt in ("csv", "json", "orc", "parquet", "text"):
        out = str(tmp_path / fmt)
        if fmt == "text":
            space.observed.selectExpr("concat_ws('\t', i1, i2, i3) v").write.text(out)
        else:
            space.observed.write.format(fmt).save(out)
        assert read_tuples(spark, out, fmt).count() == space.observed.count()


def test_scan_is_pruned(spark, sf):
    df = load(spark, sf, "customer", ["c_custkey", "c_nationkey"]).where("c_nationkey = 7")
    assert "EqualTo(c_nationkey,7)" in pushed_filters(df)[0]
    assert read_columns(df) == ["c_custkey:bigint,c_nationkey:int"]


def test_hyperedges_ordered_and_unordered(spark):
    rng = np.random.default_rng(0)
    arrays = rng.integers(0, 9, (8, 3))
    table = tables(spark, [arrays], "double")[0]
    seen = spark.createDataFrame([(0, 1, 2), (3, 5, 7)], "i1 long, i2 long, i3 long")
    scorer = H.IntegerMaxPool(table, [1, 2, 3])
    want = [r[1:] for r in brute([arrays] * 3, lambda r: float(np.max(r, axis=0) @ [1, 2, 3]), set(), 10_000) if r[1] < r[2] < r[3] and r[1:4] not in {(0, 1, 2), (3, 5, 7)}]
    got = H.hyperedge_topk(table.select("idx"), seen, scorer, 12, b=3)
    assert [r[1:5] for r in got.rows] == want[:12]
    assert [tuple(r)[1:] for r in H.hyperedge_enumeration(table.select("idx"), seen, scorer, 12).orderBy("rank").collect()] == want[:12]
    every = H.hyperedge_topk(table.select("idx"), seen, scorer, 10_000, "ordered", b=3)
    distinct = [r for r in every.rows if len({r[1], r[2], r[3]}) == 3]
    assert len(distinct) == 6 * len(want)


def test_measures(spark, case):
    arrays, seen, space, scorer = case
    exact = block_topk(space, scorer, 10, b=3)
    a = M.agreement(exact.topk, exact.topk, space.columns).first()
    assert (a["shared"], a["recall"], a["worst_gap"]) == (10, 1.0, 0.0)
    p = M.interaction_profile(space, scorer).first()
    assert p["cells"] == 315 and -1 <= p["mean_f"] <= p["max_f"] <= 1 + 1e-9
    assert M.reduction_factor(space, exact) == space.size() / exact.evaluated
    g = spark.createDataFrame([(i, float(i + 1) ** -1.5, i + 1) for i in range(200)], "idx long, g double, rank long")
    assert abs(M.fit_decay(g).first()["gamma"] - 1.5) < 1e-9
    assert M.space_model([10, 10, 10], 4, 5, 3)["combinations"] == 3 * 8 * 8
    few = M.subsample_modes(space, [0.5, 1, 1])
    assert 0 < few.mode_sizes()[0] < 9 and few.mode_sizes()[1:] == [7, 5]
    rho = M.signal_exponent(0.01, 100, 1.0, 3)
    assert abs(100 ** (-rho * 3) - 0.01) < 1e-12 and M.survivor_bound(100, rho, 3) > 0


def test_streams_equal_batch(spark, sf, tmp_path):
    events = load(spark, sf, "events")
    folder = str(tmp_path / "in")
    events.repartition(4).write.parquet(folder)
    events.limit(50).write.mode("append").parquet(folder)  # repeated rows

    def run(df, name, mode="complete"):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.table(name)

    stream = stream_events(spark, folder)
    got = run(tumbling_counts(stream), "days")
    batch = tumbling_counts(spark.read.parquet(folder))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, batch.collect()))
    once = run(deduplicated(stream, "60 days"), "once", "append")
    assert once.count() == events.count()
    s = run(session_baskets(stream, late="60 days"), "sessions")
    assert s.agg(F.sum("n")).first()[0] == events.count() + 50
    seen = run(slot_state(stream), "slots", "update").groupBy("user_id").agg(F.max("seen").alias("seen"))
    want = tuples(events).distinct().groupBy("i1").count()
    assert {tuple(r) for r in seen.collect()} == {tuple(r) for r in want.collect()}


def test_streaming_list(spark, case):
    arrays, seen, space, scorer = case
    live = StreamingTopK(TensorSpace(space.modes, space.observed, space.observed), scorer, 5, 3, b=3)
    known = set(seen)
    for batch in range(3):
        new = [r[1:4] for r in brute(arrays, cp, known, 4)]
        known |= set(new)
        df = spark.createDataFrame(new, "i1 long, i2 long, i3 long")
        live.absorb(df, batch)
        live.absorb(df, batch)
        assert [tuple(r) for r in live.current().orderBy("rank").collect()] == brute(arrays, cp, known, 5)
    assert live.refreshes > 1
