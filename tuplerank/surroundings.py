"""Registered queries of the relational and streaming surroundings that use the engine's own parts."""

from __future__ import annotations

from pyspark.sql import functions as F

from tuplerank import oracle as O, tensors as T
from tuplerank.factors import count_factors, hashed_factors
from tuplerank.functions.aggregates import score_pairs, topk_agg
from tuplerank.operators import block_topk, cut_blocks, rank_mode, resume
from tuplerank.operators.blockwise import load_state, save_state
from tuplerank.operators.ranking import pack_blocks
from tuplerank.queries import K, R, listed, query, setting
from tuplerank.scorers import CPScorer
from tuplerank.scorers.base import prune
from tuplerank.sources.tables import load, load_blocks, save_blocks, save_bucketed
from tuplerank.storage import cut, new_folder
from tuplerank.streaming import events as S


def squares(factors, n):
    return factors[n].select("idx", "vec", sum((F.col("vec")[r] * F.col("vec")[r] for r in range(1, R)), F.col("vec")[0] * F.col("vec")[0]).alias("g"))


# -- predicates over several modes, saved state, stores ---------------------------------------


@query(O.topk("cbm", where="f1.idx IN (SELECT c_custkey FROM customer) AND (SELECT c_nationkey FROM customer WHERE c_custkey = f1.idx) % 5 = f2.idx % 5"))
def topk_tuple_predicate(spark, d):
    """A predicate over two modes: the customer's nation and the brand agree in their remainder by five."""
    space, scorer = setting(spark, d, "cbm")
    nation = load(spark, d, "customer", ["c_custkey", "c_nationkey"]).select(F.col("c_custkey").alias("idx"), (F.col("c_nationkey") % 5).alias("kind"))
    modes = [space.modes[0].join(nation, "idx"), space.modes[1].withColumn("kind", F.col("idx") % 5), space.modes[2]]
    space = type(space)(modes, space.observed).where_tuple({0: "kind", 1: "kind"}, lambda a: a[0] == a[1])
    return listed(block_topk(space, scorer, K).topk)


@query(O.topk("cbm"))
def topk_saved_state(spark, d):
    """Two stages in two lives: stopped early, written, read back, continued to the exact list."""
    space, scorer = setting(spark, d, "cbm")
    folder = new_folder(spark, "state")
    save_state(block_topk(space, scorer, K, b=50, mode="anytime", alpha=0.7, wave=4), folder)
    return listed(resume(load_state(space, scorer, folder)).topk)


@query(f"{O.base('cbm')[1]}, k AS (SELECT idx, row_number() OVER (ORDER BY {O.sq('f1')} DESC, idx) AS rank, {O.sq('f1')} AS g FROM f1) SELECT idx, rank, CAST((rank - 1) // 20 AS INT) AS block, g FROM k WHERE (rank - 1) // 20 IN (0, 3, 40)")
def block_store(spark, d):
    """Blocks 0, 3 and 40 of a stored mode, read from their groups' folders alone."""
    factors = count_factors(T.t_cbm(spark, d), 3, R)
    ranked = cut_blocks(rank_mode(squares(factors, 0)), 20)
    folder = new_folder(spark, "blocks")
    save_blocks([ranked], folder, group=4)
    return load_blocks(spark, folder, 0, [0, 3, 40], group=4).select("idx", "rank", "block", "g")


@query(O.base("cbm")[1] + " SELECT i2, CAST(SUM(f1.v0 + f1.v1) AS BIGINT) AS mass FROM obs JOIN f1 ON f1.idx = obs.i1 GROUP BY i2")
def bucketed_factor_join(spark, d):
    """Observed tuples joined to a bucketed factor table of the catalog."""
    seen = cut(T.t_cbm(spark, d))
    table = new_folder(spark, "factors").rsplit("/", 1)[1].replace("-", "_")
    save_bucketed(count_factors(seen, 3, R)[0], table, 8)
    return seen.join(spark.table(table), F.col("i1") == F.col("idx")).groupBy("i2").agg(F.sum(F.col("vec")[0] + F.col("vec")[1]).alias("mass"))


def _hashed_sql() -> str:
    out = []
    for n in (1, 2):
        text = lambda r: f"CAST(concat('0x', substr(md5(concat_ws(':', '{n - 1}', CAST(idx AS VARCHAR), '{r}')), 1, 8)) AS BIGINT) % 201 - 100 AS v{r}"  # noqa: E731, B023
        out.append(f"h{n} AS (SELECT idx, " + ", ".join(text(r) for r in range(R)) + f" FROM (SELECT DISTINCT i{n} AS idx FROM obs))")
    return ", ".join(out)


@query(f"WITH obs AS ({O.TENSORS['t2'][1]}), {_hashed_sql()}, s AS (SELECT h1.idx AS i1, h2.idx AS i2, {O.score(2, ['h1', 'h2'])} AS score FROM h1, h2), b AS (SELECT * FROM s WHERE NOT EXISTS (SELECT 1 FROM obs m WHERE {O.same(2)}) ORDER BY score DESC, i1, i2 LIMIT 100) SELECT CAST(row_number() OVER (ORDER BY score DESC, i1, i2) AS INT) AS rank, i1, i2, CAST(score AS BIGINT) AS score FROM b")
def topk_hashed_factors(spark, d):
    """Two modes with pseudo-random whole-number factors."""
    space = T.space_of(cut(T.t2(spark, d)))
    return listed(block_topk(space, CPScorer([cut(f) for f in hashed_factors(space.modes, R)], R), K).topk, 2)


@query(f"{O.base('nbm')[1]}, g AS (SELECT f1.idx AS i1, f2.idx AS i2, f3.idx AS i3, {' * '.join(f'sqrt(CAST({O.sq(f'f{n}')} AS DOUBLE))' for n in (1, 2, 3))} AS bound FROM f1, f2, f3) SELECT i1, COUNT(*) AS n FROM g WHERE bound * (1 + 1e-9) >= (SELECT MAX(bound) / 2 FROM g) GROUP BY i1")
def pruned_cells(spark, d):
    """Cells whose bound reaches half the largest, by nation."""
    from tuplerank.measures import scored_cells

    space, scorer = setting(spark, d, "nbm", "l2")
    cells = cut(scored_cells(space, scorer))
    top = cells.agg(F.max("bound")).first()[0]
    return prune(cells, top / 2).groupBy("i1").agg(F.count("*").alias("n"))


# -- joins ----------------------------------------------------------------------------------------

_PER_BRAND = f"SELECT {O.BRAND} AS brand, COUNT(*) AS n, COUNT(DISTINCT o_custkey) AS customers FROM {O.SALES}{O.PART} GROUP BY 1"


def _per_brand(spark, d, kind):
    lines = load(spark, d, "lineitem", ["l_orderkey", "l_partkey"])
    orders = load(spark, d, "orders", ["o_orderkey", "o_custkey"])
    rows = lines.hint(kind).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(load(spark, d, "part", ["p_partkey", "p_brand"]).hint(kind), F.col("l_partkey") == F.col("p_partkey"))
    return rows.groupBy(T.brand_number().alias("brand")).agg(F.count("*").alias("n"), F.count_distinct("o_custkey").alias("customers"))


@query(_PER_BRAND)
def join_sort_merge(spark, d):
    return _per_brand(spark, d, "merge")


@query(_PER_BRAND)
def join_shuffled_hash(spark, d):
    return _per_brand(spark, d, "shuffle_hash")


@query(O.base("nbm")[1] + " SELECT idx, r AS component, v AS value FROM f1, LATERAL (VALUES " + ", ".join(f"({r}, f1.v{r})" for r in range(R)) + ") t(r, v) WHERE v > 0")
def lateral_components(spark, d):
    """Positive components of the nation factors, by a lateral table function per row."""
    cut(count_factors(T.t_nbm(spark, d), 3, R)[0]).createOrReplaceTempView("nation_factors")
    return spark.sql("SELECT idx, pos AS component, col AS value FROM nation_factors, LATERAL posexplode(vec) WHERE col > 0")


@query("WITH e AS (SELECT DISTINCT user_id AS i1, CASE WHEN event_type <> 'error' THEN event_type END AS i2 FROM events), m AS (SELECT DISTINCT user_id AS i1, CASE WHEN event_type <> 'error' THEN event_type END AS i2 FROM events WHERE user_id % 3 = 0 AND event_type IN ('error', 'view')) SELECT i2, COUNT(*) AS n FROM e WHERE NOT EXISTS (SELECT 1 FROM m WHERE m.i1 = e.i1 AND m.i2 IS NOT DISTINCT FROM e.i2) GROUP BY i2")
def mask_null_safe(spark, d):
    """A mask with null entities (here: the type of an error is unknown), compared null-safe."""
    ev = load(spark, d, "events", ["user_id", "event_type"])
    pairs = ev.select(F.col("user_id").alias("i1"), F.when(F.col("event_type") != "error", F.col("event_type")).alias("i2"))
    mask = pairs.where("i1 % 3 = 0 AND (i2 IS NULL OR i2 = 'view')").distinct().toDF("m1", "m2")
    seen = pairs.distinct()
    left = seen.join(mask, seen["i1"].eqNullSafe(mask["m1"]) & seen["i2"].eqNullSafe(mask["m2"]), "left_anti")
    return left.groupBy("i2").agg(F.count("*").alias("n"))


# -- aggregates -------------------------------------------------------------------------------------


@query(f"WITH obs AS ({O.TENSORS['cbm'][1]}) SELECT TRUE AS customers_near, TRUE AS median_near, round(corr(i2, i3), 6) AS c, COUNT(*) AS n FROM obs")
def approximate_aggregates(spark, d):
    """Approximate counts and quantiles within 5 % of the exact ones; correlation."""
    obs = cut(T.t_cbm(spark, d))
    exact = obs.agg(F.count_distinct("i1").alias("a"), F.percentile("i1", F.lit(0.5)).alias("b")).first()
    near = lambda c, x: F.abs(c - F.lit(x)) <= F.lit(0.05 * x)
    return obs.agg(
        near(F.approx_count_distinct("i1", 0.01), exact["a"]).alias("customers_near"),
        near(F.percentile_approx("i1", 0.5, 10000), exact["b"]).alias("median_near"),
        F.round(F.corr("i2", "i3"), 6).alias("c"), F.count("*").alias("n"),
    )


_N3 = f"WITH obs AS ({O.TENSORS['nbm'][1]}), c AS (SELECT i1, i2, COUNT(*) AS n FROM obs GROUP BY i1, i2), r AS (SELECT *, row_number() OVER (PARTITION BY i1 ORDER BY n DESC, i2) AS r FROM c)"


@query(_N3 + " SELECT i1, r AS place, i2, n FROM r WHERE r <= 3")
def topk_per_group_pandas(spark, d):
    """The three most frequent brands of every nation, one group at a time in pandas."""
    counts = T.t_nbm(spark, d).groupBy("i1", "i2").agg(F.count("*").alias("n"))

    def best(pdf):
        top = pdf.sort_values(["n", "i2"], ascending=[False, True]).head(3)
        return top.assign(place=range(1, len(top) + 1))[["i1", "place", "i2", "n"]]

    return counts.groupBy("i1").applyInPandas(best, "i1 long, place long, i2 long, n long")


@query(_N3 + " SELECT i1, list(i2 ORDER BY r) FILTER (WHERE r <= 3) AS brands FROM r GROUP BY i1")
def topk_aggregate(spark, d):
    """The same lists by a grouped-aggregate function."""
    counts = T.t_nbm(spark, d).groupBy("i1", "i2").agg(F.count("*").alias("n"))
    return counts.groupBy("i1").agg(topk_agg("i2", "n", 3).alias("brands"))


@query(f"{O.base('nbm')[1]} SELECT f1.idx AS i1, f2.idx AS i2, CAST({O.score(2)} AS DOUBLE) AS score FROM f1, f2 WHERE {O.score(2)} >= 1000")
def cogroup_block_pairs(spark, d):
    """Pairs of the first two modes with a product of at least 1,000, block pairs by cogroup."""
    _, scorer = setting(spark, d, "nbm")
    packed = [cut(pack_blocks(cut_blocks(rank_mode(squares(scorer.factors, n)), 10), n + 1)) for n in (0, 1)]
    numbers = [cut(p.select(f"j{n + 1}")) for n, p in enumerate(packed)]
    wave = cut(numbers[0].crossJoin(F.broadcast(numbers[1])))  # block numbers only
    return score_pairs(wave, *packed, 1000.0)


# -- further tables -----------------------------------------------------------------------------------


@query("SELECT size, COUNT(*) AS edges FROM (SELECT l_orderkey, COUNT(DISTINCT l_partkey) AS size FROM lineitem GROUP BY 1) GROUP BY size")
def part_basket_sizes(spark, d):
    """Hyperedges over the parts themselves, by size."""
    inc = T.part_baskets(spark, d)
    return inc.groupBy("edge").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("edges"))


_TOKENS = "unnest(list_distinct(regexp_extract_all(lower(text), '[a-z]+')))"


@query(f"WITH t AS (SELECT DISTINCT source, lang, {_TOKENS} AS token FROM documents), b AS (SELECT DISTINCT {_TOKENS} AS token FROM benchmark) SELECT lang, COUNT(*) AS n FROM t WHERE token NOT IN (SELECT token FROM b) GROUP BY lang")
def benchmark_mask(spark, d):
    """Source x language x token tuples without the tokens of benchmark items."""
    known = load(spark, d, "benchmark", ["text"]).select(T._tokens("text").alias("token")).distinct()
    return T.t_slw(spark, d).join(known, "token", "left_anti").groupBy("lang").agg(F.count("*").alias("n"))


@query(f"SELECT quality, COUNT(*) AS n FROM (SELECT DISTINCT source, lang, quality, {_TOKENS} AS token FROM documents JOIN labels USING (doc_id)) GROUP BY quality")
def labelled_tokens(spark, d):
    """Token tuples of labelled documents, by label."""
    docs = load(spark, d, "documents", ["doc_id", "source", "lang", "text"]).join(load(spark, d, "labels", ["doc_id", "quality"]), "doc_id")
    rows = docs.select("source", "lang", "quality", T._tokens("text").alias("token")).distinct()
    return rows.groupBy("quality").agg(F.count("*").alias("n"))


# -- streams --------------------------------------------------------------------------------------------


@query(f"{O.base('uts')[1]}, " + ", ".join(f"p{n} AS (SELECT idx, row_number() OVER (ORDER BY {O.sq(f'f{n}')} DESC, idx) AS place FROM f{n})" for n in (1, 2, 3)) + f" SELECT e.i1, e.i2, e.i3, p1.place AS place1, p2.place AS place2, p3.place AS place3 FROM (SELECT user_id AS i1, {O.EVENT} AS i2, {O.SLOT} AS i3 FROM events) e JOIN p1 ON p1.idx = e.i1 JOIN p2 ON p2.idx = e.i2 JOIN p3 ON p3.idx = e.i3")
def scored_arrivals(spark, d):
    """Every event with its entities' places, by stream-static joins in batch."""
    space, scorer = setting(spark, d, "uts")
    return S.score_arrivals(load(spark, d, "events"), [rank_mode(squares(scorer.factors, n)) for n in range(3)])


@query(O.topk("uts", 50))
def stream_late_batches(spark, d):
    """Two batches out of order and one twice; after a restart from the folder the list is that of all events."""
    from tuplerank.streaming import StreamingTopK

    space, scorer = setting(spark, d, "uts")
    none = space.with_mask(space.observed.limit(0))
    folder = new_folder(spark, "late")
    ev = load(spark, d, "events")
    late, soon = S.tuples(ev.where("day(ts) <= 10")), S.tuples(ev.where("day(ts) > 10"))
    live = StreamingTopK(none, scorer, 50, 500, b=50, folder=folder)
    live.absorb(soon, 2)
    again = StreamingTopK(none, scorer, 50, 500, b=50, folder=folder)  # as a new process would
    again.absorb(late, 1)
    again.absorb(soon, 2)
    return listed(again.current())

