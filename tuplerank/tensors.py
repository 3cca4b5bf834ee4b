"""Tensors over the given tables: every builder returns distinct tuples i1..iN."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplerank.operators.ranking import rank_mode
from tuplerank.sources.tables import load
from tuplerank.space import TensorSpace, tuple_columns


def month_index(date: str) -> Column:
    return ((F.year(date) - 1995) * 12 + F.month(date) - 1).cast("long")


def brand_number(brand: str = "p_brand") -> Column:
    return F.substring(brand, 7, 10).cast("long")


def weekly_slot(ts: str, minutes: int = 30) -> Column:
    """Recurring slot of the week: 336 half hours, or 10080 / minutes slots."""
    at = (F.dayofweek(ts) - 1) * 1440 + F.hour(ts) * 60 + F.minute(ts)
    return F.floor(at / F.lit(minutes)).cast("long")


def _distinct(df: DataFrame, *cols: Column) -> DataFrame:
    return df.select(*[c.cast("long").alias(n) for c, n in zip(cols, tuple_columns(len(cols)))]).dropna().distinct()


def _sales(spark: SparkSession, d: str, parts: bool = False, customers: bool = False) -> DataFrame:
    lines = load(spark, d, "lineitem", ["l_orderkey", "l_partkey"])
    out = load(spark, d, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority"]).join(
        lines, F.col("o_orderkey") == F.col("l_orderkey")
    )
    if parts:
        out = out.join(load(spark, d, "part", ["p_partkey", "p_brand"]), F.col("l_partkey") == F.col("p_partkey"))
    if customers:
        out = out.join(load(spark, d, "customer", ["c_custkey", "c_nationkey"]), F.col("o_custkey") == F.col("c_custkey"))
    return out


def t_cpm(spark: SparkSession, d: str) -> DataFrame:
    """customer x part x order month."""
    return _distinct(_sales(spark, d), F.col("o_custkey"), F.col("l_partkey"), month_index("o_orderdate"))


def t_spm(spark: SparkSession, d: str) -> DataFrame:
    """supplier x part x ship month."""
    rows = load(spark, d, "lineitem", ["l_suppkey", "l_partkey", "l_shipdate"])
    return _distinct(rows, F.col("l_suppkey"), F.col("l_partkey"), month_index("l_shipdate"))


def t_cbm(spark: SparkSession, d: str) -> DataFrame:
    """customer x brand x order month."""
    return _distinct(_sales(spark, d, parts=True), F.col("o_custkey"), brand_number(), month_index("o_orderdate"))


def t_nbm(spark: SparkSession, d: str) -> DataFrame:
    """nation x brand x order month."""
    rows = _sales(spark, d, parts=True, customers=True)
    return _distinct(rows, F.col("c_nationkey"), brand_number(), month_index("o_orderdate"))


def t_uts(spark: SparkSession, d: str, minutes: int = 30) -> DataFrame:
    """user x event type x weekly slot; event types are numbered by name."""
    rows = load(spark, d, "events", ["user_id", "event_type", "ts"])
    return _distinct(rows, F.col("user_id"), event_code(), weekly_slot("ts", minutes))


# Event types by name.
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


def event_code(col: str = "event_type") -> Column:
    return (F.array_position(F.array(*[F.lit(e) for e in EVENT_TYPES]), F.col(col)) - 1).cast("long")


def t2(spark: SparkSession, d: str) -> DataFrame:
    """customer x part."""
    return _distinct(_sales(spark, d), F.col("o_custkey"), F.col("l_partkey"))


def t4(spark: SparkSession, d: str) -> DataFrame:
    """nation x brand x order priority x order month."""
    rows = _sales(spark, d, parts=True, customers=True)
    return _distinct(rows, F.col("c_nationkey"), brand_number(), F.substring("o_orderpriority", 1, 1), month_index("o_orderdate"))


def _tokens(text: str) -> Column:
    return F.explode(F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit("[a-z]+"), F.lit(0))))


def t_slw(spark: SparkSession, d: str) -> DataFrame:
    """(source, lang, token) as strings, distinct."""
    rows = load(spark, d, "documents", ["source", "lang", "text"])
    return rows.select("source", "lang", _tokens("text").alias("token")).distinct()


def t_rtw(spark: SparkSession, d: str) -> DataFrame:
    """(role, turn, token), distinct."""
    rows = load(spark, d, "conversations", ["role", "turn", "text"])
    return rows.select("role", "turn", _tokens("text").alias("token")).distinct()


def host_tokens(spark: SparkSession, d: str) -> DataFrame:
    """(host, token) of the title of each page, distinct."""
    title = F.regexp_extract("html", "<title>(.*?)</title>", 1)
    rows = load(spark, d, "pages", ["url", "html"]).select(F.expr("parse_url(url, 'HOST')").alias("host"), title.alias("t"))
    return rows.select("host", _tokens("t").alias("token")).distinct()


def baskets(spark: SparkSession, d: str) -> DataFrame:
    """Hyperedges: (edge, node) = distinct (order, part name number)."""
    rows = load(spark, d, "lineitem", ["l_orderkey", "l_partkey"]).join(
        load(spark, d, "part", ["p_partkey", "p_name"]), F.col("l_partkey") == F.col("p_partkey")
    )
    names = rows.select("l_orderkey", "p_name").distinct()
    codes = name_codes(spark, d)
    return names.join(codes, "p_name").select(F.col("l_orderkey").alias("edge"), "node")


def part_baskets(spark: SparkSession, d: str) -> DataFrame:
    """Hyperedges over parts themselves: (edge, node) = distinct (order, part)."""
    rows = load(spark, d, "lineitem", ["l_orderkey", "l_partkey"])
    return rows.select(F.col("l_orderkey").alias("edge"), F.col("l_partkey").alias("node")).dropna().distinct()


def name_codes(spark: SparkSession, d: str) -> DataFrame:
    """(p_name, node): names numbered in order from 0, by range partitions."""
    names = load(spark, d, "part", ["p_name"]).distinct().select(F.col("p_name").alias("idx"), F.lit(0.0).alias("g"))
    return rank_mode(names).select(F.col("idx").alias("p_name"), (F.col("rank") - 1).alias("node"))


def space_of(observed: DataFrame, names: list[str] | None = None, distinct: bool = False) -> TensorSpace:
    """Modes are the entities that occur. ``distinct``: so are the tuples, none is null."""
    cols = [c for c in observed.columns if c.startswith("i")]
    modes = [observed.select(F.col(c).alias("idx")).distinct() for c in cols]
    return TensorSpace(modes, observed, names=names or cols, distinct=distinct)


BUILDERS = {"T_cpm": t_cpm, "T_spm": t_spm, "T_cbm": t_cbm, "T_nbm": t_nbm, "T_uts": t_uts, "T2": t2, "T4": t4}
