import random

import duckdb
import pytest

from tuplerank.llm import line_dedup


def naive(rows, min_docs, min_chars=1, keep_first=False):
    keys = lambda t: [x.strip(" \t\n\x0b\x0c\r").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")) for x in (t or "").split("\n")]
    count, first = {}, {}
    for i, t in rows:
        for k in set(keys(t)):
            if len(k) >= min_chars:
                count[k] = count.get(k, 0) + 1
                if i is not None:
                    first[k] = min(first.get(k, i), i)
    out = []
    for i, t in rows:
        stay, spared = [], set()
        for line, k in zip((t or "").split("\n"), keys(t)):
            if count.get(k, 0) >= min_docs:
                if not (keep_first and first.get(k) == i and k not in spared):
                    continue
                spared.add(k)
            stay.append(line)
        out.append((i, len((t or "").split("\n")), len((t or "").split("\n")) - len(stay), "\n".join(stay)))
    return out


def corpus():
    rng = random.Random(5)
    lines = ["Common line.", " common LINE.\t", "Ünïcode É", "ünïcode É", "", "  ", "rare %d", "other %d", "x" * 4000]
    rows = []
    for i in range(60):
        text = "\n".join(rng.choice(lines).replace("%d", str(rng.randint(0, 40))) for _ in range(rng.randint(1, 9)))
        rows.append((i, text))
    return rows + [(60, None), (61, ""), (5, rows[5][1]), (5, "Common line.\nnew"), (None, "Common line.\nÜnïcode É")]


@pytest.mark.parametrize("keep_first", [False, True])
@pytest.mark.parametrize("limit", [line_dedup.BROADCAST_BYTES, 0])
def test_brute_force(spark, keep_first, limit):
    rows = [r for r in corpus() if not (keep_first and r[0] is None)]
    docs = spark.createDataFrame([(*r, "s", 1, "h") for r in rows], "doc_id long, text string, line_key string, id int, hot string").repartition(5)
    for min_docs in (2, 10):
        done = line_dedup.dedup_lines(docs, min_docs=min_docs, keep_first=keep_first, n_segments=4 if min_docs == 2 else None, broadcast_bytes=limit)
        assert done.columns == ["doc_id", "text", "line_key", "id", "hot", "line_dedup"]
        got = [(r["doc_id"], *r["line_dedup"]) for r in done.collect()]
        assert sorted(got, key=str) == sorted(naive(rows, min_docs, keep_first=keep_first), key=str)


def test_crowded_filters_only_cost(spark):
    rows = corpus()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = [(r["doc_id"], *r["line_dedup"]) for r in line_dedup.dedup_lines(docs, n_segments=1, segment_bits=8).collect()]
    assert sorted(got, key=str) == sorted(naive(rows, 10), key=str)


def test_filter_follows_the_number_of_lines(spark):
    few = spark.range(100).selectExpr("id as doc_id", "concat('l', id % 7) as text")
    many = spark.range(60000).selectExpr("id as doc_id", "concat('l', id, '\\n', 'm', id) as text")
    size = lambda df, most: line_dedup.segments_for(df, "text", 1 << 10, most)
    assert size(few, 1 << 20) == 1
    assert 1000 < size(many, 1 << 20) < 1400  # 120,000 lines of 10 bits
    assert size(many, 1 << 12) == 32  # the bound holds
    held = line_dedup.TwiceFilter(1172, line_dedup.twice_filter(many, "text", 1172, 1 << 10), 1 << 10)
    assert held.passes([b"l%d" % i for i in range(0, 60000, 7)]).mean() < 0.1  # no line repeats


def test_empty_table(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert line_dedup.dedup_lines(docs).count() == 0


def test_sql_agrees(spark):
    rows = corpus()
    con = duckdb.connect()
    con.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR)")
    con.executemany("INSERT INTO documents VALUES (?, ?)", rows)
    import hashlib

    want = [(a, b, c, hashlib.sha256(d.encode()).hexdigest()) for a, b, c, d in naive(rows, 10)]
    assert sorted(con.sql(line_dedup.ORACLE_SQL).fetchall(), key=str) == sorted(want, key=str)
