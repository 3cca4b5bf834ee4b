import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tuplerank.llm import simhash
from tuplerank.llm.components import components


def naive_print(text):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    grams = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    hashes = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def naive_classes(prints):
    """Smallest member of each single-linkage class at distance 3."""
    names = list(range(len(prints)))

    def find(x):
        while names[x] != x:
            x = names[x]
        return x

    for i in range(len(prints)):
        for j in range(i):
            if bin(prints[i] ^ prints[j]).count("1") <= 3:
                a, b = find(i), find(j)
                names[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(prints))]


def test_fingerprints():
    for t in [None, "", " \n", "one", "one TWO", "a b c", "a b a b a b", "É é ü x y z " * 50, "w%d " * 10 + "\x1c q"]:
        assert simhash.fingerprint(t) == naive_print(t)


def test_long_text_in_chunks(monkeypatch):
    text = " ".join(f"w{i % 97}" for i in range(2000))
    whole = simhash.fingerprint(text)
    monkeypatch.setattr(simhash, "CHUNK", 7)
    assert simhash.fingerprint(text) == whole == naive_print(text)


def test_links_complete(spark):
    rng = random.Random(2)
    prints = {0}
    for _ in range(60):
        base = rng.getrandbits(64)
        prints.add(base)
        for d in (1, 2, 3, 4, 3, 3):
            prints.add(base ^ sum(1 << b for b in rng.sample(range(64), d)))
    prints = sorted(prints)
    table = spark.createDataFrame([(int(np.uint64(p).astype(np.int64)),) for p in prints], "fp long")
    got = {frozenset((r["a"] & (2**64 - 1), r["b"] & (2**64 - 1))) for r in simhash.linked(table).collect()}
    want = {frozenset((a, b)) for i, a in enumerate(prints) for b in prints[:i] if bin(a ^ b).count("1") <= 3}
    assert got == want


def test_components_chain(spark):
    n = 300
    edges = [(i, i + 1) for i in range(n) if i % 50 != 49] + [(5, 5), (3, 4), (3, 4)]
    random.Random(1).shuffle(edges)
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    for i in range(n):
        assert got[i] == i // 50 * 50
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def corpus():
    rng = random.Random(4)
    rows = []
    for g in range(12):
        words = [f"w{rng.randint(0, 500)}" for _ in range(rng.randint(1, 300))]
        for _ in range(rng.randint(1, 5)):
            near = list(words)
            if rng.random() < 0.7:
                near[rng.randrange(len(near))] = "edit"
            rows.append((len(rows) + 10, " ".join(near)))
    rows += [(900 - i, "the hot text of a third of all rows here") for i in range(40)]
    return rows + [(1000, None), (1001, ""), (3, "  "), (12, rows[2][1]), (None, "alone here and there"), (1005, "ONE"), (1006, "one")]


def test_brute_force(spark):
    rows = corpus()
    docs = spark.createDataFrame([(*r, 7) for r in rows], "doc_id long, text string, fp int").repartition(3)
    got = sorted(((r["doc_id"], r["fingerprint"] & (2**64 - 1), r["component_id"]) for r in simhash.near_duplicates(docs).collect()), key=str)
    prints = [naive_print(t) for _, t in rows]
    root = naive_classes(prints)
    least = {}
    for (i, _), r in zip(rows, root):
        if i is not None:
            least[r] = min(least.get(r, i), i)
    want = sorted(((i, p, least.get(r)) for (i, _), p, r in zip(rows, prints, root)), key=str)
    assert got == want


def test_empty_table(spark):
    assert simhash.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0


@pytest.mark.parametrize("name", ["documents"])
def test_query(spark, sf, name):
    from tuplerank.llm.queries import op5_simhash

    docs = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf}/{name}.parquet").orderBy("doc_id").collect()]
    prints = [naive_print(t) for _, t in docs]
    root = naive_classes(prints)
    want = sorted((d, f"{p:016x}", docs[r][0]) for (d, _), p, r in zip(docs, prints, root))
    assert sorted(map(tuple, op5_simhash(spark, sf).collect())) == want


def test_long_chain_needs_few_plans(spark, monkeypatch):
    """A chain of 3,000 nodes: every round's plans stay with the driver, so their number must not grow with the diameter."""
    from tuplerank.llm import components as C

    rng = np.random.default_rng(3)
    name = np.sort(rng.choice(1 << 40, 3000, replace=False)).astype(np.int64)
    way = rng.permutation(name)
    edges = spark.createDataFrame([(int(min(x, y)), int(max(x, y))) for x, y in zip(way, way[1:])], "a long, b long")
    rounds, before = [], C._small_star
    monkeypatch.setattr(C, "_small_star", lambda e: rounds.append(1) or before(e))
    got = C.components(edges.coalesce(1)).collect()
    assert {r["node"] for r in got} == {int(x) for x in name} and {r["root"] for r in got} == {int(name[0])}
    assert len(rounds) == 2
    # runs of a few edges leave the rest to the rounds
    monkeypatch.setattr(C, "RUN", 7)
    got = C.components(edges.repartition(5)).collect()
    assert {r["node"] for r in got} == {int(x) for x in name} and {r["root"] for r in got} == {int(name[0])}


def test_exploded_links_are_not_broadcast(spark, tmp_path):
    path = str(tmp_path / "prints")
    spark.range(1000).select(F.xxhash64("id").alias("fp")).write.parquet(path)
    found = simhash.linked(spark.read.parquet(path))  # Spark takes its 68 words a row to be no larger than the file
    assert "BroadcastExchange" not in found._jdf.queryExecution().executedPlan().toString()
