import numpy as np

import corpus_pipeline as cp
from tuplerank.llm import quality, simhash
from tests.llm.test_line_dedup import naive as naive_lines
from tests.llm.test_packing import check, reference_ids
from tests.llm.test_simhash import naive_classes, naive_print

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert docs.columns == COLUMNS
    rows = [r.asDict() for r in docs.collect()]
    one = cp.quality_rules(spark, docs, sf)
    got = {r["doc_id"]: r.asDict() for r in one.collect()}
    want = {}
    for r in rows:
        out = quality.judge(r["text"])
        if out[8]:
            want[r["doc_id"]] = r | {"text": out[9], "n_chars": len(out[9])}
    assert got == want and one.columns == COLUMNS

    two = cp.language_id(spark, one, sf)
    kept = {r["doc_id"]: r.asDict() for r in two.collect()}
    assert two.columns == COLUMNS and len(kept) >= 0.99 * len(got)
    assert sum(kept[i]["lang"] == got[i]["lang"] for i in kept) >= 0.95 * len(kept)
    assert all(kept[i]["text"] == got[i]["text"] for i in kept)

    three = cp.lines(spark, two, sf)
    clean = {r["doc_id"]: r["text"] for r in three.collect()}
    assert clean == {i: t for i, _, _, t in naive_lines([(i, r["text"]) for i, r in kept.items()], 10)}

    four = cp.near_duplicates(spark, three, sf)
    ids = sorted(clean)
    prints = [naive_print(clean[i]) for i in ids]
    best = {ids[r] for r in naive_classes(prints)}
    last = {r["doc_id"]: r["text"] for r in four.collect()}
    assert set(last) == best and four.columns == COLUMNS

    five = cp.pack(spark, four, sf).collect()
    check(five, 4096)
    want_ids = dict(zip(last, reference_ids(list(last.values()))))
    assert sum(r["length"] for r in five) == sum(len(x) + 1 for x in want_ids.values())


def test_run_is_its_stages(spark, sf):
    assert [n for n, _ in cp.STAGES] == ["quality rules", "language id", "line dedup", "simhash near-dedup", "best-fit packing"]
    got = cp.run(spark, sf).collect()
    assert got and check(got, 4096) > 0


def test_odd_tables(spark, sf):
    good = " ".join(f"word{i}" for i in range(60)) + "."
    rows = [(1, good, "en", 0), (1, good, "en", 0), (2, None, None, 1), (3, "", "en", 2), (None, good + " end.", "en", 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, g int")
    for _, stage in cp.STAGES[:-1]:
        docs = stage(spark, docs, sf)
        assert docs.columns == ["doc_id", "text", "lang", "g"]
    assert sorted((r["doc_id"] for r in docs.collect()), key=str) in ([1], [1, None])
    none = spark.createDataFrame([], "doc_id long, text string, lang string")
    for _, stage in cp.STAGES:
        none = stage(spark, none, sf)
    assert none.count() == 0


def test_near_duplicates_of_repeated_ids(spark, sf):
    a, b = " ".join(f"a{i}" for i in range(60)), " ".join(f"b{i}" for i in range(60))
    c, d = " ".join(f"c{i}" for i in range(60)), " ".join(f"d{i}" for i in range(60))
    rows = [(1, a, "p"), (5, a, "q"), (5, b, "q"), (7, b, "r"), (9, c, "x"), (9, c, "x"), (None, a, "x"), (None, d, "y"), (None, d, "z"), (None, None, "n"), (11, "", "m")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, __rows string")
    got = [(r[0], r[1]) for r in cp.near_duplicates(spark, docs, sf).collect()]
    assert sorted(got, key=str) == sorted([(1, a), (5, b), (9, c), (None, d), (11, "")], key=str)


def test_no_labelled_row_loses_nothing(spark, sf):
    docs = spark.createDataFrame([(1, "some words", None, 1.5), (2, None, None, None)], "doc_id long, text string, lang string, __p double")
    got = cp.language_id(spark, docs, sf)
    assert got.columns == docs.columns and sorted((r[0], r[2], r[3]) for r in got.collect()) == [(1, "und", 1.5), (2, "und", None)]


def test_clashing_names(spark, sf):
    good = " ".join(f"word{i}" for i in range(60)) + "."
    names = "doc_id long, text string, lang string, __q string, __l string, row int, q int, l int, p int, id int, fp int, n int, hot int"
    docs = spark.createDataFrame([(i, good.replace("word", f"w{i}x"), "en", "a", "b", *range(1, 9)) for i in range(12)], names)
    for _, stage in cp.STAGES[:-1]:
        docs = stage(spark, docs, sf)
        assert {tuple(r[3:]) for r in docs.collect()} == {("a", "b", *range(1, 9))}


def test_fingerprint_type():
    assert isinstance(simhash.fingerprint("a b c"), int) and np.uint64(simhash.fingerprint("a b c")) >= 0


def test_language_stage_rejects_what_no_tree_has_learned(spark, sf):
    import base64
    import random

    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    docs = cp.quality_rules(spark, docs, sf).select("doc_id", "text", "lang").persist()
    rng = random.Random(4)
    odd = ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz ", k=n)) for n in (60, 500, 5000)]
    odd += [base64.b64encode(rng.randbytes(400)).decode(), "".join(rng.choices("абвгдежзиклмн ", k=300)), "".join(chr(rng.randint(0x4E00, 0x9FFF)) for _ in range(200))]
    extra = spark.createDataFrame([(10**9 + i, t, None) for i, t in enumerate(odd)], docs.select("doc_id", "text", "lang").schema)
    kept = cp.language_id(spark, docs.unionByName(extra), sf)
    ids = {r["doc_id"] for r in kept.select("doc_id").collect()}
    assert not {i for i in ids if i >= 10**9}
    assert len(ids) == docs.where("text rlike '[A-Za-z]'").select("doc_id").distinct().count()


def test_texts_are_not_broadcast(spark, tmp_path):
    path = str(tmp_path / "docs")
    rows = [(i, "".join(f"w{i * j} " for j in range(90)), "en", "s", 0) for i in range(50)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(path)
    found = cp.near_duplicates(spark, spark.read.parquet(path), "")
    assert "BuildLeft" not in found._jdf.queryExecution().executedPlan().toString()
    assert found.count() == len(found.select("doc_id").distinct().collect()) > 1
