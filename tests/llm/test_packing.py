import zlib
from collections import defaultdict
from functools import cache

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tuplerank.llm import packing
from tuplerank.llm.queries import op6_packing, vocabulary

tokenizers = pytest.importorskip("tokenizers")


@cache
def reference():
    tool = tokenizers.Tokenizer.from_file(vocabulary("word_bpe_49k.json"))
    return tool


def reference_ids(texts):
    tool = reference()
    return [e.ids for e in tool.encode_batch(texts, add_special_tokens=False)]


TEXTS = [
    "", " ", "Hello,  World", "it's WE'LL 'S", "é é Ä ß ΑΣ Σ", "日本語 テスト 🙂", "<|startoftext|> x <|endoftext|>",
    "a b c\x85d \x1cq", "x" * 3000, "1234 56.7%", "same same same", "́lead ​",
]


def test_words_are_independent():
    tool = packing.TokenBytes(vocabulary("word_bpe_49k.json"))
    got = [np.frombuffer(x, "<u4").tolist() for x in tool.encode(TEXTS)]
    assert got == reference_ids(TEXTS)
    assert [np.frombuffer(tool.encode([t])[0], "<u4").tolist() for t in TEXTS] == got
    assert tool.encode([None, ""]) == [b"", b""] and tool.encode([]) == []


def test_added_tokens():
    text = "hello <|endoftext|> world"
    own = tokenizers.Tokenizer.from_file(vocabulary("word_bpe_49k.json"))
    assert np.frombuffer(TOOL.encode([text])[0], "<u4").tolist() == [3306, 49407, 1002]
    own.encode_special_tokens = True
    tool = packing.TokenBytes(vocabulary("word_bpe_49k.json"), special_as_text=True)
    assert np.frombuffer(tool.encode([text])[0], "<u4").tolist() == own.encode(text, add_special_tokens=False).ids


def test_other_vocabularies_are_encoded_whole():
    path = vocabulary("byte_bpe_50k.json")
    own = tokenizers.Tokenizer.from_file(path)
    tool = packing.TokenBytes(path)
    assert not tool.wordwise and TOOL.wordwise
    got = [np.frombuffer(x, "<u4").tolist() for x in tool.encode(TEXTS)]
    assert got == [own.encode(t, add_special_tokens=False).ids for t in TEXTS]


def optimum(sizes, room):
    """Least number of bins by exhaustive search."""
    best = len(sizes)

    def place(i, bins):
        nonlocal best
        if len(bins) >= best:
            return
        if i == len(sizes):
            best = len(bins)
            return
        for b in range(len(bins)):
            if bins[b] + sizes[i] <= room:
                bins[b] += sizes[i]
                place(i + 1, bins)
                bins[b] -= sizes[i]
        place(i + 1, [*bins, sizes[i]])

    place(0, [])
    return best


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet=st.sampled_from(list("abSTrev'’ 0.9,\n\té€\x1c日")), max_size=30))
def test_any_text(text):
    (got,) = TOOL.encode([text])
    assert np.frombuffer(got, "<u4").tolist() == reference_ids([text])[0]


TOOL = packing.TokenBytes(vocabulary("word_bpe_49k.json"))


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(1, 20), min_size=1, max_size=8))
def test_bound_and_packing(sizes):
    sizes = np.array(sizes)
    bins, offsets = packing.best_fit_decreasing(sizes, 20)
    least = optimum(sorted(sizes.tolist(), reverse=True), 20)
    assert packing.lower_bound(sizes, 20) <= least <= bins.max() + 1
    for b in range(bins.max() + 1):
        rows = np.flatnonzero(bins == b)
        at = 0
        for i in rows[np.argsort(offsets[rows])]:
            assert offsets[i] == at
            at += sizes[i]
        assert at <= 20


def test_bound_beats_total_size():
    assert packing.lower_bound(np.array([11] * 6), 20) == 6  # two never fit together
    assert packing.lower_bound(np.array([7] * 6), 20) == 3  # at most two in a bin


def check(rows, room):
    by = defaultdict(list)
    for r in rows:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= room
    return len(by)


def test_exchange_rounds(spark):
    rng = np.random.default_rng(3)
    rows = [(i, int(x)) for i, x in enumerate(rng.integers(1, 101, 600))] + [(0, 60), (0, 60)]
    got = packing.pack(spark.createDataFrame(rows, "k long, length long"), room=100, per_group=40).collect()
    assert sorted((r["k"], r["length"]) for r in got) == sorted(rows)
    used = check(got, 100)
    assert used <= 1.08 * packing.lower_bound(np.array([x for _, x in rows]), 100)


def test_equal_rows_do_not_share_a_group(spark):
    from pyspark.sql import functions as F

    df = spark.range(18000, numPartitions=4).select(F.when(F.col("id") < 9000, 7).otherwise(F.col("id")).alias("k"), F.lit(30).cast("long").alias("length"))
    got = packing.pack(df, room=100, per_group=4000)
    sizes = got.groupBy("group_id").count().collect()
    assert max(r["count"] for r in sizes) < 5000
    assert got.count() == 18000 and check(got.collect(), 100) <= 6010


def test_certificates_and_clashing_names(spark):
    rows = [(i, 60, "a", "b", 1, 2, 3) for i in range(10)] + [(i, 40, "a", "b", 1, 2, 3) for i in range(10)]
    df = spark.createDataFrame(rows, "k long, length int, g string, bin string, fill int, gap int, offset int")
    got = packing.pack(df, room=100)
    assert got.columns == ["k", "length", "g", "bin", "fill", "gap", "sequence_id", "offset", "group_id", "bound_gap"]
    got = got.collect()
    assert check(got, 100) == 10 and {r["bound_gap"] for r in got} == {0} and {r["g"] for r in got} == {"a"}


def test_empty(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    pieces = packing.token_pieces(docs, vocabulary("word_bpe_49k.json"))
    assert packing.pack(pieces).count() == 0


def test_odd_rows(spark):
    rows = [(1, None, 0), (1, None, 0), (2, "", 0), (None, "hello", 1), (3, "w " * 9000, 2)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, length int")
    got = packing.pack(packing.token_pieces(docs, vocabulary("word_bpe_49k.json"))).collect()
    check(got, 4096)
    assert sorted(r["length"] for r in got if r["doc_id"] in (1, 2)) == [1, 1, 1]
    assert [r["length"] for r in sorted((r for r in got if r["doc_id"] == 3), key=lambda r: r["piece"])] == [4096, 4096, 809]


def test_query(spark, sf):
    docs = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = op6_packing(spark, sf).collect()
    used = check(got, 4096)
    total = 0
    ids = dict(zip(docs, reference_ids(list(docs.values()))))
    for r in got:
        part = np.array([*ids[r["doc_id"]], 1], "<u4")[r["start"] : r["start"] + r["length"]]
        assert r["start"] == 4096 * r["piece"] and len(part) == r["length"]
        assert zlib.crc32(part.tobytes()) == r["ids_crc32"]
        total += r["length"]
    assert total == sum(len(x) + 1 for x in ids.values())
    assert used <= -(-total // 4096) * 1.02 + 1
