import hashlib

import numpy as np
import pandas as pd
import pytest

tiktoken = pytest.importorskip("tiktoken")

from tuplerank.llm import bpe
from tuplerank.llm.queries import pretoken_pattern, vocabulary

PATH = vocabulary("byte_bpe_multi_50k.tiktoken")
TEXTS = [
    None, "", " ", "a", "the the the", "Hello,  world!\n\n  x\t y  ", "a\n \nb", "a   b", "it's we'll 'S 12345 ½²",
    "日本語 テキスト ñandú éè  x", "\x1c\x1d a\x85b ​  c", "x" * 5000, "🙂🙂 \U0001f468‍\U0001f469", "ends with blank ",
    "the the the", "word " * 300 + "\nnext\r\nline",
]


@pytest.fixture(scope="module")
def reference():
    return tiktoken.Encoding("own", pat_str=pretoken_pattern(), mergeable_ranks=bpe.read_ranks(PATH), special_tokens={})


def test_merges_match_reference(reference):
    ranks = bpe.read_ranks(PATH)
    for w in [b"a", b" hello", "naïveté".encode(), b"x" * 3000, b"ab" * 500, bytes(range(256)), b"aaaaaaaaaaaa" * 9]:
        assert bpe.merge_word(w, ranks) == reference._core_bpe.encode_single_piece(w)


@pytest.mark.parametrize("parts,chars", [(None, bpe.RUN_CHARS), (1, 50), (7, 1)])
def test_round_trip(spark, reference, parts, chars, monkeypatch):
    monkeypatch.setattr(bpe, "RUN_CHARS", chars)
    rows = [(i, t, "clash", "x") for i, t in enumerate(TEXTS)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, run string, `ki.nd` string").repartition(3)
    coded = bpe.encode(docs, PATH, pretoken_pattern(), parts=parts)
    assert coded.columns == ["doc_id", "text", "run", "ki.nd", "ids"]
    joined = bpe.decode_table(coded, PATH, "doc_id").withColumnRenamed("decoded", "joined")
    got = coded.withColumn("data", bpe.decode_column(PATH)).join(joined, "doc_id").collect()
    assert len(got) == len(TEXTS)
    for r in got:
        text = TEXTS[r["doc_id"]] or ""
        assert r["text"] == TEXTS[r["doc_id"]]
        assert list(r["ids"]) == reference.encode_ordinary(text), repr(text[:40])
        assert bytes(r["data"]) == bytes(r["joined"]) == text.encode()
        assert r["run"] == "clash" and r["ki.nd"] == "x"


def test_other_patterns_are_matched_whole(spark):
    pattern = r"[^b]+b|\s+|\S"  # its matches cross blanks
    ref = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.read_ranks(PATH), special_tokens={})
    rows = [(0, "a c b x b"), (1, "no end here"), (2, "")]
    got = bpe.encode(spark.createDataFrame(rows, "doc_id long, text string"), PATH, pattern).collect()
    assert {r["doc_id"]: list(r["ids"]) for r in got} == {i: ref.encode_ordinary(t) for i, t in rows}


def test_each_word_is_encoded_once(spark, monkeypatch):
    calls = []
    monkeypatch.setattr(bpe, "merge_word", lambda w, ranks: calls.append(w) or [ranks[w[i : i + 1]] for i in range(len(w))])
    blocks = pd.DataFrame({"run": ["a", "b"], "kind": [0, 0], "data": [bpe.squeeze(np.array([3, 2]), b"thean"), bpe.squeeze(np.array([2, 3]), b"anthe")]})
    out = bpe._encode_part(PATH)(blocks)
    assert calls == [b"the", b"an"] and len(out) == 2


def test_blocks_come_back():
    a = np.array([0, 1, 127, 128, 16383, 16384, 2**21 - 1, 2**21, 2**28, 2**32 - 1, 5])
    x, y, z, w = bpe.unsqueeze(bpe.squeeze(a, b"ab", np.array([], np.int64), a[::-1]), "nbnn")
    assert x.tolist() == a.tolist() and bytes(y) == b"ab" and not len(z) and w.tolist() == a.tolist()[::-1]


def test_unknown_ids_decode_to_null(spark):
    coded = spark.createDataFrame([(1, [0, 10**6]), (2, []), (3, None)], "k long, ids array<int>")
    assert {r["k"]: r["decoded"] for r in bpe.decode_table(coded, PATH, "k").collect()} == {1: None, 2: bytearray(), 3: None}


def test_empty_table(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert bpe.encode(docs, PATH, pretoken_pattern()).count() == 0


def test_query_digests(spark, sf, reference):
    from tuplerank.llm.queries import op7_byte_bpe

    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = op7_byte_bpe(spark, sf).collect()
    assert len(got) == len(texts)
    for r in got:
        ids = reference.encode_ordinary(texts[r["doc_id"]])
        assert r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(texts[r["doc_id"]].encode()).hexdigest()
