import random

import pytest

tokenizers = pytest.importorskip("tokenizers")
from tokenizers import Tokenizer, models, pre_tokenizers

from tuplerank.llm import token_count
from tuplerank.llm.queries import vocabulary

PIECES = token_count.read_pieces(vocabulary("piece_bpe_32k.model"))


def reference(pieces):
    tool = Tokenizer(models.Unigram(pieces, unk_id=0, byte_fallback=True))
    tool.pre_tokenizer = pre_tokenizers.Metaspace()
    return lambda t: len(tool.encode(t, add_special_tokens=False).ids)


TEXTS = ["", " ", "  a  b ", "hello world", "Straße naïve 日本語 🙂", "a▁b", "<s> <unk> <0x0A>", "line\nnext\tline", "aaaaaaaaaaaaaaaaaaaa", "ÿþ́x"]


def test_matches_reference_tokenizer():
    count, want = token_count.Counter(PIECES), reference(PIECES)
    for t in TEXTS:
        assert count.text(t) == want(t), t


def test_ties_match_reference():
    letters = "ab"
    bytes_ = [(f"<0x{i:02X}>", -50.0) for i in range(256)]
    pieces = [("<unk>", -100.0), *bytes_, ("▁", -2.0), ("a", -2.0), ("b", -2.0), ("ab", -4.0), ("ba", -4.0), ("aba", -6.0), ("▁a", -4.0), ("bab", -5.0)]
    count, want, rng = token_count.Counter(pieces), reference(pieces), random.Random(1)
    for _ in range(300):
        t = "".join(rng.choice(letters + " c") for _ in range(rng.randint(1, 14)))
        assert count.text(t) == want(t), t


def test_documents(spark, sf):
    from tuplerank.llm.queries import op2_token_counts

    want = reference(PIECES)
    docs = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = op2_token_counts(spark, sf).collect()
    assert len(got) == len(docs)
    for r in got:
        assert r["n_tokens"] == want(docs[r["doc_id"]])


def test_odd_rows(spark):
    rows = [(1, None, 5), (1, None, 5), (None, "a b", 5), (2, "", 5)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_tokens int")
    got = token_count.count_tokens(docs, vocabulary("piece_bpe_32k.model")).collect()
    assert sorted(r["n_tokens"] for r in got) == [0, 0, 0, 2]
    assert token_count.count_tokens(docs.limit(0), vocabulary("piece_bpe_32k.model")).count() == 0
