import math
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from tuplerank.llm import langid

DOCS = {
    "en": ["the cat sat on the mat. the dog ran.", "a man and the sea", "there then that this"],
    "de": ["der hund und die katze. straße über", "ein mann und das meer", "über die brücke"],
    "fr": ["le chat est sur le tapis. é", "une femme et la mer", "à côté"],
}
ORDER = 3


def model_of(docs, order=ORDER):
    return langid.build_model({k: langid.count_windows([t.encode() for t in v], order + 1) for k, v in docs.items()}, order)


def naive_bits(texts, text, order=ORDER):
    """PPM with escape method C, no exclusions, straight from its definition."""
    trees = [defaultdict(Counter) for _ in range(order + 1)]
    for t in texts:
        data = bytes([langid.PAD]) * order + t.encode()
        for i in range(order, len(data)):
            for k in range(order + 1):
                trees[k][data[i - k : i]][data[i]] += 1
    data, bits = bytes([langid.PAD]) * order + text.encode(), 0
    unit = langid.UNIT
    for i in range(order, len(data)):
        for k in range(order, -1, -1):
            seen = trees[k].get(data[i - k : i])
            if not seen:
                continue
            total, kinds = sum(seen.values()), len(seen)
            if data[i] in seen:
                bits += int(np.rint((math.log2(total + kinds) - math.log2(seen[data[i]])) * unit))
                break
            bits += int(np.rint((math.log2(total + kinds) - math.log2(kinds)) * unit))
        else:
            bits += 8 * unit
    return bits


@pytest.mark.parametrize("order", [0, 1, 2, 3])
def test_code_lengths_match_definition(order):
    model = model_of(DOCS, order)
    texts = ["the man", "über straße", "zzz ñ", "x", "le chat et la mer the der", "\n\nthe"]
    got = langid.code_lengths(model, [t.encode() for t in texts])
    for i, t in enumerate(texts):
        for j, lang in enumerate(model.langs):
            assert abs(int(got[i, j]) - naive_bits(DOCS[lang], t, order)) <= 2 * len(t.encode()) * (order + 1)


def test_chunks_do_not_matter():
    model = model_of(DOCS)
    text = ("the cat and the sea über " * 400).encode()
    whole = langid.code_lengths(model, [text, b"x", text[:7]])
    assert (whole == langid.code_lengths(model, [text, b"x", text[:7]], chunk=13)).all()


def test_edges():
    model = model_of(DOCS)
    langs, scores = langid.predict(model, [None, "", " ", "123 !?", "the dog", "die straße"])
    assert langs[:4] == ["und"] * 4 and scores[:4] == [0.0] * 4
    assert langs[4:] == ["en", "de"] and all(0 < s <= 1 for s in scores[4:])
    assert langid.predict(None, ["the"]) == (["und"], [0.0])


def test_tables(spark):
    rows = [(1, "the cat", "en", "x"), (1, "the cat", "en", "x"), (None, "der hund", "de", "y"), (3, None, "de", "z"), (4, "le chat", None, "z"), (5, "", "fr", "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, lang_pred string")
    model = langid.train(docs)
    got = langid.identify(docs, model).collect()
    assert len(got) == 6 and {r["lang_pred"] for r in got} <= {"en", "de", "fr", "und"}
    assert langid.train(docs.limit(0)) is None
    assert langid.identify(docs.limit(0), None).count() == 0


def test_held_out_accuracy(spark, sf):
    from tuplerank.llm.queries import op1_language_id

    docs = {r["doc_id"]: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = op1_language_id(spark, sf).collect()
    assert len(got) == len(docs)
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
    test = [r for r in got if r["held_out"]]
    right = sum(r["lang_pred"] == docs[r["doc_id"]]["lang"] for r in test)
    assert right >= 0.95 * len(test)
