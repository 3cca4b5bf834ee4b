import re
from collections import Counter

import duckdb

from tuplerank.llm import quality

GOOD = " ".join(f"word{i}" for i in range(60)) + "."
CASES = {
    "null": None, "empty": "", "blank": " \n\t\n", "good": GOOD, "short": "only a few words here.",
    "table": "a | b | c |\n" + GOOD, "noise": "x### y$$$ z%%% w&&&.\n" * 30, "shout": "HELLO!! THERE!! YOU!!\n" * 20,
    "repeat": "one two three four. " * 40, "menu": "Home\nRead more.\n" + GOOD, "boiler": "All rights reserved.\n" + GOOD,
    "dup": GOOD + "\n" + GOOD + "\n" + GOOD, "unicode": "é ü ß\x0b\x1c日本\n" + GOOD, "long": GOOD * 500,
    "mostly bad": "no end\n" * 40 + GOOD, "crlf": GOOD + "\r\n" + GOOD,
    "menus": "S'inscrire.\nZurück:\nLeer más…\nSobre nosotros\n" + GOOD,
    "notices": "Conditions d'utilisation ici.\nAlle Rechte vorbehalten.\nSe aplica la política de privacidad.\n" + GOOD,
}


def naive(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    many = Counter(grams)
    inside = {i + j for i, g in enumerate(grams) if many[g] > 1 for j in range(3)}
    seen, dup = set(), 0
    for line in (text or "").split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), dup, len(inside)


def test_counts():
    for name, text in CASES.items():
        assert quality.judge(text)[:5] == naive(text), name


def test_verdicts():
    kept = {name: quality.judge(t)[8] for name, t in CASES.items()}
    assert kept["good"] and kept["table"] and kept["menu"] and kept["boiler"] and kept["unicode"]
    assert not any(kept[n] for n in ("null", "empty", "blank", "short", "noise", "shout", "repeat", "mostly bad", "dup"))
    assert quality.judge(CASES["table"])[9] == GOOD
    for name in ("menu", "menus", "notices"):
        assert quality.judge(CASES[name])[9] == GOOD, name
    assert quality.judge(None)[9] is None and quality.judge("")[9] == ""


def test_sql_agrees(spark):
    rows = [(i, t, True) for i, t in enumerate(CASES.values())] + [(0, "x", True), (None, GOOD, True)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, kept boolean")
    got = quality.clean(docs).collect()
    con = duckdb.connect()
    con.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR, kept BOOLEAN)")
    con.executemany("INSERT INTO documents VALUES (?, ?, ?)", rows)
    want = con.sql(quality.ORACLE_SQL).fetchall()
    names = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    assert sorted(map(str, (tuple(r[n] for n in names) for r in got))) == sorted(map(str, want))
    assert quality.clean(docs.limit(0)).count() == 0
