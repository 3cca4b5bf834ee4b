import math
import re
from collections import Counter

import pytest

from tuplerank.llm import license_scan as ls

MIT, GPL = ls.HEADERS["MIT"], ls.HEADERS["GPL-3.0"]
CODE = "".join(f" * {x}\n" for x in ls.TEXTS["Apache-2.0"].split("\n"))
FILES = [
    (1, "https://h.org/proj/LICENSE", GPL), (2, "https://h.org/proj/src/a.c", "int main;"), (3, "https://h.org/proj/src/deep/b.c?x=1", None),
    (4, "https://h.org/proj/src/deep/COPYING.txt", "<p>" + MIT + "</p>"), (5, "https://h.org/proj/src/deep/er/c.c", ""),
    (6, "https://h.org/other/d.c", "text"), (7, "https://h.org/other/e.c", "// Licensed under CC BY-NC 4.0.\nx"), (8, None, "nothing"),
    (9, "file", "All rights reserved."), (None, "https://h.org/proj/f.c", "some license mention without any template"),
    (2, "https://h.org/proj/src/a.c", "int main;"), (11, "https://h.org/proj2/x.c", "the license of licenses is a license to licence"),
    (12, "https://h.org/full/LICENSE", "Copyright (c) 2020 Somebody\n\n" + ls.TEXTS["MIT"]), (13, "https://h.org/full/src/z.c", "code"),
    (14, "https://h.org/head/k.c", f"/*\n * Copyright 2021 Somebody\n *\n{CODE} */\nint x;\n" + "int y; /* more */\n" * 30),
    (15, "https://h.org/head/k.html", f"<!-- {ls.TEXTS['MPL-2.0']} -->\n<p>body</p>"), (16, "https://h.org/isc/copying", ls.TEXTS["ISC"].upper()),
    (17, "https://h.org/long/a.txt", "word of the software " * 50_000 + "\n" + MIT),
]


def split_words(t):
    return re.findall(ls.WORD, re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def naive_passages(text, path):
    """All lines, blocks, the head, and the whole of a licence file."""
    plain = re.sub("<(?!!--)[^>]*>", "\n", text or "")
    lines = plain.split("\n")
    out = [x for x in lines if x.strip()] + [x for x in re.split(r"\n\s*\n", plain) if x.strip()]
    head = []
    for x in lines:
        if x.strip() and not re.match(r"\s*(#|//|/\*|\*|--|;|<!--)", x):
            break
        head.append(x)
    out.append("\n".join(head))
    if path is not None and re.match(ls.LICENCE_FILE, re.sub(r"[?#].*$", "", path).split("/")[-1]):
        out.append(text or "")
    return out


def naive_own(rows):
    """Best template of each row by the cosines of all its passages, computed with dictionaries."""
    df = Counter(w for _, _, t in rows for w in set(split_words(t)))
    vec = lambda t: {w: c * (math.log((1 + len(rows)) / (1 + df[w])) + 1) for w, c in Counter(split_words(t)).items()}
    size = lambda v: math.sqrt(sum(x * x for x in v.values()))
    models = [(name, vec(body), size(vec(body))) for name, body in ls.TEMPLATES]
    out = []
    for _, path, t in rows:
        found = []
        for p in naive_passages(t, path):
            v = vec(p)
            for name, u, n in models if v else []:
                found.append((-round(sum(x * u.get(w, 0) for w, x in v.items()) / (size(v) * n), 9), name))
        best = min(found, default=(0, None))
        out.append((best[1], -best[0]) if best[0] <= -0.8 else (None, None))
    return out


def naive_scan(rows):
    """(license, cosine, origin, inherited_from) of each row."""
    own = naive_own(rows)
    clean = lambda p: None if p is None else re.sub(r"[?#].*$", "", re.sub(r"^[A-Za-z][A-Za-z0-9+.-]*://", "", p))
    paths = [clean(p) for _, p, _ in rows]
    folders = {}
    for p, (name, cos) in zip(paths, own):
        if p is not None and name and (p.split("/")[-1] == "" or re.match(ls.LICENCE_FILE, p.split("/")[-1])):
            at = p.rpartition("/")[0]
            folders[at] = min(folders.get(at, (0, "")), (-cos, name))
    out = []
    for p, (name, cos) in zip(paths, own):
        if name:
            out.append((name, cos, "own", None))
            continue
        at = None if p is None else p.rpartition("/")[0]
        while at is not None and at not in folders:
            at = at.rpartition("/")[0] if "/" in at else None
        out.append((None, None, "none", None) if at is None else (folders[at][1], -folders[at][0], "inherited", at))
    return out


def agree(got, rows):
    assert len(got) == len(rows)
    by = {(r["page_id"]): r for r in got}
    for f, (name, cos, origin, source) in zip(rows, naive_scan(rows)):
        r = by[f[0]]
        assert (r["license"], r["origin"], r["inherited_from"]) == (name, origin, source), f[:2]
        assert cos is None or abs(r["cosine"] - cos) < 1e-6
    return by


def test_scan(spark):
    files = spark.createDataFrame([(*r, "x", 1) for r in FILES], "page_id long, url string, html string, license string, row int")
    by = agree(ls.scan(files).collect(), FILES)
    assert (by[2]["license"], by[2]["origin"], by[2]["inherited_from"]) == ("GPL-3.0", "inherited", "h.org/proj")
    assert by[3]["license"] == "MIT" and by[5]["license"] == "MIT" and by[5]["inherited_from"] == "h.org/proj/src/deep"
    assert by[None]["license"] == "GPL-3.0"
    assert by[6]["origin"] == by[8]["origin"] == by[11]["origin"] == "none"
    assert by[9]["license"] == "Proprietary" and by[7]["license"] == "CC-BY-NC-4.0"
    # whole licence texts and headers of several lines, which name no licence in any one line
    assert by[12]["license"] == "MIT" and by[12]["origin"] == "own" and by[13]["license"] == "MIT" and by[13]["origin"] == "inherited"
    assert by[14]["license"] == "Apache-2.0" and by[15]["license"] == "MPL-2.0" and by[16]["license"] == "ISC" and by[17]["license"] == "MIT"


def test_empty(spark):
    assert ls.scan(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


@pytest.mark.parametrize("name", ["sf0.001", "sf0.01"])
def test_pages(spark, name):
    from tuplerank.llm.queries import op10_license_scan

    folder = f"/root/testdata/{name}"
    pages = spark.read.parquet(f"{folder}/pages.parquet").orderBy("page_id").collect()
    by = agree(op10_license_scan(spark, folder).collect(), [(p["page_id"], p["url"], p["html"]) for p in pages])
    assert any(r["origin"] == "own" for r in by.values())


def test_frequencies_of_all_terms(spark):
    """Words that every file has weigh little, however many files there are."""
    texts = ["Article body released under the MIT License.", "This article is licensed under CC BY-NC 4.0.\nbody"]
    texts += [f"article body this is text {i}" for i in range(400)] + ["Article body"] * 3 + [None, ""]
    rows = [(i, f"https://h.org/d{i}/a.html", t) for i, t in enumerate(texts)]
    by = agree(ls.scan(spark.createDataFrame(rows, "page_id long, url string, html string")).collect(), rows)
    assert by[0]["license"] == "MIT" and by[1]["license"] == "CC-BY-NC-4.0"
