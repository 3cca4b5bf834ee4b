"""Licence scans: sparse TF-IDF cosine to templates, then nearest-ancestor inheritance.

A file's passages are its lines (tags become line ends, comments stay), its blocks of
consecutive lines, the comment it begins with, and the whole text of a licence file. Term
weights are tf * idf with idf = ln((1 + N) / (1 + df)) + 1, df over all files for every
term. A passage takes the template of the highest cosine if that reaches the threshold.

No passage is left out by its wording: a cosine of c needs the passage to have terms with
c * c of a template's squared weight, and a file to have the terms of its passages. Files
and passages that cannot reach the threshold by this bound are never joined; all others are
scored exactly by the sparse join of terms.

Files without a notice inherit from the nearest directory above them that has a licence
file (or a directory page with a notice).
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplerank.llm.common import cut, lookup_join

# Short headers and whole licence texts or notices.
HEADERS = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted under the BSD license.",
    "CC-BY-4.0": "Licensed under CC BY 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0.",
    "CC0-1.0": "This work is dedicated to the public domain under the CC0 1.0 license.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "LGPL-3.0": "This work is licensed under the GNU Lesser General Public License, version 3.",
    "MIT": "Released under the MIT License.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, version 2.0.",
    "Proprietary": "All rights reserved.",
}
TEXTS = {
    "MIT": """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and
associated documentation files (the "Software"), to deal in the Software without restriction, including without
limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software,
and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all copies or substantial portions of the
Software.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE
WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR
COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR
OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""",
    "ISC": """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is
hereby granted, provided that the above copyright notice and this permission notice appear in all copies.
THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL
IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT,
INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN
ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF
THIS SOFTWARE.""",
    "BSD-2-Clause": """Redistribution and use in source and binary forms, with or without modification, are permitted
provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following
disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following
disclaimer in the documentation and/or other materials provided with the distribution.
THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES,
INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE
DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL,
SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR
SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY,
WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF
THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.""",
    "Apache-2.0": """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in
compliance with the License. You may obtain a copy of the License at
http://www.apache.org/licenses/LICENSE-2.0
Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an
"AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific
language governing permissions and limitations under the License.""",
    "GPL-3.0": """This program is free software: you can redistribute it and/or modify it under the terms of the GNU
General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your
option) any later version.
This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied
warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.
You should have received a copy of the GNU General Public License along with this program. If not, see
<https://www.gnu.org/licenses/>.""",
    "LGPL-3.0": """This library is free software; you can redistribute it and/or modify it under the terms of the GNU
Lesser General Public License as published by the Free Software Foundation; either version 3 of the License, or (at your
option) any later version.
This library is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied
warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU Lesser General Public License for more
details.""",
    "MPL-2.0": """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the
MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.""",
    "Unlicense": """This is free and unencumbered software released into the public domain.
Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or
as a compiled binary, for any purpose, commercial or non-commercial, and by any means.""",
}
#: (licence, text) of every template.
TEMPLATES = [*HEADERS.items(), *TEXTS.items()]
LICENCE_FILE = r"(?i)^(licen[cs]e|copying|notice|copyright)([._-].*)?$"
WORD = r"[a-z0-9]+(?:[.-][a-z0-9]+)*"
_TAG = re.compile(r"<(?!!--)[^>]*>")
_COMMENT = re.compile(r"\s*(?:$|#|//|/?\*|--|;|<!--)")


def words(text: Column) -> Column:
    """Lower-cased (A-Z) terms of a text."""
    low = F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.regexp_extract_all(low, F.lit(WORD), F.lit(0))


def path_of(url: Column) -> Column:
    """Path of a URL or file name: no scheme, query or fragment; null stays null."""
    return F.regexp_replace(F.regexp_replace(url, r"^[A-Za-z][A-Za-z0-9+.-]*://", ""), r"[?#].*$", "")


def folder_of(path: Column) -> Column:
    """Everything before the last slash; empty at the top."""
    return F.regexp_extract(path, r"^(.*)/[^/]*$", 1)


def passages_of(text: str, licence_file: bool) -> list[str]:
    """Distinct passages of a text: lines, blocks of several lines, the comment at its head, all of a licence file."""
    lines = _TAG.sub("\n", text).split("\n")
    out, block = dict.fromkeys(x for x in lines if x.strip()), []
    for line in [*lines, ""]:
        if line.strip():
            block.append(line)
        else:
            if len(block) > 1:
                out["\n".join(block)] = None
            block = []
    n = next((i for i, x in enumerate(lines) if not _COMMENT.match(x)), len(lines))
    if any(x.strip() for x in lines[:n]):
        out["\n".join(lines[:n])] = None
    if licence_file:
        out[text] = None
    return list(out)


class Prefilter:
    """Which texts have terms with at least ``threshold`` squared of some template's squared weight."""

    def __init__(self, weights: list[tuple[int, str, float]], threshold: float):
        terms = sorted({t.encode() for _, t, _ in weights})
        self.column = {t: i for i, t in enumerate(terms)}
        self.share = np.zeros((1 + max((n for n, _, _ in weights), default=0), len(terms)))
        for n, term, w in weights:
            self.share[n, self.column[term.encode()]] = w * w
        self.least = threshold * threshold - 1e-6
        self.words = re.compile(WORD.encode()).findall

    def passes(self, text: str) -> bool:
        met = [self.column[w] for w in set(self.words(text.encode("utf-8", "surrogatepass").lower())) if w in self.column]
        return bool(met) and float(self.share[:, met].sum(axis=1).max()) >= self.least


def candidate_passages(weights: list[tuple[int, str, float]], threshold: float, spark) -> callable:
    """Function of (text, path) columns: array of the passages that can reach the threshold."""
    held = spark.sparkContext.broadcast(weights)  # terms of the templates only

    @F.pandas_udf("array<string>")
    def candidates(batches: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        test = Prefilter(held.value, threshold)
        name = re.compile(LICENCE_FILE).match
        for texts, paths in batches:
            out = []
            for t, p in zip(texts, paths):
                found: list[str] = []
                if isinstance(t, str) and test.passes(t):
                    found = [x for x in passages_of(t, isinstance(p, str) and bool(name(p.rsplit("/", 1)[-1]))) if test.passes(x)]
                out.append(found)
            yield pd.Series(out)

    return candidates


def notices(files: DataFrame, threshold: float) -> DataFrame:
    """(row, license, cosine): best template of each row of ``files`` (row, path, t)."""
    spark = files.sparkSession
    n = files.count()
    # tasks count their own files before terms meet, so a term of every file is one row a task
    df = cut(files.select(F.explode(F.array_distinct(words(F.col("t")))).alias("term")).groupBy("term").agg(F.count("*").alias("df")))
    idf = (F.log((1.0 + n) / (1.0 + F.coalesce("df", F.lit(0)))) + 1.0).alias("idf")
    model = spark.createDataFrame([(i, name, t) for i, (name, t) in enumerate(TEMPLATES)], "no int, license string, t string")
    terms = model.select("no", "license", F.explode(words(F.col("t"))).alias("term")).groupBy("no", "license", "term").agg(F.count("*").alias("tf"))
    weights = terms.join(df, "term", "left").select("term", "no", "license", (F.col("tf") * idf).alias("w"))
    norms = weights.groupBy("no").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("tnorm"))
    templates = cut(weights.join(norms, "no").select("term", F.col("no").alias("template"), "license", (F.col("w") / F.col("tnorm")).alias("tw")))
    known = [(r["template"], r["term"], r["tw"]) for r in templates.collect()]  # as many as the templates have terms
    passages = files.select("row", F.posexplode(candidate_passages(known, threshold, spark)(F.col("t"), F.col("path"))).alias("no", "p"))
    tf = cut(
        passages.select("row", "no", F.explode(words(F.col("p"))).alias("term"))
        .groupBy("row", "no", "term").agg(F.count("*").alias("tf"))
    )
    uses = cut(tf.groupBy("term").agg(F.count("*").alias("n")))
    total = uses.agg(F.sum("n")).first()[0] or 0
    used = df.join(uses.select("term"), "term", "left_semi").select("term", idf)
    tf = cut(lookup_join(tf, used, "term", uses, total).withColumn("w", F.col("tf") * F.col("idf")))
    size = tf.groupBy("row", "no").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("pnorm"))
    dots = (
        tf.join(F.broadcast(templates), "term").groupBy("row", "no", "template", "license")
        .agg(F.sum(F.col("w") * F.col("tw")).alias("dot"))
    )
    cosines = dots.join(size, ["row", "no"]).withColumn("cosine", F.round(F.col("dot") / F.col("pnorm"), 9))
    return (
        cosines.where(F.col("cosine") >= threshold).groupBy("row")
        .agg(F.min(F.struct((-F.col("cosine")).alias("m"), "license")).alias("b"))
        .select("row", F.col("b.license").alias("license"), (-F.col("b.m")).alias("cosine"))
    )


def scan(
    files: DataFrame, path: str = "url", text: str = "html", key: str = "page_id", threshold: float = 0.8
) -> DataFrame:
    """(key, license, cosine, origin, inherited_from) for every row of ``files``.

    origin: ``own`` (a notice), ``inherited`` (nearest licensed directory at or above
    the file's own) or ``none``. Null and empty texts have no notice; a null path
    inherits nothing. Ties: the higher cosine, then the template's name. Repeated
    rows (same key, path and text) get equal results; other columns are not read, so they
    cannot clash. Very long texts are read whole, one at a time.
    """
    rows = files.select(
        F.col(key).alias("k"), path_of(F.col(path)).alias("path"), F.col(text).alias("t")
    ).withColumn("row", F.sha2(F.concat_ws("\x00", F.coalesce(F.col("k").cast("string"), F.lit("\x01")), F.coalesce("path", F.lit("\x01")), F.coalesce("t", F.lit("\x01"))), 256))
    own = cut(notices(rows, threshold))
    base = cut(rows.select("k", "path", "row").join(own, "row", "left"))
    name = F.element_at(F.split("path", "/"), -1)
    folders = cut(
        base.where(F.col("license").isNotNull() & F.col("path").isNotNull() & (name.rlike(LICENCE_FILE) | (name == "")))
        .withColumn("folder", folder_of(F.col("path")))
        .groupBy("folder").agg(F.min(F.struct((-F.col("cosine")).alias("m"), "license")).alias("b"))
        .select("folder", F.col("b.license").alias("lic"), (-F.col("b.m")).alias("cos"))
    )
    parts = F.split(folder_of(F.col("path")), "/")
    above = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda n: F.array_join(F.slice(parts, 1, n), "/"))
    climbing = base.where("license is null and path is not null").select("row", F.posexplode(F.array_distinct(above)).alias("depth", "folder")).distinct()
    counts = cut(climbing.groupBy("folder").agg(F.count("*").alias("n")))
    total = counts.agg(F.sum("n")).first()[0] or 0
    nearest = (
        lookup_join(climbing, folders, "folder", counts, total).where("lic is not null")
        .groupBy("row").agg(F.max(F.struct("depth", "folder", "lic", "cos")).alias("a"))
    )
    return base.join(nearest, "row", "left").select(
        F.col("k").alias(key),
        F.coalesce("license", "a.lic").alias("license"),
        F.coalesce("cosine", "a.cos").alias("cosine"),
        F.when(F.col("license").isNotNull(), "own").when(F.col("a").isNotNull(), "inherited").otherwise("none").alias("origin"),
        F.col("a.folder").alias("inherited_from"),
    )
