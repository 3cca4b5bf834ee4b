"""SimHash near-duplicates with a pigeonring candidate filter.

A 64-bit fingerprint is split into four segments on a ring. If two fingerprints
differ in at most 3 bits, some segment starts a chain of which the first l
segments together differ in at most floor(3 l / 4) bits for every l: 0, 1, 2, 3.
The first two conditions make the join key: the start segment must be equal and
the next may differ in one bit, so one side is stored once per start and the other
probes with the 17 words within one bit. The third condition prunes the pairs
that meet, the full Hamming distance confirms.

Equal fingerprints are merged before any pair is formed, so groups of copies cost
one row, and a fingerprint has at most as many links as the ball of radius 3 has
words; links therefore follow the number of different fingerprints.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplerank.llm.common import cut, lookup_join
from tuplerank.llm.components import components

SEED = 42
CHUNK = 1 << 18
_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)
_BYTE = (np.arange(8, dtype=np.int64) * 256)[None, :]


def shingle_hashes(words: list[bytes], size: int):
    """Hashes of the shingles of ``size`` words in bounded chunks."""
    h = xxhash.xxh64_intdigest
    if len(words) <= size:
        if words:
            yield np.array([h(b" ".join(words), SEED)], dtype=np.uint64)
        return
    n = len(words) - size + 1
    for at in range(0, n, CHUNK):
        stop = min(n, at + CHUNK)
        runs = zip(*(words[at + j : stop + j] for j in range(size)))
        yield np.fromiter((h(b" ".join(r), SEED) for r in runs), np.uint64, stop - at)


def fingerprint(text: str | None, size: int = 3) -> int:
    """Unsigned 64-bit fingerprint; 0 for null and for texts without a word."""
    if not text:
        return 0
    count, total = np.zeros((8, 256), np.int64), 0
    for h in shingle_hashes(text.encode("utf-8", "surrogatepass").lower().split(), size):
        cells = h.astype("<u8").view(np.uint8).reshape(-1, 8) + _BYTE
        count += np.bincount(cells.ravel(), minlength=2048).reshape(8, 256)
        total += len(h)
    if not total:
        return 0
    ones = count @ _BITS  # (byte, bit)
    bits = (2 * ones > total).astype(np.uint8)
    return int.from_bytes(np.packbits(bits, axis=1, bitorder="little").ravel().tobytes(), "little")


def fingerprint_column(text: str = "text", size: int = 3) -> Column:
    """Signed long column with the fingerprint's bits."""

    @F.pandas_udf("long")
    def simhash(texts: pd.Series) -> pd.Series:
        words = [fingerprint(t if isinstance(t, str) else None, size) for t in texts]
        return pd.Series(np.array(words, dtype=np.uint64).view(np.int64))

    return simhash(F.col(text))


def to_hex(column: str) -> Column:
    return F.lower(F.lpad(F.hex(F.col(column)), 16, "0"))


def _segment(col: Column, i: int) -> Column:
    return F.shiftrightunsigned(col, 16 * (i % 4)).bitwiseAND(F.lit(0xFFFF))


def _diff(a: str, b: str, i: int) -> Column:
    return F.bit_count(_segment(F.col(a).bitwiseXOR(F.col(b)), i))


def linked(prints: DataFrame) -> DataFrame:
    """Links (a, b), a < b, of distinct fingerprints at most 3 bits apart.

    ``prints`` has one column fp of distinct longs.
    """
    masks = [0] + [1 << j for j in range(16)]
    # a small table makes 72 keys a row: spread it before it grows
    prints = prints.repartition(int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions")), "fp")

    def keyed(variants: bool) -> DataFrame:
        starts = []
        for i in range(4):
            head, follow = _segment(F.col("fp"), i), _segment(F.col("fp"), i + 1)
            words = [m for m in masks] if variants else [0]
            starts += [
                F.struct(
                    F.lit(i).cast("int").alias("start"),
                    F.shiftleft(head, 16).bitwiseOR(follow.bitwiseXOR(F.lit(m))).alias("word"),
                )
                for m in words
            ]
        return prints.select("fp", F.explode(F.array(*starts)).alias("k"))

    stored = keyed(False).select(F.col("fp").alias("a"), "k.start", "k.word")
    probes = keyed(True).select(F.col("fp").alias("b"), "k.start", "k.word")
    third = F.lit(False)
    for i in range(4):
        third = F.when(
            F.col("start") == i, _diff("a", "b", i + 1) + _diff("a", "b", i + 2) <= 2
        ).otherwise(third)
    # neither side may be broadcast: Spark takes an exploded table to be as large as it was before
    return (
        stored.join(probes.hint("merge"), ["start", "word"])
        .where("a < b")
        .where(third)
        .where("bit_count(a ^ b) <= 3")
        .select("a", "b").distinct()
    )


def near_duplicates(
    docs: DataFrame, text: str = "text", key: str = "doc_id", size: int = 3
) -> DataFrame:
    """(key, fingerprint long, component_id, component long) for every row of ``docs``.

    component_id is the smallest non-null id reachable over links, the row's own
    included (null if no row reached has one). ``component`` names the component itself by
    one of its fingerprints, as ids may repeat. Null and empty texts have fingerprint 0
    and link like any other. Repeated rows all appear. Only two columns are read, so
    others cannot clash.
    """
    rows = cut(docs.select(F.col(key).alias("i"), fingerprint_column(text, size).alias("fp")))
    groups = cut(rows.groupBy("fp").agg(F.count("*").alias("n"), F.min("i").alias("least")))
    total = groups.agg(F.sum("n")).first()[0] or 0
    roots = components(linked(groups.select("fp")))
    named = cut(
        groups.join(roots.withColumnRenamed("node", "fp"), "fp", "left")
        .withColumn("root", F.coalesce("root", "fp"))
    )
    label = named.groupBy("root").agg(F.min("least").alias("component_id"))
    sizes = named.groupBy("root").agg(F.count("*").alias("n"))
    members = lookup_join(
        named.select("fp", "root"), label, "root", sizes, named.count()
    ).select("fp", "component_id", "root")
    out = lookup_join(rows, cut(members), "fp", groups.select("fp", "n"), total)
    return out.select(F.col("i").alias(key), F.col("fp").alias("fingerprint"), "component_id", F.col("root").alias("component"))
