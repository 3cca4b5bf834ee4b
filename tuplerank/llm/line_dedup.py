"""Line deduplication with two Bloom filters and exact confirmation.

1. Every partition keeps a pair of Bloom filters over the hashes of its line keys:
   seen once and seen twice (in different documents). Pairs are merged segment by
   segment: twice |= twice' | (once & once'), once |= once'. A key of two or more
   documents always passes the merged "twice" filter.
2. Only keys that pass are shuffled, pre-aggregated, and counted exactly.
3. Keys found in at least ``min_docs`` documents are confirmed; their lines go, or
   all but the first occurrence (smallest document id) when ``keep_first``.

The filters only save shuffling: whatever their load, the counts are exact. They are sized
by a counted estimate of distinct lines, ``BITS_A_KEY`` bits each, up to
``max_filter_bytes``, as the merged filter is broadcast; a table with more lines than that
gets a crowded filter, and so more suspects.
"""

from __future__ import annotations

import zlib
from collections import Counter

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplerank.llm.common import ASCII_SPACE, cut, lookup_join

SEGMENT_BITS = 1 << 17
PROBES = 4
BITS_A_KEY = 10
#: The largest filter that is broadcast: room for some 1e8 distinct lines.
MAX_FILTER_BYTES = 128 << 20
#: Hot keys up to this many bytes in all are broadcast; above, they are joined.
BROADCAST_BYTES = 32 << 20


def line_keys(text: str | None) -> list[bytes]:
    """Keys of all lines of a text (null: one empty line), in order."""
    if text is None:
        return [b""]
    lines = text.encode("utf-8", "surrogatepass").lower().split(b"\n")
    return [x.strip() for x in lines]


def slots(keys, n_segments: int, segment_bits: int = SEGMENT_BITS) -> tuple[np.ndarray, np.ndarray]:
    """Segment of every key and its bit numbers inside the segment."""
    keys = list(keys)
    h = np.fromiter((xxhash.xxh3_64_intdigest(k) for k in keys), np.uint64, len(keys))
    segment = (h % np.uint64(n_segments)).astype(np.int64)
    a, b = h >> np.uint64(20), (h >> np.uint64(37)) | np.uint64(1)
    bits = [((a + np.uint64(i) * b) % np.uint64(segment_bits)).astype(np.int64) for i in range(PROBES)]
    return segment, np.stack(bits, axis=1)


class TwiceFilter:
    """The merged filter of keys that two or more documents may have."""

    def __init__(self, n_segments: int, parts: dict[int, bytes], segment_bits: int = SEGMENT_BITS):
        self.n, self.bits = n_segments, segment_bits
        self.parts = {k: np.frombuffer(zlib.decompress(v), np.uint8) for k, v in parts.items()}

    def passes(self, keys: list[bytes]) -> np.ndarray:
        segment, bits = slots(keys, self.n, self.bits)
        ok = np.zeros(len(keys), dtype=bool)
        order = np.argsort(segment, kind="stable")
        for s, rows in zip(*_groups(segment, order)):
            part = self.parts.get(int(s))
            if part is not None:
                at = bits[rows]
                ok[rows] = ((part[at >> 3] >> (7 - (at & 7))) & 1).all(axis=1)
        return ok


def _groups(values: np.ndarray, order: np.ndarray):
    at = values[order]
    edge = np.flatnonzero(np.r_[True, at[1:] != at[:-1]]) if len(at) else np.empty(0, int)
    return at[edge], np.split(order, edge[1:]) if len(at) else []


def segments_for(docs: DataFrame, text: str, segment_bits: int, max_bytes: int) -> int:
    """Number of segments that gives every distinct line its bits, from an estimate over all rows."""
    lines = docs.select(F.explode(F.split(F.coalesce(F.col(text), F.lit("")), "\n")).alias("l"))
    n = lines.agg(F.approx_count_distinct("l", 0.05)).first()[0]
    return max(1, min(8 * max_bytes // segment_bits, -(-BITS_A_KEY * n // segment_bits)))


def twice_filter(docs: DataFrame, text: str, n_segments: int, segment_bits: int = SEGMENT_BITS) -> dict[int, bytes]:
    """Merged "seen twice" segments; their number bounds what reaches the driver."""

    def build(batches):
        once, twice = {}, {}
        for pdf in batches:
            many = Counter()
            for t in pdf["t"]:
                many.update({k for k in line_keys(t) if k})
            if not many:
                continue
            keys = list(many)
            segment, bits = slots(keys, n_segments, segment_bits)
            double = np.fromiter((many[k] > 1 for k in keys), bool, len(keys))
            for s, rows in zip(*_groups(segment, np.argsort(segment, kind="stable"))):
                new1 = np.zeros(segment_bits, np.uint8)
                new2 = np.zeros(segment_bits, np.uint8)
                new1[bits[rows].ravel()] = 1
                new2[bits[rows[double[rows]]].ravel()] = 1
                new1, new2 = np.packbits(new1), np.packbits(new2)
                s = int(s)
                if s in once:
                    twice[s] |= new2 | (once[s] & new1)
                    once[s] |= new1
                else:
                    once[s], twice[s] = new1, new2
        for s in once:
            yield pd.DataFrame({"s": [s], "a": [zlib.compress(once[s].tobytes(), 1)], "b": [zlib.compress(twice[s].tobytes(), 1)]})

    def merge(batches):
        once, twice = {}, {}
        for pdf in batches:
            for s, a, b in zip(pdf["s"], pdf["a"], pdf["b"]):
                a = np.frombuffer(zlib.decompress(a), np.uint8)
                b = np.frombuffer(zlib.decompress(b), np.uint8)
                if s in once:
                    twice[s] = twice[s] | b | (once[s] & a)
                    once[s] = once[s] | a
                else:
                    once[s], twice[s] = a, b
        for s, b in twice.items():
            if b.any():
                yield pd.DataFrame({"s": [s], "b": [zlib.compress(b.tobytes(), 1)]})

    parts = (
        docs.select(F.col(text).alias("t"))
        .mapInPandas(build, "s int, a binary, b binary")
        .repartition("s")
        .mapInPandas(merge, "s int, b binary")
        .collect()
    )
    return {r["s"]: bytes(r["b"]) for r in parts}


def key_filter(keys: DataFrame, key: str, n_segments: int, segment_bits: int = SEGMENT_BITS) -> dict[int, bytes]:
    """Segments of a filter of the (non-empty) strings of a column, for ``TwiceFilter``."""

    def build(batches):
        parts: dict[int, np.ndarray] = {}
        for pdf in batches:
            segment, bits = slots([k.encode("utf-8", "surrogatepass") for k in pdf["k"]], n_segments, segment_bits)
            for s, rows in zip(*_groups(segment, np.argsort(segment, kind="stable"))):
                new = np.zeros(segment_bits, np.uint8)
                new[bits[rows].ravel()] = 1
                new, s = np.packbits(new), int(s)
                parts[s] = parts[s] | new if s in parts else new
        for s, part in parts.items():
            yield pd.DataFrame({"s": [s], "b": [zlib.compress(part.tobytes(), 1)]})

    def merge(batches):
        parts: dict[int, np.ndarray] = {}
        for pdf in batches:
            for s, b in zip(pdf["s"], pdf["b"]):
                new = np.frombuffer(zlib.decompress(b), np.uint8)
                parts[s] = parts[s] | new if s in parts else new
        for s, part in parts.items():
            yield pd.DataFrame({"s": [s], "b": [zlib.compress(part.tobytes(), 1)]})

    rows = keys.select(F.col(key).alias("k")).mapInPandas(build, "s int, b binary").repartition("s").mapInPandas(merge, "s int, b binary")
    return {r["s"]: bytes(r["b"]) for r in rows.collect()}


def repeated_lines(
    docs: DataFrame,
    text: str = "text",
    key: str = "doc_id",
    min_docs: int = 10,
    min_chars: int = 1,
    n_segments: int | None = None,
    segment_bits: int = SEGMENT_BITS,
    max_filter_bytes: int = MAX_FILTER_BYTES,
) -> DataFrame:
    """Exact table (line_key, n_docs, first_id) of keys in at least ``min_docs`` rows.

    ``n_segments`` defaults to what the number of distinct lines asks for.

    Every row counts as a document, so repeated rows count as often as they occur.
    ``first_id`` is the smallest non-null id. Materialised in the shared folder.
    """
    spark = docs.sparkSession
    n_segments = n_segments or segments_for(docs, text, segment_bits, max_filter_bytes)
    held = spark.sparkContext.broadcast(
        (n_segments, twice_filter(docs, text, n_segments, segment_bits), segment_bits)
    )
    id_type = docs.schema[key].dataType.simpleString()

    def suspects(batches):
        known = TwiceFilter(*held.value)
        for pdf in batches:
            count: Counter = Counter()
            first: dict = {}
            for t, i in zip(pdf["t"], pdf["i"]):
                for k in {k for k in line_keys(t) if k}:
                    count[k] += 1
                    if i is not None and i == i and (k not in first or i < first[k]):
                        first[k] = i
            keys = list(count)
            if not keys:
                continue
            good = [k for k, ok in zip(keys, known.passes(keys)) if ok]
            good = [(k, s) for k in good if len(s := k.decode("utf-8", "surrogatepass")) >= min_chars]
            yield pd.DataFrame({
                "line_key": pd.Series([s for _, s in good], dtype=object),
                "n": pd.Series([count[k] for k, _ in good], dtype="int64"),
                "first_id": pd.Series([first.get(k) for k, _ in good], dtype=object),
            })

    found = (
        docs.select(F.col(text).alias("t"), F.col(key).alias("i"))
        .mapInPandas(suspects, f"line_key string, n long, first_id {id_type}")
        .groupBy("line_key")
        .agg(F.sum("n").alias("n_docs"), F.min("first_id").alias("first_id"))
        .where(F.col("n_docs") >= min_docs)
    )
    return cut(found)


def drop_keys(text: str | None, hot: set[bytes] | dict, first_here: bool = False) -> tuple[int, int, str]:
    """(lines, dropped lines, remaining text) of one document."""
    lines = (text or "").split("\n")
    keys = line_keys(text)
    if not any(k in hot for k in keys):
        return len(lines), 0, text or ""
    stay, spared = [], set()
    for line, k in zip(lines, keys):
        if k in hot:
            if not (first_here and k not in spared):
                continue
            spared.add(k)
        stay.append(line)
    return len(lines), len(lines) - len(stay), "\n".join(stay)


def dedup_lines(
    docs: DataFrame,
    text: str = "text",
    key: str = "doc_id",
    out: str = "line_dedup",
    min_docs: int = 10,
    min_chars: int = 1,
    keep_first: bool = False,
    n_segments: int | None = None,
    segment_bits: int = SEGMENT_BITS,
    max_filter_bytes: int = MAX_FILTER_BYTES,
    broadcast_bytes: int = BROADCAST_BYTES,
) -> DataFrame:
    """``docs`` with a struct column ``out``: n_lines, n_dropped, kept (the text left).

    Null and empty texts are one empty line, which has no key and stays. With
    ``keep_first`` the first line of the document with the smallest id stays;
    otherwise every line of a confirmed key goes. Repeated rows are cleaned
    alike. All other columns pass through unread, whatever their names; one named ``out``
    is replaced.
    """
    spark = docs.sparkSession
    n_segments = n_segments or segments_for(docs, text, segment_bits, max_filter_bytes)
    hot = repeated_lines(docs, text, key, min_docs, min_chars, n_segments, segment_bits)
    size = hot.agg(F.sum(F.octet_length("line_key") + 64)).first()[0] or 0
    kind = "n_lines long, n_dropped long, kept string"
    names = [x.split()[0] for x in kind.split(", ")]
    if size <= broadcast_bytes:
        rows = hot.select("line_key", "first_id").collect()
        held = spark.sparkContext.broadcast({r[0].encode("utf-8", "surrogatepass"): r[1] for r in rows})

        @F.pandas_udf(kind)
        def drop(texts: pd.Series, ids: pd.Series) -> pd.DataFrame:
            table, done = held.value, []
            for t, i in zip(texts, ids):
                t = t if isinstance(t, str) else None
                if keep_first:
                    mine = {k for k in line_keys(t) if k in table and table[k] == i}
                    done.append(_drop_first(t, table, mine))
                else:
                    done.append(drop_keys(t, table))
            return pd.DataFrame(done, columns=names)

        return docs.withColumn(out, drop(F.col(text), F.col(key)))

    # More confirmed keys than may be broadcast: join each document's suspects.
    held_filter = spark.sparkContext.broadcast((n_segments, twice_filter(docs, text, n_segments, segment_bits), segment_bits))

    @F.pandas_udf("array<string>")
    def suspect_keys(texts: pd.Series) -> pd.Series:
        known, found = TwiceFilter(*held_filter.value), []
        for t in texts:
            keys = list({k for k in line_keys(t if isinstance(t, str) else None) if k})
            found.append([k.decode("utf-8", "surrogatepass") for k, ok in zip(keys, known.passes(keys)) if ok] if keys else [])
        return pd.Series(found)

    names_in = docs.columns
    docs = docs.select(F.col(key).alias("i"), F.col(text).alias("t"), F.struct("*").alias("row"))
    pairs = docs.select(F.col("i").alias("id"), F.explode(suspect_keys(F.col("t"))).alias("line_key")).distinct()
    total = hot.agg(F.sum("n_docs")).first()[0] or 0
    hits = lookup_join(
        pairs, hot.select("line_key", "first_id", F.lit(True).alias("hit")), "line_key",
        hot.select("line_key", F.col("n_docs").alias("n")), total,
    ).where(F.col("hit"))
    mine = hits.groupBy("id").agg(
        F.collect_list("line_key").alias("hot"),
        F.collect_list(F.when(F.col("first_id").eqNullSafe(F.col("id")), F.col("line_key"))).alias("first"),
    )

    @F.pandas_udf(kind)
    def drop_joined(texts: pd.Series, hots: pd.Series, firsts: pd.Series) -> pd.DataFrame:
        done = []
        for t, h, f in zip(texts, hots, firsts):
            t = t if isinstance(t, str) else None
            table = {x.encode("utf-8", "surrogatepass") for x in (h if h is not None else [])}
            spare = {x.encode("utf-8", "surrogatepass") for x in (f if f is not None else [])}
            done.append(_drop_first(t, table, spare if keep_first else set()))
        return pd.DataFrame(done, columns=names)

    joined = docs.join(mine, docs["i"].eqNullSafe(mine["id"]), "left")
    kept = [F.col(f"row.`{c}`").alias(c) for c in names_in if c != out]
    return joined.select(*kept, drop_joined(F.col("t"), F.col("hot"), F.col("first")).alias(out))


def _drop_first(text, hot, first_here: set[bytes]) -> tuple[int, int, str]:
    """Drop confirmed lines, but keep one line of each key in ``first_here``."""
    if not first_here:
        return drop_keys(text, hot)
    lines, stay, spared = (text or "").split("\n"), [], set()
    for line, k in zip(lines, line_keys(text)):
        if k in hot:
            if k not in first_here or k in spared:
                continue
            spared.add(k)
        stay.append(line)
    return len(lines), len(lines) - len(stay), "\n".join(stay)


ORACLE_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
l AS (
  SELECT rid, line, pos,
         translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM (SELECT rid, unnest(string_split(text, chr(10))) AS line,
               unnest(range(1, len(string_split(text, chr(10))) + 1)) AS pos FROM d)
), hot AS (
  SELECT k FROM l WHERE k <> '' GROUP BY k HAVING count(DISTINCT rid) >= 10
), m AS (
  SELECT l.rid, count(*) AS n_lines, count(hot.k) AS n_dropped,
         coalesce(string_agg(CASE WHEN hot.k IS NULL THEN l.line END, chr(10) ORDER BY pos), '') AS kept
  FROM l LEFT JOIN hot USING (k) GROUP BY l.rid
)
SELECT d.doc_id, m.n_lines::BIGINT AS n_lines, m.n_dropped::BIGINT AS n_dropped, sha256(m.kept) AS kept_sha256
FROM m JOIN d USING (rid)
"""
