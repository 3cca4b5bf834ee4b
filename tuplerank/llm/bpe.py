"""Byte-level BPE by a global shuffle of distinct words.

One path, whatever the size of the table:

1. Tasks explode their texts into pre-tokens with positions, a run of about
   ``RUN_CHARS`` characters at a time. A run keeps its distinct words once, numbered by
   how often it has them, and each text as the numbers in order of position. Words are
   dealt to ``parts`` parts by a hash; what leaves the run is one packed block of words for
   each part, and one packed block of positions.
2. A part meets the blocks of all runs, so every distinct word is in one part only and is
   encoded once. It answers each block with the ids of its words.
3. The ids are joined back to their run by its name, each position takes the ids of its
   word, and texts are cut out again. Decoding joins ids to the token-byte table.

Nothing is broadcast but the vocabulary, and no word is hot: a run sends a word once, so a
part's rows are one block a run. All shuffled blocks are compressed.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import uuid

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import regex
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from tuplerank.llm.common import blank_pieces, cut, split_words, take_runs

#: Characters of a run; a longer text is a run of its own.
RUN_CHARS = 1 << 24
#: Level of compression of the blocks.
LEVEL = 9
#: Patterns of which no match crosses a blank that is followed by another character than white space.
BLANK_LED = (
    r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+",
    r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+",
)


def read_ranks(path: str) -> dict[bytes, int]:
    """Token bytes to rank, from a file of base64 token and rank per line."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f) if a}


def merge_word(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one pre-token: the adjacent pair of least rank merges first, leftmost on ties.

    A heap of candidate pairs keeps very long words at n log n.
    """
    if not word:
        return []
    if word in ranks:
        return [ranks[word]]
    n = len(word)
    if n <= 48:
        parts = [word[i : i + 1] for i in range(n)]
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                r = ranks.get(parts[i] + parts[i + 1])
                if r is not None and (best is None or r < best):
                    best, at = r, i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [ranks[p] for p in parts]
    end = list(range(1, n + 1))  # piece at i covers word[i:end[i]]
    prev = list(range(-1, n - 1))
    alive = [True] * n
    heap: list[tuple[int, int, int, int]] = []

    def offer(i: int) -> None:
        j = end[i]
        if j < n:
            r = ranks.get(word[i : end[j]])
            if r is not None:
                heapq.heappush(heap, (r, i, j, end[j]))

    for i in range(n - 1):
        offer(i)
    while heap:
        _, i, j, stop = heapq.heappop(heap)
        if not alive[i] or end[i] != j or not alive[j] or end[j] != stop:
            continue
        end[i] = stop
        alive[j] = False
        if stop < n:
            prev[stop] = i
        if prev[i] >= 0:
            offer(prev[i])
        offer(i)
    return [ranks[word[i : end[i]]] for i in range(n) if alive[i]]


_RANKS: dict[str, dict[bytes, int]] = {}


def _ranks(path: str) -> dict[bytes, int]:
    if path not in _RANKS:
        _RANKS[path] = read_ranks(path)
    return _RANKS[path]


class PreTokens:
    """Pre-tokens of texts, found once for each distinct blank-separated piece.

    With a pattern of ``BLANK_LED`` a text may be cut before every blank that is followed by
    a character other than white space. Texts with a blank before white space or at their
    end are matched whole, and so is every text under any other pattern.
    """

    def __init__(self, pattern: str):
        self.find = regex.compile(pattern).findall if not regex.compile(pattern).groups else None
        if self.find is None:
            found = regex.compile(pattern).finditer
            self.find = lambda text: [m.group() for m in found(text)]
        self.whole = regex.compile(r" (?:\s|$)").search if pattern in BLANK_LED else bool

    def parted(self, texts: list[str | None]) -> tuple[list[str | None], dict[int, str]]:
        """The texts to be cut, with None in place of those (by number) to be matched whole."""
        rest = {i: t for i, t in enumerate(texts) if t and self.whole(t)}
        return [None if i in rest else t for i, t in enumerate(texts)] if rest else texts, rest


def inner_and_first(n: int, index: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which of n pieces occur after a blank, and the number of each text's first piece."""
    later = np.ones(len(index), bool)
    later[offsets[:-1]] = False
    inner = np.zeros(n, bool)
    inner[index[later]] = True
    return inner, index[offsets[:-1]]


def _words_a_piece(run: list[str]) -> np.ndarray:
    """Number of words of each piece: the first word of every piece, and no other, begins with a blank."""
    starts = np.flatnonzero(np.fromiter((w[0] == " " for w in run), bool, len(run)))
    return np.diff(np.append(starts, len(run)))


def number_words(texts: list[str | None], tool: PreTokens) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """(distinct words, word number of every position of all texts, positions of each text).

    Numbers fall with frequency; null and empty texts have no position.
    """
    cut_up, whole = tool.parted(texts)
    unique, index, offsets = blank_pieces(cut_up)
    inner, first = inner_and_first(len(unique), index, offsets)
    # strings: inner pieces after a blank, then first pieces, then whole texts
    run = tool.find("".join([" " + p for p in unique.filter(pa.array(inner)).to_pylist()]))
    lone = [tool.find(s) for s in [*unique.take(pa.array(first)).to_pylist(), *whole.values()]]
    counts = np.concatenate([_words_a_piece(run), np.fromiter(map(len, lone), np.int64, len(lone))])
    words = pa.array(run + [w for ws in lone for w in ws], pa.string()).dictionary_encode()
    n = int(inner.sum())
    assert n + len(lone) == len(counts)
    index = (np.cumsum(inner) - 1)[index]
    index[offsets[:-1]] = n + np.arange(len(first))
    index[offsets[list(whole)]] = n + len(first) + np.arange(len(whole))
    codes = words.indices.to_numpy().astype(np.int32)
    at, stop = take_runs(codes, np.cumsum(counts) - counts, counts, index)
    often = np.bincount(at, minlength=len(words.dictionary))
    order = np.argsort(-often, kind="stable")
    order = order[: int((often > 0).sum())]
    number = np.zeros(len(often), np.int32)
    number[order] = np.arange(len(order), dtype=np.int32)
    edge = np.concatenate([[0], stop])[offsets]
    return words.dictionary.take(pa.array(order)), number[at], np.diff(edge)


def to_varint(a: np.ndarray) -> bytes:
    """Unsigned 32-bit numbers, seven bits a byte, low ones first; the last byte of each is below 128."""
    a = a.astype(np.int64)
    n = 1 + sum((a >= 1 << 7 * j).astype(np.int64) for j in range(1, 5))
    end = np.cumsum(n)
    start, out = end - n, np.zeros(int(end[-1]) if len(end) else 0, np.uint8)
    for j in range(5):
        rows = np.flatnonzero(n > j)
        out[start[rows] + j] = ((a[rows] >> 7 * j) & 127) | np.where(n[rows] > j + 1, 128, 0)
    return out.tobytes()


def from_varint(data) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8)
    end = np.flatnonzero(raw < 128)
    start = np.concatenate([[0], end + 1])[:-1].astype(np.int64)
    n, out = end - start + 1, raw[start].astype(np.int64) & 127
    for j in range(1, 5):
        rows = np.flatnonzero(n > j)
        out[rows] |= (raw[start[rows] + j].astype(np.int64) & 127) << 7 * j
    return out


def squeeze(*arrays: np.ndarray | bytes) -> bytes:
    """Arrays of unsigned numbers and bytes in one compressed block."""
    parts = []
    for a in arrays:
        a = to_varint(a) if isinstance(a, np.ndarray) else a
        parts += [len(a).to_bytes(8, "little"), a]
    return zstandard.ZstdCompressor(level=LEVEL).compress(b"".join(parts))


def unsqueeze(block: bytes, kinds: str) -> list:
    """What ``squeeze`` was given: ``n`` for numbers, ``b`` for bytes."""
    data, at, out = memoryview(zstandard.ZstdDecompressor().decompress(block)), 0, []
    for kind in kinds:
        size = int.from_bytes(data[at : at + 8], "little")
        part = data[at + 8 : at + 8 + size]
        at += 8 + size
        out.append(from_varint(part) if kind == "n" else part)
    return out


def _run_rows(table: pa.Table, tool: PreTokens, parts: int) -> pa.RecordBatch:
    """Blocks of one run: words by part (kind: the part), positions (-1), rows in order (-2)."""
    name = uuid.uuid4().hex
    words, at, sizes = number_words(table.column("t").to_pylist(), tool)
    words = words.cast(pa.binary())
    part = np.fromiter((xxhash.xxh3_64_intdigest(w) % parts for w in words.to_pylist()), np.int64, len(words))
    order = np.argsort(part, kind="stable")
    words, used = words.take(pa.array(order)), np.unique(part)
    edge = np.append(np.searchsorted(part[order], used), len(order))
    start = np.frombuffer(words.buffers()[1], "<i4", len(words) + 1, 4 * words.offset) if len(words) else np.zeros(1, "<i4")
    text = words.buffers()[2].to_pybytes() if len(words) and words.buffers()[2] else b""
    blocks = [squeeze(np.diff(start[a : b + 1]), text[start[a] : start[b]]) for a, b in zip(edge, edge[1:])]
    n, rows = len(blocks) + 1, len(table)
    payload = table.drop_columns(["t"])
    columns = [
        pa.array([name] * (n + rows), pa.string()),
        pa.array([*used.tolist(), -1, *[-2] * rows], pa.int32()),
        pa.array([0] * n + list(range(rows)), pa.int64()),
        pa.array([*blocks, squeeze(part, at, sizes), *[None] * rows], pa.binary()),
    ]
    for c in payload.columns:
        columns.append(pa.concat_arrays([pa.nulls(n, c.type), *c.chunks]))
    return pa.RecordBatch.from_arrays(columns, ["run", "kind", "ord", "data", *payload.column_names])


def _blocks(rows: DataFrame, pattern: str, parts: int) -> DataFrame:
    """(run, kind, ord, data, payload columns) of ``rows`` (t, payload columns)."""

    def explode(batches):
        tool, held, chars = PreTokens(pattern), [], 0
        for batch in batches:
            held.append(batch)
            chars += pc.sum(pc.utf8_length(batch.column("t"))).as_py() or 0
            if chars >= RUN_CHARS:
                yield _run_rows(pa.Table.from_batches(held), tool, parts)
                held, chars = [], 0
        if any(map(len, held)):
            yield _run_rows(pa.Table.from_batches(held), tool, parts)

    payload = [StructField(f.name, f.dataType, True) for f in rows.schema if f.name != "t"]
    head = StructType.fromDDL("run string, kind int, ord long, data binary")
    return rows.mapInArrow(explode, StructType([*head.fields, *payload]))


def _encode_part(path: str):
    """Function of one part's blocks: every distinct word meets the merges once."""

    def encode_blocks(pdf: pd.DataFrame) -> pd.DataFrame:
        ranks, known, out = _ranks(path), {}, []
        for block in pdf["data"]:
            size, text = unsqueeze(block, "nb")
            edge = np.concatenate([[0], np.cumsum(size)]).tolist()
            found = []
            for a, b in zip(edge, edge[1:]):
                w = bytes(text[a:b])
                ids = known.get(w)
                if ids is None:
                    ids = known[w] = _pack(merge_word(w, ranks))
                found.append(ids)
            length = np.fromiter(map(len, found), np.int64, len(found)) // 4
            out.append(squeeze(length, np.frombuffer(b"".join(found), "<u4")))
        return pd.DataFrame({"run": pdf["run"], "kind": pdf["kind"], "ord": 0, "data": out})

    return encode_blocks


def _assemble(path: str, finish, value: pa.DataType):
    """Function of one run's rows: ids of words to positions, positions to texts."""

    def assemble(table: pa.Table) -> pa.Table:
        kind = table.column("kind").to_numpy()
        data = table.column("data")
        (shape,) = np.flatnonzero(kind == -1)
        part, at, sizes = unsqueeze(data[int(shape)].as_py(), "nnn")
        size, start = np.zeros(len(part), np.int64), np.zeros(len(part), np.int64)
        ids, base, seen = [], 0, 0
        for row in np.flatnonzero(kind >= 0).tolist():
            length, block = unsqueeze(data[row].as_py(), "nn")
            mine = np.flatnonzero(part == kind[row])
            assert len(mine) == len(length)
            size[mine], start[mine] = length, base + np.cumsum(length) - length
            ids.append(block.astype("<u4"))
            base, seen = base + len(block), seen + len(mine)
        if seen != len(part):
            raise ValueError("a block of words of this run is missing")
        whole = np.concatenate(ids) if ids else np.empty(0, "<u4")
        texts = split_words(*take_runs(whole, start, size, at), np.concatenate([[0], np.cumsum(sizes)]))
        rows = np.flatnonzero(kind == -2)
        order = table.column("ord").to_numpy()[rows]
        done = pa.array([finish(texts[i], path) for i in order.tolist()], value)
        payload = table.drop_columns(["run", "kind", "ord", "data"]).take(pa.array(rows))
        return payload.append_column("out", done)

    return assemble


def _pack(ids) -> bytes:
    return np.asarray(ids, dtype="<i4").tobytes()


def as_array(packed: bytes, path: str):
    """The ids themselves."""
    return np.frombuffer(packed, "<i4")


#: Arrow types of what ``finish`` may return, by Spark's name.
VALUES = {"array<int>": pa.list_(pa.int32()), "binary": pa.binary(), "long": pa.int64(), "string": pa.string()}


def encode(
    docs: DataFrame,
    path: str,
    pattern: str,
    text: str = "text",
    out: str = "ids",
    keep: list[str] | None = None,
    parts: int | None = None,
    finish=as_array,
    kind: str = "array<int>",
) -> DataFrame:
    """Columns ``keep`` of ``docs`` (default: all) with the ids of every whole text in ``out``.

    ``finish(packed ids, path)`` may turn the ids into another value of type ``kind``
    in the same worker, so that they need not travel. ``parts`` is the number of parts
    that words are dealt to (default: the session's shuffle partitions); a part's words
    must fit a worker.

    Null and empty texts have no ids. Repeated rows are encoded alike and all returned.
    Kept columns travel under names of their own, so no name can clash; a column named
    ``out`` is replaced. An empty table stays empty.
    """
    spark = docs.sparkSession
    keep = [c for c in (docs.columns if keep is None else keep) if c != out]
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(docs[f"`{text}`"].alias("t"), *[docs[f"`{c}`"].alias(f"c{i}") for i, c in enumerate(keep)])
    blocks = cut(_blocks(rows, pattern, parts))
    payload = [F.lit(None).cast(f.dataType).alias(f.name) for f in blocks.schema.fields[4:]]
    coded = (
        blocks.where("kind >= 0").select("run", "kind", "data").groupBy("kind")
        .applyInPandas(_encode_part(path), "run string, kind int, ord long, data binary")
        .select("*", *payload)
    )
    schema = StructType([*blocks.schema.fields[4:], *StructType.fromDDL(f"out {kind}").fields])
    done = (
        blocks.where("kind < 0").unionByName(coded).groupBy("run")
        .applyInArrow(_assemble(path, finish, VALUES[kind]), schema)
    )
    return done.toDF(*keep, out)


def decode_table(coded: DataFrame, path: str, key: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """(key, bytes) of a table of id arrays (unique ``key``): ids exploded with positions, joined to
    the token-byte table, put together again by position.

    The vocabulary is the bounded side and is broadcast. Rows without ids have empty bytes
    (null ids: null); an id that the vocabulary lacks makes the row null.
    """
    table = coded.sparkSession.createDataFrame([(n, t) for t, n in _ranks(path).items()], "id int, b binary")
    flat = coded.select(F.col(key).alias("k"), F.posexplode_outer(ids).alias("pos", "id"), F.col(ids).isNull().alias("none"))
    met = flat.join(F.broadcast(table), "id", "left")
    bad = F.max(F.col("none") | (F.col("id").isNotNull() & F.col("b").isNull()))
    parts = F.sort_array(F.collect_list(F.when(F.col("pos").isNotNull(), F.struct("pos", F.hex("b").alias("h")))))
    whole = F.unhex(F.array_join(F.transform(parts, lambda x: x["h"]), ""))
    return met.groupBy("k").agg(whole.alias("w"), bad.alias("bad")).select(
        F.col("k").alias(key), F.when(~F.col("bad"), F.col("w")).alias(out)
    )


def decode(packed: bytes, path: str) -> bytes:
    """Bytes of packed ids: every id joined to the token-byte table; an unknown id fails."""
    table = _token_bytes(path)
    return b"".join(map(table.__getitem__, np.frombuffer(packed, "<i4").tolist()))


def digests(packed: bytes, path: str) -> bytes:
    """Packed: number of ids, SHA-256 of the decimal ids, SHA-256 of the decoded bytes."""
    ids = np.frombuffer(packed, "<i4").tolist()
    text = _decimals(path)
    a = hashlib.sha256(b",".join(map(text.__getitem__, ids))).digest()
    b = hashlib.sha256(decode(packed, path)).digest()
    return len(ids).to_bytes(8, "big") + a + b


_DECIMAL: dict[str, list[bytes]] = {}


def _decimals(path: str) -> list[bytes]:
    if path not in _DECIMAL:
        _DECIMAL[path] = [b"%d" % i for i in range(max(_ranks(path).values()) + 1)]
    return _DECIMAL[path]


def decode_column(path: str, ids: str = "ids") -> Column:
    """Bytes of a column of id arrays; null stays null."""

    @F.pandas_udf("binary")
    def decode_ids(rows: pd.Series) -> pd.Series:
        return pd.Series([decode(_pack(r), path) if r is not None else None for r in rows])

    return decode_ids(F.col(ids))


_BYTES: dict[str, dict[int, bytes]] = {}


def _token_bytes(path: str) -> dict[int, bytes]:
    if path not in _BYTES:
        _BYTES[path] = {n: token for token, n in _ranks(path).items()}
    return _BYTES[path]
