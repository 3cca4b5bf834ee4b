"""Bound-certified best-fit packing.

Pieces of documents are dealt to groups. Each group is packed by best-fit
decreasing and certified: lower bounds from dual feasible functions tell the least
number of bins any packing of the group needs. Groups that meet their bound are
done. From the others, bins that are not full give up their pieces; those pieces
are dealt anew to fewer groups and packed again, until nothing is gained.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator
from operator import itemgetter

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from tuplerank.llm.common import blank_pieces, cut, runs, split_words, take_runs

PIECES = "piece int, start long, length long, ids_crc32 long"


def lower_bound(sizes: np.ndarray, room: int) -> int:
    """Bins that any packing needs, by dual feasible functions.

    Besides total size over room: for a cut t <= room / 2, pieces above room - t
    count as whole bins, pieces below t as nothing; and the rounding functions
    x -> floor((k + 1) x / room) / k, exact multiples counting x / room.
    """
    if not len(sizes):
        return 0
    kinds, count = np.unique(np.asarray(sizes, np.int64), return_counts=True)
    best = -(-int((kinds * count).sum()) // room)
    # f_t for all useful t at once: whole bins for large pieces, true size between
    ahead = np.concatenate([[0], np.cumsum(count)])
    mass = np.concatenate([[0], np.cumsum(kinds * count)])
    for t in np.unique(np.concatenate([kinds[2 * kinds <= room], room - kinds[2 * kinds > room]])):
        if not 0 < t <= room // 2:
            continue
        lo, hi = np.searchsorted(kinds, t), np.searchsorted(kinds, room - t, side="right")
        whole = int(ahead[-1] - ahead[hi])
        best = max(best, whole - (-int(mass[hi] - mass[lo]) // room))
    for k in range(1, 13):
        scaled = (k + 1) * kinds
        exact = scaled % room == 0
        value = np.where(exact, kinds * k, (scaled // room) * room)  # times k * room
        best = max(best, -(-int((value * count).sum()) // (k * room)))
    return best


def best_fit_decreasing(sizes: np.ndarray, room: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of every piece; the fullest bin that still has room is taken."""
    order = np.argsort(-np.asarray(sizes), kind="stable")
    bins = np.zeros(len(sizes), np.int64)
    offsets = np.zeros(len(sizes), np.int64)
    open_bins: list[list[int]] = [[] for _ in range(room + 1)]
    gaps = 0  # bit g is set if some bin has a gap of g
    made = 0
    for i in order.tolist():
        need = int(sizes[i])
        fits = gaps >> need
        if fits:
            gap = need + (fits & -fits).bit_length() - 1
            b = open_bins[gap].pop()
            if not open_bins[gap]:
                gaps &= ~(1 << gap)
        else:
            b, gap = made, room
            made += 1
        bins[i], offsets[i] = b, room - gap
        left = gap - need
        if left:
            open_bins[left].append(b)
            gaps |= 1 << left
    return bins, offsets


def pack_groups(pieces: DataFrame, room: int) -> DataFrame:
    """Pack every group of ``pieces`` (g, length, further columns): adds bin, offset, fill, gap.

    ``gap`` is the number of bins above the group's lower bound; 0 certifies the group.
    """

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        sizes = pdf["length"].to_numpy()
        bins, offsets = best_fit_decreasing(sizes, room)
        fill = np.bincount(bins, weights=sizes).astype(np.int64)
        short = len(fill) - lower_bound(sizes, room)
        return pdf.assign(bin=bins, offset=offsets, fill=fill[bins], gap=short)

    extra = StructType.fromDDL("bin long, offset long, fill long, gap long")
    return pieces.groupBy("g").applyInPandas(pack, StructType([*pieces.schema.fields, *extra.fields]))


def pack(
    pieces: DataFrame,
    length: str = "length",
    room: int = 4096,
    per_group: int = 4000,
    rounds: int = 4,
) -> DataFrame:
    """Every row of ``pieces`` with sequence_id, offset, group_id and bound_gap.

    Offsets are gapless from 0 in each sequence. ``bound_gap`` tells how many sequences
    the row's group of its last round has above the least number that any packing of
    that group needs; 0 is a certificate.

    Lengths must be 1 to ``room``. An empty table stays empty. Repeated rows are
    pieces of their own and are dealt like any other: rows go to groups by their number in
    the materialised table, so groups hold about ``per_group`` pieces whatever the size
    of the table or the number of equal rows. Ties (equal lengths) are taken in the
    group's row order. Columns of ``pieces`` travel under names of their own, so none can
    clash; columns named as the four new ones are replaced. A round re-deals the
    bins with free room of groups whose bound is not met (and bins at most half full
    of the others); it stops when the total length proves that nothing more can be
    gained.
    """
    added = ["sequence_id", "offset", "group_id", "bound_gap"]
    names = [c for c in pieces.columns if c not in added]
    own = [f"c{i}" for i in range(len(names))]
    rows = cut(pieces.select(F.col(f"`{length}`").cast("long").alias("length"), *[F.col(f"`{c}`").alias(n) for c, n in zip(names, own)]))
    total = rows.count()

    def dealt(df: DataFrame, at: int, groups: int) -> DataFrame:
        return df.select("length", *own, F.pmod(F.xxhash64(F.lit(at), F.monotonically_increasing_id()), F.lit(groups)).alias("g"))

    todo = dealt(rows, -1, max(1, -(-total // per_group)))
    done: DataFrame | None = None
    for at in range(rounds):
        packed = cut(pack_groups(todo, room))
        # of a certified group only a bin that is at most half full may still find company
        again = (F.col("fill") < room) & ((F.col("gap") > 0) | (2 * F.col("fill") <= room))
        stats = packed.where(again).agg(F.count("*"), F.sum("length"), F.count_distinct("g", "bin"), F.count_distinct("g")).first()
        left, mass, bins, met = stats[0], stats[1] or 0, stats[2], stats[3]
        last = at == rounds - 1 or left == 0 or met <= 1 or -(-mass // room) >= bins
        group = F.lit(at << 58) + F.col("g") * (1 << 24)
        kept = packed if last else packed.where(~again)
        kept = kept.select(*own, (group + F.col("bin")).alias("sequence_id"), "offset", group.alias("group_id"), F.col("gap").alias("bound_gap"))
        done = kept if done is None else done.unionByName(kept)
        if last:
            break
        todo = dealt(packed.where(again), at, max(1, -(-left // (per_group * 8))))
    return done.toDF(*names, *added)


#: Words in one call of the tokenizer; longer calls gain nothing.
CALL_WORDS = 8192


class TokenBytes:
    """Token ids of texts as little-endian 32-bit words; a run of texts encodes a word once.

    That holds for vocabularies whose normaliser and pre-tokeniser never join what white
    space parts and drop the white space (``WORDWISE``, compared at load): a text's ids are
    those of its words in turn. The distinct words of a run, joined by line ends, are encoded
    in long calls, and a token's character offset tells its word. Words of printable ASCII
    take a shorter way to the same ids: there the normaliser only lower-cases, so they are
    cut by the vocabulary's pattern here and each distinct part meets the merges once.

    Texts that hold an added token of the vocabulary, and all texts of any other vocabulary,
    are encoded whole by the library. ``special_as_text`` makes the strings of added tokens
    ordinary text instead of their ids.
    """

    def __init__(self, path: str, special_as_text: bool = False):
        from tokenizers import Tokenizer, pre_tokenizers

        self.tool = Tokenizer.from_file(path)
        self.tool.encode_special_tokens = special_as_text
        made = json.loads(self.tool.to_str())
        self.wordwise = made["normalizer"] == WORDWISE["normalizer"] and made["pre_tokenizer"] == WORDWISE["pre_tokenizer"]
        added = [] if special_as_text else [t["content"] for t in made["added_tokens"]]
        # a normalised token is met in lower-cased text, so text is searched without regard to case
        self.special = re.compile("|".join(map(re.escape, added)), re.I).search if added else None
        self.merges = Tokenizer(self.tool.model)
        self.merges.pre_tokenizer = pre_tokenizers.CharDelimiterSplit("\n")

    @staticmethod
    def _encode(tool, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids, start, size) of words without white space."""
        sizes = pc.utf8_length(words).to_numpy().astype(np.int64) + 1
        parts, ends, n = [np.empty(0, np.uint32)], [np.empty(0, np.int64)], 0
        for a in range(0, len(words), CALL_WORDS):
            done = tool.encode("\n".join(words[a : a + CALL_WORDS].to_pylist()), add_special_tokens=False)
            at = np.fromiter(map(itemgetter(0), done.offsets), np.int64)
            parts.append(np.array(done.ids, dtype=np.uint32))
            ends.append(n + np.searchsorted(at, np.cumsum(sizes[a : a + CALL_WORDS])))
            n += len(at)
        end = np.concatenate(ends)
        start = np.concatenate([[0], end])[:-1].astype(np.int64)
        return np.concatenate(parts), start, end - start

    def _plain(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """As ``_encode`` for words of printable ASCII."""
        found = _PARTS("\n".join(words.to_pylist()).lower())
        coded = pa.array(found, pa.string()).dictionary_encode()
        kinds = coded.dictionary
        ids, start, size = self._encode(self.merges, kinds)
        size[pc.equal(kinds, "\n").to_numpy(zero_copy_only=False)] = 0  # the line ends between words
        index = coded.indices.to_numpy().astype(np.int64)
        data, stop = take_runs(ids, start, size, index)
        last = np.append(np.flatnonzero(pc.equal(coded, "\n").to_numpy(zero_copy_only=False)), len(index)) - 1
        end = stop[last] if len(stop) else np.zeros(0, np.int64)
        begin = np.concatenate([[0], end])[:-1].astype(np.int64)
        return data, begin, end - begin

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Packed ids of whole texts; null texts have none."""
        if self.wordwise:
            alone = {i for i, t in enumerate(texts) if t and self.special and self.special(t)}
        else:
            alone = {i for i, t in enumerate(texts) if t}
        out = self._by_words([None if i in alone else t for i, t in enumerate(texts)])
        for i in alone:
            out[i] = np.array(self.tool.encode(texts[i], add_special_tokens=False).ids, dtype="<u4").tobytes()
        return out

    def _by_words(self, texts: list[str | None]) -> list[bytes]:
        words, index, offsets = blank_pieces([blanks(t) if t else None for t in texts])
        plain = pc.match_substring_regex(words, r"^[\x21-\x7e]+$").to_numpy(zero_copy_only=False)
        start, size = np.zeros(len(words), np.int64), np.zeros(len(words), np.int64)
        data = np.empty(0, np.uint32)
        for rows, way in ((plain, self._plain), (~plain, lambda w: self._encode(self.tool, w))):
            if rows.any():
                ids, a, n = way(words.filter(pa.array(rows)))
                start[rows], size[rows] = a + len(data), n
                data = np.concatenate([data, ids])
        return split_words(*take_runs(data, start, size, index), offsets)


#: The parts of a vocabulary file for which texts may be encoded word by word.
WORDWISE = {
    "normalizer": {
        "type": "Sequence",
        "normalizers": [
            {"type": "NFC"},
            {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "},
            {"type": "Lowercase"},
        ],
    },
    "pre_tokenizer": {
        "type": "Sequence",
        "pretokenizers": [
            {
                "type": "Split",
                "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"},
                "behavior": "Removed",
                "invert": True,
            },
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ],
    },
}
#: The vocabulary's own pattern as it reads lower-case ASCII, and the line end.
_PARTS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-z]+|[0-9]|[^\sa-z0-9]+|\n").findall


def blanks(text: str) -> str:
    """The text with a blank for each white-space character that always parts words."""
    for c in "\n\t\r\x0b\x0c":
        if c in text:
            text = text.replace(c, " ")
    return text


def token_pieces(
    docs: DataFrame, vocabulary: str, text: str = "text", key: str = "doc_id",
    room: int = 4096, end_id: int = 1, special_as_text: bool = False,
) -> DataFrame:
    """(key, piece, start, length, ids_crc32): every text's ids and ``end_id``, cut at ``room``.

    Null and empty texts are the end id alone. Repeated rows are cut alike. Only two columns
    are read, so others cannot clash. See ``TokenBytes`` for ``special_as_text``.
    """

    @F.pandas_udf(f"array<struct<{PIECES.replace(' ', ':').replace(',:', ',')}>>")
    def cut_ids(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        tool = _tool(vocabulary, special_as_text)
        tail = np.array([end_id], dtype="<u4").tobytes()
        for run in runs(batches):
            out = []
            for data in tool.encode(run):
                data += tail
                out.append([
                    {"piece": i, "start": at // 4, "length": len(part) // 4, "ids_crc32": zlib.crc32(part)}
                    for i, at in enumerate(range(0, len(data), 4 * room))
                    for part in (data[at : at + 4 * room],)
                ])
            yield pd.Series(out)

    return docs.select(F.col(key).alias("k"), F.explode(cut_ids(F.col(text))).alias("p")).select(F.col("k").alias(key), "p.*")


_TOOLS: dict[tuple[str, bool], TokenBytes] = {}


def _tool(path: str, special_as_text: bool) -> TokenBytes:
    """One tokenizer per worker process."""
    if (path, special_as_text) not in _TOOLS:
        _TOOLS[path, special_as_text] = TokenBytes(path, special_as_text)
    return _TOOLS[path, special_as_text]
