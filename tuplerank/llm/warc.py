"""Web archives as a Spark data source.

Writing: every task streams gzip members, one record each, into files of bounded
size under a temporary name; the commit renames the files of successful tasks
only. A member carries an extra field ``sl`` with its compressed length, so a
reader can step over a record without inflating it.

Reading: one partition per file (a gzip stream cannot be split; the writer bounds its files).
Equality and IN filters on ``record_type``, ``record_id``, ``target_uri``, ``refers_to`` and
``payload_digest`` are pushed to the reader, which reads and parses the header block first and
steps over the rest of an unwanted record without reading or inflating it. With option
``payload=false`` no payload is read. Archives of other writers, compressed or not, are read
as one stream: there an unwanted payload is passed over but has to be inflated.
"""

from __future__ import annotations

import gzip
import io
import struct
import uuid
import zlib
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import (
    DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, Filter, In, InputPartition, WriterCommitMessage,
)

from tuplerank.llm.common import cut, lookup_join
from tuplerank.llm.line_dedup import BITS_A_KEY, MAX_FILTER_BYTES, TwiceFilter, key_filter

SCHEMA = (
    "record_id string, record_type string, target_uri string, record_date string, "
    "refers_to string, payload_digest string, payload_bytes long, headers map<string,string>, payload binary"
)
#: Header of each column, in the order in which they are written.
HEADERS = {
    "record_type": "WARC-Type", "record_id": "WARC-Record-ID", "target_uri": "WARC-Target-URI",
    "record_date": "WARC-Date", "refers_to": "WARC-Refers-To",
    "payload_digest": "WARC-Payload-Digest", "payload_bytes": "X-Payload-Length",
}
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
FILE_BYTES = 128 << 20


def _files(path: str):
    from pyarrow import fs

    if "://" in path or path.startswith("file:"):
        return fs.FileSystem.from_uri(path)
    return fs.LocalFileSystem(), path


def member(data: bytes, level: int = 1) -> bytes:
    """One gzip member whose extra field tells its length."""
    engine = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = engine.compress(data) + engine.flush()
    total = 10 + 2 + 8 + len(body) + 8
    extra = b"sl" + struct.pack("<HI", 4, total)
    return (
        b"\x1f\x8b\x08\x04\x00\x00\x00\x00\x00\xff" + struct.pack("<H", len(extra)) + extra
        + body + struct.pack("<II", zlib.crc32(data), len(data) & 0xFFFFFFFF)
    )


def clean_value(value: object) -> str:
    """A header value on one line: control characters become blanks."""
    return "".join(c if c >= " " and c != "\x7f" else " " for c in str(value))


def record(row: dict) -> bytes:
    """A whole record; revisit records have no payload of their own."""
    lines = ["WARC/1.1"] + [f"{h}: {clean_value(row[c])}" for c, h in HEADERS.items() if row.get(c) is not None]
    payload = row.get("payload") or b""
    if row["record_type"] == "revisit":
        block, lines = b"", [*lines, f"WARC-Profile: {PROFILE}"]
    else:
        block = HTTP % len(payload) + payload
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


class _Done(WriterCommitMessage):
    def __init__(self, names: list[str]):
        self.names = names


class WarcWriter(DataSourceArrowWriter):
    def __init__(self, options: dict, overwrite: bool):
        self.path = options["path"]
        self.level = int(options.get("level", 1))
        self.limit = int(options.get("filebytes", FILE_BYTES))
        self.job = uuid.uuid4().hex
        self.overwrite = overwrite

    def write(self, iterator: Iterator[pa.RecordBatch]) -> _Done:
        store, root = _files(self.path)
        temp = f"{root}/_temporary-{self.job}"
        store.create_dir(temp, recursive=True)
        names, sink, size = [], None, 0
        for batch in iterator:
            for row in batch.to_pylist():
                if sink is None:
                    names.append(f"part-{uuid.uuid4().hex}.warc.gz")
                    sink, size = store.open_output_stream(f"{temp}/{names[-1]}", compression=None), 0
                data = member(record(row), self.level)
                sink.write(data)
                size += len(data)
                if size >= self.limit:
                    sink.close()
                    sink = None
        if sink is not None:
            sink.close()
        return _Done(names)

    def commit(self, messages) -> None:
        from pyarrow import fs

        store, root = _files(self.path)
        store.create_dir(root, recursive=True)
        if self.overwrite:
            for f in store.get_file_info(fs.FileSelector(root)):
                if f.base_name.endswith(".warc.gz"):
                    store.delete_file(f.path)
        temp = f"{root}/_temporary-{self.job}"
        for m in messages:
            for name in m.names if m is not None else []:
                store.move(f"{temp}/{name}", f"{root}/{name}")
        self.abort(messages)

    def abort(self, messages) -> None:
        store, root = _files(self.path)
        if store.get_file_info(f"{root}/_temporary-{self.job}").is_file is False:
            try:
                store.delete_dir(f"{root}/_temporary-{self.job}")
            except FileNotFoundError:
                pass


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class WarcReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path = options["path"]
        self.payload = str(options.get("payload", "true")).lower() != "false"
        self.wanted: dict[str, set] = {}

    def pushFilters(self, filters: list[Filter]):
        for f in filters:
            column = f.attribute[0] if hasattr(f, "attribute") and len(f.attribute) == 1 else None
            if column in HEADERS and column != "payload_bytes" and isinstance(f, (EqualTo, In)):
                values = {f.value} if isinstance(f, EqualTo) else set(f.value)
                self.wanted[column] = self.wanted[column] & values if column in self.wanted else values
            else:
                yield f

    def partitions(self) -> list[_File]:
        from pyarrow import fs

        store, root = _files(self.path)
        found = store.get_file_info(fs.FileSelector(root, allow_not_found=True))
        return [_File(f.path) for f in sorted(found, key=lambda f: f.path) if f.base_name.endswith((".warc.gz", ".warc"))] or [_File("")]

    def read(self, partition: _File) -> Iterator[pa.RecordBatch]:
        if not partition.path:
            return
        store, _ = _files(self.path)
        rows, size = [], 0
        with store.open_input_file(partition.path) as f:
            for row in scan(f, self.wanted, self.payload):
                rows.append(row)
                size += len(row["payload"] or b"") + 500
                if size > 8 << 20:
                    yield _batch(rows)
                    rows, size = [], 0
        if rows:
            yield _batch(rows)


ARROW = pa.schema([
    ("record_id", pa.string()), ("record_type", pa.string()), ("target_uri", pa.string()),
    ("record_date", pa.string()), ("refers_to", pa.string()), ("payload_digest", pa.string()),
    ("payload_bytes", pa.int64()), ("headers", pa.map_(pa.string(), pa.string())), ("payload", pa.binary()),
])


def _batch(rows: list[dict]) -> pa.RecordBatch:
    return pa.RecordBatch.from_pylist(rows, schema=ARROW)


def parse_headers(head: bytes) -> dict[str, str]:
    """Headers by name; a line that begins with white space continues the one before."""
    out, last = {}, None
    for line in head.decode("utf-8", "replace").replace("\r\n", "\n").split("\n")[1:]:
        name, colon, value = line.partition(":")
        if line[:1] in (" ", "\t") and last:
            out[last] += " " + line.strip()
        elif colon:
            last = name.strip()
            out[last] = value.strip()
    return out


def _row(head: bytes) -> tuple[dict, dict]:
    """Columns of a header block, and all its headers."""
    headers = parse_headers(head)
    low = {k.lower(): v for k, v in headers.items()}
    row = {c: low.get(h.lower()) for c, h in HEADERS.items()}
    return row | {"headers": headers, "payload": None}, low


def _finish(row: dict, low: dict, block: bytes | None) -> dict:
    """The row with its payload (what follows the HTTP headers, or the whole block) and size."""
    if block is not None:
        http = low.get("content-type", "").startswith("application/http")
        row["payload"] = block.partition(b"\r\n\r\n")[2] if http else block
    if row["payload_bytes"] is not None:
        row["payload_bytes"] = int(row["payload_bytes"])
    elif row["payload"] is not None:
        row["payload_bytes"] = len(row["payload"])
    return row


#: What is read of a member before its headers are known.
PEEK = 4096


def scan(f, wanted: dict[str, set], payload: bool) -> Iterator[dict]:
    """Records of an open, seekable archive; unwanted members with a skip length are stepped over."""
    while True:
        at = f.tell()
        start = f.read(20)
        if not start:
            return
        if start[:4] != b"\x1f\x8b\x08\x04" or start[12:14] != b"sl":
            f.seek(at)
            yield from scan_stream(f, wanted, payload)
            return
        size = struct.unpack("<I", start[16:20])[0] - 20
        body = f.read(min(size, PEEK))
        engine = zlib.decompressobj(-15)
        head = engine.decompress(body)
        while b"\r\n\r\n" not in head and len(body) < size:
            more = f.read(min(size - len(body), PEEK))
            body += more
            head += engine.decompress(more)
        text, _, begun = head.partition(b"\r\n\r\n")
        row, low = _row(text)
        if any(row[c] not in values for c, values in wanted.items()):
            f.seek(at + 20 + size)
            continue
        block = None
        if payload and row["record_type"] != "revisit":
            rest = f.read(size - len(body))
            block = begun + engine.decompress(rest) + engine.flush()
            if zlib.crc32(text + b"\r\n\r\n" + block) != struct.unpack("<I", (body + rest)[-8:-4])[0]:
                raise ValueError(f"damaged record {row['record_id']}")
            block = block[: int(low["content-length"])]
        else:
            f.seek(at + 20 + size)
        yield _finish(row, low, block)


def scan_stream(f, wanted: dict[str, set], payload: bool) -> Iterator[dict]:
    """Records of an archive of any writer, gzip members or plain, from the file's position on."""
    at = f.tell()
    packed = f.read(2) == b"\x1f\x8b"
    f.seek(at)
    stream = gzip.GzipFile(fileobj=f) if packed else io.BufferedReader(f)
    while True:
        line = stream.readline()
        if not line:
            return
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError("not a WARC record")
        head = [line]
        while (line := stream.readline()).strip():
            head.append(line)
        row, low = _row(b"".join(head))
        length = int(low["content-length"])
        if payload and row["record_type"] != "revisit" and all(row[c] in values for c, values in wanted.items()):
            block = stream.read(length)
            if len(block) < length:
                raise ValueError(f"record {row['record_id']} is cut off")
            yield _finish(row, low, block)
            continue
        while length and (part := stream.read(min(length, 1 << 20))):
            length -= len(part)
        if all(row[c] in values for c, values in wanted.items()):
            yield _finish(row, low, None)


class WarcSource(DataSource):
    """``spark.read.format("warc_archive").load(folder)`` and its writer."""

    @classmethod
    def name(cls) -> str:
        return "warc_archive"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> WarcReader:
        return WarcReader(self.options)

    def writer(self, schema, overwrite: bool) -> WarcWriter:
        return WarcWriter(self.options, overwrite)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(WarcSource)


def read_archive(spark: SparkSession, folder: str, payload: bool = True) -> DataFrame:
    """Records of all archives of a folder; an empty folder has none."""
    register(spark)
    return spark.read.format("warc_archive").option("payload", str(payload).lower()).load(folder)


def plan_records(
    pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html",
    min_bytes: int = 100, date: str = "2024-01-01T00:00:00Z",
) -> DataFrame:
    """One record per row, columns of ``SCHEMA`` without headers.

    Of rows with equal payloads of at least ``min_bytes``, those with the smallest id
    are responses, the others revisit it. Null html is an empty payload; repeated rows of
    the smallest id are all responses. Ids are written URL-encoded, so any id comes back
    (``urn_id``), the empty text and null too; in the other headers control characters
    become blanks. Only three columns are read, so others cannot clash.

    A filter of digests seen twice, sized by their number, tells the rows that have no
    equal: these are responses and their payloads stay where they are. Only suspects (copies,
    and what a crowded filter lets pass) are joined to the decisions, which are made on
    digests alone.
    """
    rows = pages.select(
        F.col(key).alias("i"), F.col(url).alias("target_uri"), F.coalesce(F.col(html), F.lit("")).alias("t")
    ).withColumns({"payload_digest": F.sha2("t", 256), "payload_bytes": F.octet_length("t").cast("long")})
    large = rows.where(F.col("payload_bytes") >= min_bytes)
    same = cut(
        large.groupBy("payload_digest").agg(F.count("*").alias("n"), F.min("i").alias("first")).where("n > 1")
    )
    total, kinds = same.agg(F.sum("n"), F.count("*")).first()
    bits = 1 << 14
    n_segments = max(1, min(8 * MAX_FILTER_BYTES // bits, -(-BITS_A_KEY * kinds // bits)))
    parts = key_filter(same, "payload_digest", n_segments, bits)
    held = pages.sparkSession.sparkContext.broadcast((n_segments, parts, bits))

    @F.pandas_udf("boolean")
    def suspect(digests: pd.Series) -> pd.Series:
        return pd.Series(TwiceFilter(*held.value).passes([d.encode() for d in digests]))

    tagged = rows.withColumn("suspect", (F.col("payload_bytes") >= min_bytes) & suspect("payload_digest"))
    alone = tagged.where(~F.col("suspect")).drop("suspect").withColumn("first", F.lit(None).cast(rows.schema["i"].dataType))
    met = lookup_join(
        tagged.where("suspect").drop("suspect"), same.select("payload_digest", "first"), "payload_digest",
        same.select("payload_digest", "n"), total or 0,
    )
    marked = alone.unionByName(met.select(*alone.columns))
    again = F.coalesce(F.col("first").isNotNull() & ~F.col("i").eqNullSafe(F.col("first")), F.lit(False))
    urn = lambda c: F.coalesce(F.concat(F.lit("<urn:page:"), F.url_encode(F.col(c).cast("string")), F.lit(">")), F.lit("<urn:page>"))
    return marked.select(
        urn("i").alias("record_id"), F.when(again, "revisit").otherwise("response").alias("record_type"),
        "target_uri", F.lit(date).alias("record_date"), F.when(again, urn("first")).alias("refers_to"),
        F.concat(F.lit("sha256:"), "payload_digest").alias("payload_digest"), "payload_bytes",
        F.when(~again, F.encode("t", "UTF-8")).alias("payload"),
    )


def write_archive(records: DataFrame, folder: str, level: int = 1) -> None:
    register(records.sparkSession)
    records.write.format("warc_archive").option("level", str(level)).mode("append").save(folder)


def urn_id(column: str):
    """The id inside a record URN; null where a null id was written."""
    inner = F.regexp_extract(F.col(column), r"^<urn:page:(.*)>$", 1)
    return F.when(F.col(column).startswith("<urn:page:"), F.url_decode(inner))


ORACLE_SQL = r"""
WITH p AS (
  SELECT page_id, coalesce(html, '') AS t, sha256(coalesce(html, '')) AS d,
         octet_length(encode(coalesce(html, '')))::BIGINT AS n FROM pages
), f AS (SELECT d, min(page_id) AS first FROM p WHERE n >= 100 GROUP BY d)
SELECT page_id, n AS payload_bytes, p.d AS payload_digest,
       CASE WHEN first IS NOT NULL AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN first IS NOT NULL AND page_id <> first THEN first END AS refers_to
FROM p LEFT JOIN f USING (d)
"""
