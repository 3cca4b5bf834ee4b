import gzip
import hashlib
import io

import duckdb

from tuplerank.llm import warc

ROWS = [
    (1, "http://a/1", "x" * 200), (2, "http://a/2", "x" * 200), (3, None, "x" * 200), (4, "http://b\r\nX: 1", "tiny"),
    (5, "u", "tiny"), (6, "u", None), (7, "u", ""), (8, "u", "é" * 50), (9, "u", "é" * 50), (10, "u", "é" * 49),
    (1, "again", "x" * 200), (None, "u", "x" * 200), (12, "u", "\r\n\r\n" * 60), (13, "u", "y" * 300_000),
]


def pages(spark, rows=ROWS):
    return spark.createDataFrame([(*r, "clash") for r in rows], "page_id long, url string, html string, record_type string")


def test_round_trip(spark, tmp_path):
    folder = str(tmp_path / "w")
    warc.write_archive(warc.plan_records(pages(spark)).repartition(3), folder)
    got = warc.read_archive(spark, folder).collect()
    assert len(got) == len(ROWS)
    bodies = {(r[0], (r[2] or "").encode()) for r in ROWS}
    for r in got:
        if r["record_type"] == "response":
            assert hashlib.sha256(r["payload"]).hexdigest() == r["payload_digest"].removeprefix("sha256:")
            key = r["record_id"][10:-1] if ":page:" in r["record_id"] else ""
            assert (int(key) if key else None, bytes(r["payload"])) in bodies
            assert r["payload_bytes"] == len(r["payload"])
        else:
            assert r["payload"] is None and r["refers_to"] in ("<urn:page:1>", "<urn:page:8>")
    again = sorted(r["record_id"] for r in got if r["record_type"] == "revisit")
    assert again == ["<urn:page:2>", "<urn:page:3>", "<urn:page:9>", "<urn:page>"]


def test_files_are_plain_gzip(spark, tmp_path):
    folder = tmp_path / "w"
    warc.write_archive(warc.plan_records(pages(spark)).coalesce(1), str(folder))
    (file,) = [f for f in folder.iterdir() if f.name.endswith(".warc.gz")]
    data = gzip.open(file).read()
    assert data.count(b"WARC/1.1\r\n") == len(ROWS)
    assert not [f for f in folder.iterdir() if f.name.startswith("_temporary")]


def test_filters_skip_payloads(spark, tmp_path):
    folder = str(tmp_path / "w")
    warc.write_archive(warc.plan_records(pages(spark)), folder)
    df = warc.read_archive(spark, folder)
    assert df.where("record_type = 'revisit'").count() == 4
    assert df.where("record_id IN ('<urn:page:4>', '<urn:page:5>')").count() == 2
    assert df.where("record_type = 'response' AND payload_bytes > 1000").count() == 1
    bare = warc.read_archive(spark, folder, payload=False).collect()
    assert len(bare) == len(ROWS) and all(r["payload"] is None for r in bare)


def test_scan_leaves_unwanted_compressed():
    one = warc.member(warc.record({"record_type": "response", "record_id": "<a>", "payload": b"z" * 5000, "payload_bytes": 5000}))
    bad = bytearray(one)
    bad[-20] ^= 0xFF  # damage inside the payload
    two = warc.member(warc.record({"record_type": "revisit", "record_id": "<b>", "payload_bytes": 3}))
    rows = list(warc.scan(io.BytesIO(bytes(bad) + two), {"record_type": {"revisit"}}, True))
    assert [r["record_id"] for r in rows] == ["<b>"]


def test_empty(spark, tmp_path):
    folder = str(tmp_path / "w")
    warc.write_archive(warc.plan_records(pages(spark, ROWS[:1]).limit(0)), folder)
    assert warc.read_archive(spark, folder).count() == 0


def test_any_id_comes_back(spark, tmp_path):
    ids = ["", None, "a b", "line\nend\ttab", "ü%41>", "plain"]
    folder = str(tmp_path / "w")
    df = spark.createDataFrame([(i, "u", "same payload " * 20) for i in ids], "page_id string, url string, html string")
    warc.write_archive(warc.plan_records(df), folder)
    got = warc.read_archive(spark, folder).select(warc.urn_id("record_id").alias("i"), warc.urn_id("refers_to").alias("f")).collect()
    assert sorted((r["i"] for r in got), key=str) == sorted(ids, key=str)
    assert {r["f"] for r in got if r["i"] != ""} == {""}


def test_unwanted_members_are_not_read():
    class Counted(io.BytesIO):
        seen = 0

        def read(self, n=-1):
            data = super().read(n)
            Counted.seen += len(data)
            return data

    rng = __import__("random").Random(1)
    big = warc.member(warc.record({"record_type": "response", "record_id": "<a>", "payload": rng.randbytes(500_000), "payload_bytes": 500_000}))
    two = warc.member(warc.record({"record_type": "revisit", "record_id": "<b>", "payload_bytes": 3}))
    rows = list(warc.scan(Counted(big * 5 + two), {"record_type": {"revisit"}}, True))
    assert [r["record_id"] for r in rows] == ["<b>"] and Counted.seen < 40_000


def test_archives_of_other_writers(spark, tmp_path):
    head = "WARC/1.0\r\nWARC-Type: {}\r\nwarc-record-id: <urn:uuid:{}>\r\nContent-Type: {}\r\nX-Long: a\r\n  b\r\nContent-Length: {}\r\n\r\n"
    http = b"HTTP/1.1 200 OK\r\nServer: x\r\n\r\nbody\r\n\r\nmore"
    info = (head.format("warcinfo", 1, "application/warc-fields", 5)).encode() + b"a: b\n" + b"\r\n\r\n"
    page = (head.format("response", 2, "application/http; msgtype=response", len(http))).encode() + http + b"\r\n\r\n"
    (tmp_path / "one.warc.gz").write_bytes(gzip.compress(info) + gzip.compress(page))
    (tmp_path / "two.warc.gz").write_bytes(gzip.compress(info + page))
    (tmp_path / "three.warc").write_bytes(info + page)
    df = warc.read_archive(spark, str(tmp_path))
    got = df.collect()
    assert len(got) == 6 and {r["headers"]["X-Long"] for r in got} == {"a b"}
    assert {(r["record_type"], bytes(r["payload"]), r["payload_bytes"]) for r in got} == {("warcinfo", b"a: b\n", 5), ("response", b"body\r\n\r\nmore", 12)}
    assert df.where("record_type = 'warcinfo'").count() == 3
    assert warc.read_archive(spark, str(tmp_path), payload=False).where("record_id = '<urn:uuid:2>'").count() == 3


def test_payloads_without_copies_are_not_shuffled(spark):
    rows = [(i, "u", f"own page {i} " * 30) for i in range(300)] + [(1000 + i, "u", "copy " * 100) for i in range(300)]
    plan = warc.plan_records(spark.createDataFrame(rows, "page_id long, url string, html string"))
    got = plan.collect()
    assert sum(r["record_type"] == "revisit" for r in got) == 299 and len(got) == 600


def test_rolls_files(spark, tmp_path):
    folder = tmp_path / "w"
    warc.register(spark)
    records = warc.plan_records(pages(spark)).coalesce(1)
    records.write.format("warc_archive").option("filebytes", "300").mode("append").save(str(folder))
    assert len([f for f in folder.iterdir() if f.name.endswith(".gz")]) > 2
    assert warc.read_archive(spark, str(folder)).count() == len(ROWS)


def test_query_matches_sql(spark, sf):
    from tuplerank.llm.queries import op8_warc

    con = duckdb.connect()
    con.sql(f"CREATE VIEW pages AS SELECT * FROM '{sf}/pages.parquet'")
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    want = sorted(con.sql(f"SELECT {', '.join(names)} FROM ({warc.ORACLE_SQL})").fetchall(), key=str)
    assert sorted((tuple(r[n] for n in names) for r in op8_warc(spark, sf).collect()), key=str) == want
