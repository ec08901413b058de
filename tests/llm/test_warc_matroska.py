import hashlib
import zlib

import duckdb
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from mklayout.llm import matroska as m
from mklayout.llm import warc


def test_op5_matches_sql(spark, sf):
    got = sorted(map(tuple, warc.op5_warc(spark, sf).collect()))
    duckdb.sql(f"create or replace view pages as select * from '{sf}/pages.parquet'")
    assert got == sorted(duckdb.sql(warc.ORACLE).fetchall())


def test_warc_revisits_filters_and_edges(spark, tmp_path):
    long = "x" * 150 + "é"
    rows = [(7, "http://a/ b\r\n", long, 1), (3, "u", long, 1), (9, None, long, 1), (None, "n", long, 1), (3, "u", long, 1), (1, "s", "tiny", 1), (2, "s", "tiny", 1), (4, "e", None, 1), (5, "e", "", 1), (6, "w", "WARC/1.1\r\n\r\n" * 40, 1)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, digest int")
    for compress in (False, True):
        path = f"file://{tmp_path}/{compress}"
        warc.write_warc(warc.plan_revisits(df), path, compress, file_bytes=600)
        out = warc.read_warc(spark, path, verify=True)
        got = sorted(((r.page_id or -1), r.record_type, r.refers_to, r.payload_bytes, r.payload_digest) for r in out.collect())
        d = lambda t: hashlib.sha256((t or "").encode()).hexdigest()
        n = len(long.encode())
        assert got == sorted([(7, "revisit", 3, n, d(long)), (3, "response", None, n, d(long)), (3, "response", None, n, d(long)), (9, "revisit", 3, n, d(long)), (-1, "revisit", 3, n, d(long)), (1, "response", None, 4, d("tiny")), (2, "response", None, 4, d("tiny")), (4, "response", None, 0, d("")), (5, "response", None, 0, d("")), (6, "response", None, 480, d(rows[-1][2]))])
        assert [bytes(r.payload) for r in out.where("record_type = 'response' and page_id = 6").collect()] == [rows[-1][2].encode()]
        assert out.where(F.col("page_id").isin(7, 9)).count() == 2
        assert out.where("refers_to is null").count() == 7
    path = f"file://{tmp_path}/none"
    warc.write_warc(warc.plan_revisits(df.limit(0)), path)
    assert warc.read_warc(spark, path).count() == 0


def test_headers_decide_before_payloads(tmp_path):
    raw = b"".join(warc.record(i, f"u{i}", b"p" * 5000, hashlib.sha256(b"p" * 5000).hexdigest(), None, False) for i in range(3))
    (tmp_path / "a.warc").write_bytes(raw)
    from pyspark.sql.datasource import EqualTo, GreaterThan

    r = warc.WarcReader({"path": str(tmp_path)})
    assert len(list(r.pushFilters([EqualTo(("page_id",), 1), GreaterThan(("offset",), 0)]))) == 1
    (part,) = r.partitions()
    (b,) = r.read(part)
    assert b.column("page_id").to_pylist() == [1]


def test_gzip_members_of_others(tmp_path):
    import gzip

    raw = [warc.record(i, f"u{i}", b"p" * 50_000, hashlib.sha256(b"p" * 50_000).hexdigest(), None, False) for i in range(4)]
    (tmp_path / "a.warc.gz").write_bytes(gzip.compress(raw[0]) + warc.member(raw[1]) + warc.member(raw[2]) + gzip.compress(raw[3]))
    assert gzip.decompress((tmp_path / "a.warc.gz").read_bytes()) == b"".join(raw)
    r = warc.WarcReader({"path": str(tmp_path)})
    assert [i for b in r.read(r.partitions()[0]) for i in b.column("page_id").to_pylist()] == [0, 1, 2, 3]
    r.wanted = {"page_id": {1, 3}}
    assert [i for b in r.read(r.partitions()[0]) for i in b.column("page_id").to_pylist()] == [1, 3]


@settings(max_examples=80, deadline=None)
@given(st.binary(max_size=9000), st.integers(1, 9))
def test_mux_round_trip(raw, copies):
    raw = m.padded(raw * copies)
    data = m.mux(raw)
    assert m.demux(data) == raw
    found, tracks, cues = m.packets(data)
    assert tracks[1]["depth"] == 8 and sum(p.size for p in found) == len(raw)
    for t, _, at in cues:
        key, _, _ = m.vint(data, at, True)
        assert key == m.CLUSTER
    assert [p.timestamp for p in found] == sorted(p.timestamp for p in found)


def test_lacings():
    for sizes in ([5, 5, 5], [10, 12, 300, 7], [1, 900, 3], [4], [0, 1, 2], [1000, 1100, 1050, 1]):
        fr = [bytes([i]) * n for i, n in enumerate(sizes)]
        data = m.block(1, -3, fr)
        _, at, _ = m.vint(data, 0, True)
        _, at, _ = m.vint(data, at)
        track, delta, _, spans = m.frames(data, at, len(data))
        assert (track, delta) == (1, -3) and [data[a : a + n] for a, n in spans] == fr


def test_op6(spark, sf):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = m.op6_matroska(spark, sf).collect()
    assert len(rows) == len(docs)
    for r in rows:
        raw = docs[r.doc_id].encode()
        pay = m.padded(raw)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(pay), hashlib.sha256(pay).hexdigest(), zlib.crc32(pay[-64:]))
        assert r.media_bytes > len(pay)


def test_matroska_edges(spark):
    df = spark.createDataFrame([(1, None, 0), (2, "", 0), (None, "a" * 64, 0), (2, "b" * 300_000, 0)], "doc_id long, text string, media int")
    media = m.media_column(df)
    got = m.media_features(media).collect()
    assert [r.payload_bytes for r in got] == [64, 64, 64, 300_032]
    assert got[0].feature == got[1].feature
    assert m.packet_table(media).where("doc_id = 2").agg(F.sum("byte_size")).first()[0] == 64 + 300_032
    assert m.media_features(m.media_column(df.limit(0))).count() == 0


def test_clusters_of_unknown_size():
    """A live recording: a segment and 1,500 clusters whose sizes were never written, cues after them."""
    head, unknown = m.element(m.EBML, m.element(m.DOCTYPE, b"matroska")), b"\x01" + b"\xff" * 7
    track = m.element(m.TRACKS, m.element(m.TRACK, m.number(m.NUMBER, 1)))
    parts, want = [], []
    for i in range(1500):
        frame = bytes([i % 251]) * 3
        parts.append(m.CLUSTER.to_bytes(4, "big") + unknown + m.number(m.TIMESTAMP, i) + m.element(m.SIMPLE, b"\x81" + (0).to_bytes(2, "big") + b"\x80" + frame))
        want.append(frame)
    cue = m.element(m.CUES, m.element(m.CUE, m.number(m.CUE_TIME, 7) + m.element(m.CUE_PLACES, m.number(m.CUE_TRACK, 1) + m.number(m.CUE_AT, 99))))
    data = head + m.SEGMENT.to_bytes(4, "big") + unknown + track + b"".join(parts) + cue
    packets, tracks, cues = m.packets(data)
    assert [data[p.offset : p.offset + p.size] for p in packets] == want and list(tracks) == [1]
    assert [p.timestamp for p in packets] == [i * 1_000_000 for i in range(1500)] and len(cues) == 1
    assert m.demux(data) == b"".join(want)
    assert {d for k, _, _, d in m.walk(data) if k == m.CLUSTER} == {1}
