import gzip
import hashlib

import pytest

from streamwalk.llm import web_archive as W
from streamwalk.sources.scratch import Scratch


def test_pages_round_trip(spark):
    big = "<p>" + "é" * 80 + "</p>"
    rows = [(5, "http://a/ b", big), (3, "http://b", big), (9, None, big), (4, "http://c", "short"), (2, "http://c", "short"), (7, "u", None), (8, "u", ""), (None, "u", big), (11, "u", "x\r\n\r\ny\n" * 500), (12, "u", "HTTP/1.1 200\r\n\r\n" * 20)]
    df = spark.createDataFrame([(*r, "clash") for r in rows], "page_id long, url string, html string, record_type string").repartition(3)
    got = {r.page_id: r for r in W.archive_pages(df).collect()}
    assert len(got) == len(rows)
    for page_id, _, html in rows:
        body = (html or "").encode()
        r = got[page_id]
        revisit = html == big and page_id != 3
        assert (r.payload_bytes, r.payload_digest) == (len(body), hashlib.sha256(body).hexdigest())
        assert (r.record_type, r.refers_to) == (("revisit", 3) if revisit else ("response", None))


def test_repeated_rows_have_one_response(spark):
    df = spark.createDataFrame([(1, "u", "y" * 200)] * 3, "page_id long, url string, html string")
    got = [(r.record_type, r.refers_to) for r in W.archive_pages(df).collect()]
    assert sorted(got, key=str) == sorted([("response", None), ("revisit", 1), ("revisit", 1)], key=str)


@pytest.mark.parametrize("packed", [False, True])
@pytest.mark.parametrize("version", [1, 2])
def test_versions(tmp_path, version, packed):
    about = f"{version} 0 origin\n{' '.join(W.FIELDS[version])}\n"
    middle = {1: "", 2: " 200 abc - 99 file.arc"}[version]
    parts = [f"filedesc://x.arc 1.2.3.4 20010203040506 text/plain {len(about)}\n{about}\n", f"http://a/b c 9.9.9.9 20010203 text/html{middle} 7\nab\n\ncd\n\n", f"dns:a 9.9.9.9 20010203040507 text/dns{middle} 3\nxyz\n"]
    path = tmp_path / "x.arc"
    path.write_bytes(b"".join(gzip.compress(p.encode()) if packed else p.encode() for p in parts))
    records = list(W.read_arc(str(path)))
    assert [r.url for r in records] == ["filedesc://x.arc", "http://a/b c", "dns:a"]
    assert records[1].content == b"ab\n\ncd\n" and records[1].date == "20010203000000" and records[2].version == version
    headers, block = W.parse_warc(gzip.decompress(W.convert(records[1])))
    assert headers["WARC-Date"] == "2001-02-03T00:00:00Z" and headers["WARC-Type"] == "resource" and block == b"ab\n\ncd\n"
    assert W.convert(records[1]) == W.convert(records[1])
    assert W.parse_warc(gzip.decompress(W.convert(records[0])))[0]["WARC-Type"] == "warcinfo"


def test_declared_length_beyond_the_file():
    with pytest.raises(ValueError):
        W.parse_record(b"http://a 1.1.1.1 20010203040506 text/html 99\nabc\n", 1, 0)


def test_damage_is_noticed(spark):
    scratch = Scratch(spark, "t")
    arcs = W.write_arc_files(spark.createDataFrame([(1, "u", "z" * 500)], "page_id long, url string, html string"), scratch)
    record = list(W.read_arc(arcs.where("n = 1").first().arc))[1]
    raw = bytearray(gzip.decompress(W.convert(record)))
    raw[-20] ^= 1
    with pytest.raises(ValueError):
        W.parse_warc(bytes(raw))


def test_empty_table(spark):
    assert W.archive_pages(spark.createDataFrame([], "page_id long, url string, html string")).collect() == []
