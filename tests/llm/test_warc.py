import gzip

import duckdb
import pytest
from pyspark.sql import functions as F

from prefsearch.llm.warc import OP1_SQL, REVISIT_NOT_MODIFIED, canonical_url, op1_warc_revisits, parse_warc, read_warcs, resolve_revisits

SCHEMA = "capture_id long, url string, captured_at long, revisit boolean, status int, etag string, last_modified string, digest string, headers map<string,string>, url_key string, _bucket int"


def captures(spark, rows):
    return spark.createDataFrame([(*r, "clash", 3) for r in rows], SCHEMA)


@pytest.mark.parametrize(
    ("url", "key"),
    [
        ("https://WWW.Example.com:443/a/?utm_source=x#top", "example.com/a"),
        ("http://m.example.com/a.html", "example.com/a"),
        ("http://example.com/a?page=2&ref=x", "example.com/a?page=2"),
        ("http://example.com/a?ref=x&page=2", "example.com/a?page=2"),
        ("example.com/index.html", "example.com"),
        ("", ""),
    ],
)
def test_canonical(spark, url, key):
    assert spark.createDataFrame([(url,)], "u string").select(canonical_url(F.col("u"))).first()[0] == key


def test_as_of_validators_and_headers(spark):
    rows = [
        (1, "http://a.com/x", 10, False, 200, '"e1"', "L1", "d1", {"ETag": '"e1"', "Content-Type": "t", "Content-Length": "9"}),
        (2, "https://www.a.com/x/", 20, False, 200, '"e2"', None, "d2", None),
        (3, "http://a.com/x", 30, False, 500, '"bad"', None, None, None),
        (10, "http://a.com/x#f", 20, True, 304, 'W/"e1"', None, None, {"Date": "now", "content-length": "0", "Expires": "z"}),
        (11, "http://a.com/x", 1000, True, 304, '"e1"', None, None, None),
        (12, "http://a.com/x", 1001, True, 304, None, None, "d2", None),
        (13, "http://a.com/x", 1002, True, 304, None, "L9", None, None),
        (14, "http://a.com/x", 10, True, 304, '"e1"', None, None, None),
        (15, None, 50, True, 304, '"e1"', None, None, None),
        (16, "http://a.com/x", None, True, 304, '"e1"', None, None, None),
        (17, "http://b.com/", 50, True, 304, '"e1"', None, None, None),
        (10, "http://a.com/x#f", 20, True, 304, 'W/"e1"', None, None, {"Date": "now", "content-length": "0", "Expires": "z"}),
    ]
    got = resolve_revisits(captures(spark, rows)).collect()
    by = {r.capture_id: (r.response_id, r.outcome) for r in got}
    assert len(got) == 9
    assert by == {10: (1, "resolved"), 11: (2, "validator_mismatch"), 12: (2, "resolved"), 13: (2, "no_validator"), 14: (None, "no_earlier"), 15: (None, "no_earlier"), 16: (None, "no_earlier"), 17: (None, "no_earlier")}
    assert next(r.headers for r in got if r.capture_id == 10) == {"etag": '"e1"', "content-type": "t", "content-length": "9", "date": "now", "expires": "z"}
    assert resolve_revisits(captures(spark, [])).count() == 0


def record(kind, uri, http, extra="", date="2020-01-01T00:00:00Z"):
    return f"WARC/1.0\r\nWARC-Type: {kind}\r\nWARC-Target-URI: {uri}\r\nWARC-Date: {date}\r\n{extra}Content-Length: {len(http.encode())}\r\n\r\n{http}\r\n\r\n".encode()


RESPONSE = record("response", "http://a/", 'HTTP/1.1 200 OK\r\nETag: "q"\r\n\r\nbody é')
REVISIT = record("revisit", "http://www.a/", 'HTTP/1.1 304 Not Modified\r\nDate: d\r\nETag: "q"\r\n\r\n', f"WARC-Profile: {REVISIT_NOT_MODIFIED}\r\n", "2020-01-02T00:00:00Z")


def test_parse():
    data = record("warcinfo", "-", "x") + RESPONSE + REVISIT
    for form in (data, gzip.compress(data), b"".join(gzip.compress(p) for p in (data[:50], data[50:]))):
        a, b = parse_warc(form)
        assert (a["status"], a["etag"], a["body"].decode(), a["revisit"], a["error"]) == (200, '"q"', "body é", False, None)
        assert (b["status"], b["not_modified"], b["headers"], b["body"]) == (304, True, {"date": "d", "etag": '"q"'}, None)
    assert list(parse_warc(b"")) == []


def test_bad_records_are_reported_and_passed():
    bad = b"WARC/1.0\r\nWARC-Type: response\r\nContent-Length: x1\r\n\r\nlost\r\n\r\n"
    got = [(r["error"] is None, r["status"]) for r in parse_warc(b"junk\r\nmore\r\n" + RESPONSE + bad + REVISIT)]
    assert got == [(False, None), (True, 200), (False, None), (True, 304)]
    for cut in (RESPONSE + REVISIT[:-30], (gzip.compress(RESPONSE) + gzip.compress(REVISIT))[:-20]):
        got = list(parse_warc(cut))
        assert got[0]["status"] == 200 and got[-1]["error"] and all(r["status"] is None for r in got[1:])


def test_files_to_resolved_revisits(spark, tmp_path):
    (tmp_path / "a.warc.gz").write_bytes(gzip.compress(RESPONSE) + gzip.compress(REVISIT))
    (tmp_path / "b.warc").write_bytes(b"broken")
    (tmp_path / "c.warc").write_bytes(b"")
    read = read_warcs(spark, str(tmp_path))
    assert read.where("error IS NOT NULL").count() == 1
    good = read.where("error IS NULL")
    r = resolve_revisits(good).first()
    stored = good.where("NOT revisit").first()
    assert (r.outcome, r.response_id, r.headers) == ("resolved", stored.capture_id, {"etag": '"q"', "date": "d"})


def test_whole_table_against_sql(spark):
    con = duckdb.connect()
    con.execute("create view pages as select * from '/root/testdata/check_s/pages.parquet'")
    want = sorted(con.execute(OP1_SQL).fetchall(), key=str)
    got = sorted((tuple(r) for r in op1_warc_revisits(spark, "/root/testdata/check_s").collect()), key=str)
    assert got == want
    assert {r[7] for r in got} == {"resolved", "no_earlier", "validator_mismatch", "no_validator"}
    assert any(r[5] not in (None, r[0]) for r in got)  # another page's capture of the same URL
