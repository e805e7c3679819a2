"""WARC not-modified revisits: resolve each to the latest earlier full response of its URL.

resolve_revisits() is an as-of join on the canonical URL. Captures of one URL are dealt into time
buckets: a bucket looks back inside itself, and a small summary carries each bucket's last full
response on to the later ones, so that a URL with a third of all captures is shared by many tasks.
Only ids, times and validators are shuffled, never payloads.

A revisit is resolved if the response found agrees with every validator it carries (strong or weak
entity tag, Last-Modified, payload digest), at least one being comparable. Headers that a 304
answer may update replace the stored ones; all others stay as stored.

Cases: captures without URL or time never match (`no_earlier`); at equal times a response is not
earlier; of several latest responses the one with the largest id counts; repeated rows are answered
each; further columns are ignored; empty tables give no rows; null validators or headers are absent.
"""

from __future__ import annotations

import gzip
import io
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from prefsearch.llm.common import table

BUCKETS = 64
#: Ticks between the captures of one page of the page table and the next one's.
PERIOD = 10
#: Header fields that a not-modified answer may update.
UPDATABLE = ("cache-control", "content-location", "date", "etag", "expires", "last-modified", "vary")
#: Query parameters that only track the visitor.
TRACKING = "utm_[a-z]+|ref|fbclid|gclid|sessionid"
REVISIT_NOT_MODIFIED = "http://netpreserve.org/warc/1.0/revisit/server-not-modified"


def canonical_url(url: Column) -> Column:
    """Host in lower case without www., m. and default ports; no scheme, fragment or tracking
    parameters; no index page, trailing slash or trailing ? and &."""
    u = F.regexp_replace(F.trim(url), "#.*$", "")
    u = F.regexp_replace(u, "^[A-Za-z][A-Za-z0-9+.-]*://", "")
    host = F.regexp_replace(F.regexp_replace(F.lower(F.regexp_extract(u, "^([^/?]*)", 1)), ":(80|443)$", ""), r"^(www|m)\.", "")
    rest = F.regexp_extract(u, "^[^/?]*(.*)$", 1)
    rest = F.regexp_replace(rest, rf"([?&])(({TRACKING})=[^&]*(&|$))+", "$1")
    rest = F.regexp_replace(F.regexp_replace(rest, "[?&]+$", ""), r"(/index)?\.html$", "")
    return F.concat(host, F.regexp_replace(rest, "/+$", ""))


def weak(etag: Column) -> Column:
    return F.regexp_replace(etag, "^W/", "")


def merged_headers(stored: Column, new: Column) -> Column:
    """Stored headers, those of UPDATABLE replaced where the new ones have them (names in any
    case; result in lower case)."""
    low = lambda m: F.transform_keys(F.coalesce(m, F.create_map().cast("map<string,string>")), lambda k, v: F.lower(k))
    allowed = F.map_filter(low(new), lambda k, v: k.isin(*UPDATABLE))
    return F.map_concat(F.map_filter(low(stored), lambda k, v: ~F.map_contains_key(allowed, k)), allowed)


def resolve_revisits(captures: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """captures: capture_id long, url string, captured_at long, revisit boolean, status int,
    etag, last_modified, digest string, headers map. One row per revisit: capture_id, url_key,
    captured_at, response_id, response_at, outcome, headers."""
    fields = ["capture_id", "captured_at", "revisit", "status", "etag", "last_modified", "digest", "headers"]
    rows = captures.select(*fields, canonical_url(F.col("url")).alias("url_key"))
    span = rows.agg(F.min("captured_at").alias("a"), F.max("captured_at").alias("b")).first()
    width = max(1, ((span.b or 0) - (span.a or 0)) // buckets + 1)
    rows = rows.withColumn("_bucket", F.expr(f"cast((captured_at - {span.a or 0}) div {width} as int)"))
    full = (~F.coalesce("revisit", F.lit(False))) & F.coalesce(F.col("status") == 200, F.lit(True)) & F.col("captured_at").isNotNull()
    rows = rows.withColumn("_full", F.when(full, F.struct(F.col("captured_at").alias("at"), F.col("capture_id").alias("id"))))
    per_bucket = rows.groupBy("url_key", "_bucket").agg(F.max("_full").alias("_last"))
    carried = per_bucket.select("url_key", "_bucket", F.max("_last").over(Window.partitionBy("url_key").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)).alias("_before"))
    inside = F.max("_full").over(Window.partitionBy("url_key", "_bucket").orderBy("captured_at").rangeBetween(Window.unboundedPreceding, -1))
    found = (
        rows.withColumn("_inside", inside)
        .where(F.coalesce("revisit", F.lit(False)))
        .join(carried, ["url_key", "_bucket"], "left")
        .withColumn("_hit", F.when(F.col("captured_at").isNotNull(), F.coalesce("_inside", "_before")))
    )
    responses = rows.where(full).groupBy("capture_id", F.col("captured_at").alias("response_at")).agg(F.max_by(F.struct("etag", "last_modified", "digest", "headers"), F.struct("etag", "last_modified", "digest")).alias("_r"))
    answered = (
        found.select(*[c for c in fields if c not in ("revisit", "status")], "url_key", F.col("_hit.id").alias("response_id"), F.col("_hit.at").alias("response_at"))
        .join(responses.withColumnRenamed("capture_id", "response_id"), ["response_id", "response_at"], "left")
    )
    pairs = [(weak(F.col("etag")), weak(F.col("_r.etag"))), (F.col("last_modified"), F.col("_r.last_modified")), (F.col("digest"), F.col("_r.digest"))]
    known = [a.isNotNull() & b.isNotNull() for a, b in pairs]
    clash = [k & (a != b) for k, (a, b) in zip(known, pairs, strict=True)]
    outcome = (
        F.when(F.col("response_id").isNull(), "no_earlier")
        .when(clash[0] | clash[1] | clash[2], "validator_mismatch")
        .when(known[0] | known[1] | known[2], "resolved")
        .otherwise("no_validator")
    )
    merged = F.when(outcome == "resolved", merged_headers(F.col("_r.headers"), F.col("headers")))
    return answered.select("capture_id", "url_key", "captured_at", "response_id", "response_at", outcome.alias("outcome"), merged.alias("headers"))


def parse_warc(data: bytes) -> Iterator[dict]:
    """Response and revisit records of a WARC file (plain, or gzip by record or as a whole), read as
    a stream. What cannot be read gives a record that has only `error`, and reading goes on at the
    next line that begins a record; a broken gzip member ends the file."""
    stream = gzip.GzipFile(fileobj=io.BytesIO(data)) if data[:2] == b"\x1f\x8b" else io.BytesIO(data)
    lost = dict.fromkeys(FIELDS)
    try:
        line = stream.readline()
        while line:
            if line in (b"\r\n", b"\n"):
                line = stream.readline()
                continue
            if not line.startswith(b"WARC/"):
                yield lost | {"error": f"no record begins with {line[:40]!r}"}
                while line and not line.startswith(b"WARC/"):
                    line = stream.readline()
                continue
            fields = {}
            for part in iter(stream.readline, b""):
                if not part.strip():
                    break
                name, _, value = part.decode("utf-8", "replace").partition(":")
                fields[name.strip().lower()] = value.strip()
            size = fields.get("content-length", "")
            if not size.isdecimal():
                yield lost | {"record": fields.get("warc-record-id"), "url": fields.get("warc-target-uri"), "error": f"content length {size[:40]!r}"}
                line = stream.readline()
                while line and not line.startswith(b"WARC/"):
                    line = stream.readline()
                continue
            block = stream.read(int(size))
            if len(block) < int(size):
                yield lost | {"record": fields.get("warc-record-id"), "url": fields.get("warc-target-uri"), "error": "cut off"}
            elif fields.get("warc-type") in ("response", "revisit"):
                yield lost | _capture(fields, block)
            line = stream.readline()
    except (OSError, EOFError, zlib.error) as error:
        yield lost | {"error": f"gzip: {error}"}


FIELDS = ("record", "url", "date", "revisit", "not_modified", "status", "etag", "last_modified", "digest", "headers", "body", "error")


def _capture(fields: dict[str, str], block: bytes) -> dict:
    top, _, body = block.partition(b"\r\n\r\n")
    lines = top.decode("utf-8", "replace").split("\r\n")
    http = {n.strip().lower(): v.strip() for n, _, v in (x.partition(":") for x in lines[1:])}
    code = lines[0].split(" ")[1:2]
    revisit = fields["warc-type"] == "revisit"
    return {
        "record": fields.get("warc-record-id"),
        "url": fields.get("warc-target-uri"),
        "date": fields.get("warc-date"),
        "revisit": revisit,
        "not_modified": fields.get("warc-profile") == REVISIT_NOT_MODIFIED,
        "status": int(code[0]) if code and code[0].isdecimal() and len(code[0]) < 5 else None,
        "etag": http.get("etag"),
        "last_modified": http.get("last-modified"),
        "digest": fields.get("warc-payload-digest"),
        "headers": http,
        "body": None if revisit else body,
    }


def read_warcs(spark: SparkSession, path: str) -> DataFrame:
    """Captures for resolve_revisits() from WARC files, one task's work a file: file, record, url,
    captured_at (seconds; null if the date is none), revisit, not_modified, status, etag,
    last_modified, digest, headers, body, error (null but for what could not be read), and
    capture_id, a hash of file, record and place."""
    schema = "file string, place long, record string, url string, date string, revisit boolean, not_modified boolean, status int, etag string, last_modified string, digest string, headers map<string,string>, body binary, error string"
    arrow = [("file", pa.string()), ("place", pa.int64()), ("record", pa.string()), ("url", pa.string()), ("date", pa.string()), ("revisit", pa.bool_()), ("not_modified", pa.bool_()), ("status", pa.int32()), ("etag", pa.string()), ("last_modified", pa.string()), ("digest", pa.string()), ("headers", pa.map_(pa.string(), pa.string())), ("body", pa.binary()), ("error", pa.string())]

    def work(batches):
        for batch in batches:
            for file, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                held: list[dict] = []
                for place, record in enumerate(parse_warc(data)):
                    headers = record["headers"]
                    held.append(record | {"file": file, "place": place, "headers": None if headers is None else list(headers.items())})
                    if len(held) == 64:
                        yield pa.RecordBatch.from_pylist(held, pa.schema(arrow))
                        held = []
                yield pa.RecordBatch.from_pylist(held, pa.schema(arrow))

    records = spark.read.format("binaryFile").load(path).select("path", "content").mapInArrow(work, schema)
    seconds = F.unix_timestamp(F.try_to_timestamp(F.col("date")))
    return records.withColumn("capture_id", F.xxhash64("file", "record", "place")).withColumn("captured_at", seconds).drop("place", "date")


def captures_of_pages(pages: DataFrame) -> DataFrame:
    """The page table as a crawl history: up to six captures of each page's URL, PERIOD ticks apart
    from the next page's. In order: a revisit before the first response (every fourth page); a
    response; a revisit with its weak entity tag; a server error, a response with other content, or
    nothing (by the id modulo 3); a revisit with the first response's tag and Last-Modified; and a
    revisit with its digest only or with no validator (every fifth page)."""
    text = F.coalesce("html", F.lit(""))
    tag = lambda d: F.concat(F.lit('"'), F.substring(d, 1, 12), F.lit('"'))
    row = pages.select(F.col("page_id").cast("long").alias("p"), "url", F.md5(text).alias("d"), F.md5(F.concat(text, F.lit("later"))).alias("d2"), F.length(text).alias("n"))
    row = row.withColumn("modified", F.concat(F.lit("day "), F.col("p") % 7))
    none = F.lit(None).cast("string")

    def capture(k: int, when: Column, status: Column, etag: Column = none, modified: Column = none, digest: Column = none) -> Column:
        at = PERIOD * F.col("p") + k
        full = status == 200
        headers = F.map_filter(
            F.create_map(
                *(F.lit("Content-Type"), F.when(full, "text/html")),
                *(F.lit("Content-Length"), F.when(full, F.col("n").cast("string")).otherwise("0")),
                *(F.lit("ETag"), etag),
                *(F.lit("Last-Modified"), modified),
                *(F.lit("Date"), at.cast("string")),
                *(F.lit("Cache-Control"), F.when(status == 304, F.lit("max-age=60"))),
            ),
            lambda name, value: value.isNotNull(),
        )
        fields = {"capture_id": PERIOD * F.col("p") + k, "captured_at": at, "revisit": status == 304, "status": status, "etag": etag, "last_modified": modified, "digest": digest, "headers": headers}
        return F.when(when, F.struct(*(c.alias(x) for x, c in fields.items())))

    first, second, third = tag(F.col("d")), tag(F.col("d2")), F.col("p") % 3
    made = F.array(
        capture(0, F.col("p") % 4 == 3, F.lit(304), first),
        capture(1, F.lit(True), F.lit(200), first, F.col("modified"), F.col("d")),
        capture(2, F.lit(True), F.lit(304), F.concat(F.lit("W/"), first)),
        capture(3, third < 2, F.when(third == 0, 503).otherwise(200), F.when(third == 1, second), digest=F.when(third == 1, F.col("d2"))),
        capture(4, F.lit(True), F.lit(304), first, F.col("modified")),
        capture(5, F.lit(True), F.lit(304), digest=F.when(F.col("p") % 5 != 0, F.col("d"))),
    )
    return row.select("url", F.explode(F.filter(made, lambda c: c.isNotNull())).alias("c")).select("url", "c.*")


def op1_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = resolve_revisits(captures_of_pages(table(spark, sf_dir, "pages").select("page_id", "url", "html")))
    shown = F.concat_ws("; ", F.transform(F.array_sort(F.map_entries("headers")), lambda e: F.concat(e.key, F.lit(": "), e.value)))
    page = lambda c: F.floor(F.col(c) / PERIOD)
    return found.select(page("capture_id").alias("page_id"), "capture_id", "url_key", "captured_at", "response_id", page("response_id").alias("response_page_id"), "response_at", "outcome", F.when(F.col("headers").isNotNull(), shown).alias("merged_headers"))


#: Written without the operator's patterns: URLs are taken apart by their separators.
OP1_SQL = f"""
WITH cut AS (
  SELECT page_id AS p, coalesce(html, '') AS html, split_part(trim(url), '#', 1) AS u FROM pages
), bare AS (
  SELECT p, html, CASE WHEN contains(u, '://') THEN substr(u, strpos(u, '://') + 3) ELSE u END AS u FROM cut
), parts AS (
  SELECT p, html, split_part(split_part(u, '/', 1), '?', 1) AS host, u FROM bare
), named AS (
  SELECT p, html, lower(host) AS host, split_part(substr(u, length(host) + 1), '?', 1) AS path,
         list_filter(string_split(substr(u, length(split_part(u, '?', 1)) + 2), '&'),
                     lambda x: x <> '' AND NOT (contains(x, '=') AND (starts_with(x, 'utm_') OR split_part(x, '=', 1) IN ('ref', 'fbclid', 'gclid', 'sessionid')))) AS asked
  FROM parts
), shorter AS (
  SELECT p, html, CASE WHEN ends_with(host, ':443') THEN left(host, -4) WHEN ends_with(host, ':80') THEN left(host, -3) ELSE host END AS host,
         path || CASE WHEN len(asked) > 0 THEN '?' || array_to_string(asked, '&') ELSE '' END AS rest
  FROM named
), k AS (
  SELECT p, md5(html) AS d, md5(html || 'later') AS d2, length(html) AS n, '"' || left(md5(html), 12) || '"' AS tag, '"' || left(md5(html || 'later'), 12) || '"' AS tag2, 'day ' || (p % 7) AS modified,
         CASE WHEN starts_with(host, 'www.') THEN substr(host, 5) WHEN starts_with(host, 'm.') THEN substr(host, 3) ELSE host END
         || rtrim(CASE WHEN ends_with(rest, '/index.html') THEN left(rest, -11) WHEN ends_with(rest, '.html') THEN left(rest, -5) ELSE rest END, '/') AS url_key
  FROM shorter
), full_answers AS (
  SELECT {PERIOD} * p + 1 AS id, url_key, tag, modified, d, n FROM k
  UNION ALL
  SELECT {PERIOD} * p + 3, url_key, tag2, NULL, d2, n FROM k WHERE p % 3 = 1
), revisits AS (
  SELECT {PERIOD} * p AS id, url_key, tag AS etag, NULL AS modified, NULL AS d FROM k WHERE p % 4 = 3
  UNION ALL SELECT {PERIOD} * p + 2, url_key, 'W/' || tag, NULL, NULL FROM k
  UNION ALL SELECT {PERIOD} * p + 4, url_key, tag, modified, NULL FROM k
  UNION ALL SELECT {PERIOD} * p + 5, url_key, NULL, NULL, CASE WHEN p % 5 <> 0 THEN d END FROM k
), met AS (
  SELECT v.*, f.id AS response_id, f.tag AS f_tag, f.modified AS f_modified, f.n,
         CASE WHEN replace(v.etag, 'W/', '') <> f.tag OR v.modified <> f.modified OR v.d <> f.d THEN true ELSE false END AS clash,
         (v.etag IS NOT NULL) OR (v.modified IS NOT NULL AND f.modified IS NOT NULL) OR (v.d IS NOT NULL) AS comparable
  FROM revisits v ASOF LEFT JOIN full_answers f ON v.url_key = f.url_key AND v.id > f.id
), judged AS (
  SELECT *, CASE WHEN response_id IS NULL THEN 'no_earlier' WHEN clash THEN 'validator_mismatch' WHEN comparable THEN 'resolved' ELSE 'no_validator' END AS outcome FROM met
)
SELECT id // {PERIOD} AS page_id, id AS capture_id, url_key, id AS captured_at, response_id, response_id // {PERIOD} AS response_page_id, response_id AS response_at, outcome,
       CASE WHEN outcome = 'resolved' THEN 'cache-control: max-age=60; content-length: ' || n || '; content-type: text/html; date: ' || id || '; etag: ' || coalesce(etag, f_tag)
            || coalesce('; last-modified: ' || coalesce(modified, f_modified), '') END AS merged_headers
FROM judged
"""
