"""Revisit records of web archives resolved to the response that they repeat.

A server that answers "not modified" leaves a revisit record without content.
It stands for the latest earlier full response of the same canonical URL, if the
validators agree: strong or weak entity tags are compared without their W/, else
the dates of last modification; with neither on both sides the answer counts as
`unchecked`. A resolved revisit has the response's headers, replaced by its own
where a 304 may update them (all but those that describe the stored content).

The as-of join is a running "last response" by URL. A URL may hold any share of
the records, so time is cut at quantiles: a URL's records of one slice are one
window, and the last response before a slice comes from one row for each URL and
slice. No window holds more than about 1/slices of all records, but for equal
times.

Defined results: records without URL or time resolve to nothing (`no_earlier`);
a URL that is no absolute http(s) URL is its own canonical form; responses of the
revisit's own time are not earlier; of equal times the larger record_id is the
latest; null header maps are empty; other columns are ignored; an empty table
gives no rows. Repeated records are resolved each.
"""

from __future__ import annotations

import gzip
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

#: Header fields that a 304 must not change in what is stored (fixed values, RFC 9111 and RFC 9110).
KEPT_HEADERS = ["content-encoding", "content-length", "content-range", "content-type", "transfer-encoding"]
_URL = r"^([A-Za-z][A-Za-z0-9+.-]*)://([^/?#:]*)(:[0-9]*)?([^?#]*)(\?[^#]*)?"
RECORD_SCHEMA = "record_id string, kind string, url string, ts timestamp, status int, headers map<string,string>, payload binary"


def canonical_url(url: Column) -> Column:
    """Scheme and host in lower case, no fragment, no default port, path at least /."""
    part = lambda i: F.regexp_extract(url, _URL, i)
    scheme, port = F.lower(part(1)), part(3)
    default = ((scheme == "http") & port.isin(":80", ":")) | ((scheme == "https") & port.isin(":443", ":"))
    whole = F.concat(scheme, F.lit("://"), F.lower(part(2)), F.when(default, "").otherwise(port), F.when(part(4) == "", "/").otherwise(part(4)), part(5))
    return F.when(F.regexp_like(url, F.lit(r"^(?i)https?://")), whole).otherwise(url)


def _tag(headers: Column, name: str) -> Column:
    return F.regexp_replace(F.element_at(headers, name), r"^W/", "")


def resolve(records: DataFrame, slices: int = 64) -> DataFrame:
    """One row for each revisit: (record_id, canonical_url, ts, outcome, refers_to, status, headers).

    records: record_id, kind ('response' or 'revisit'), url, ts, status and
    headers (a map with names in lower case).
    """
    base = records.select("record_id", "kind", canonical_url(F.col("url")).alias("canonical_url"), "ts", "status", F.coalesce("headers", F.create_map().cast("map<string,string>")).alias("headers"))
    marks = base.where("ts IS NOT NULL").select(F.percentile_approx(F.unix_micros(F.col("ts").cast("timestamp")), F.array(*[F.lit(i / slices) for i in range(1, slices)]), F.lit(1000)).alias("q")).first()
    cut = F.array(*[F.lit(x) for x in sorted(set((marks.q if marks else None) or []))]).cast("array<bigint>")
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    full = (F.col("kind") == "response") & (F.coalesce("status", F.lit(200)) == 200) & F.col("ts").isNotNull() & F.col("canonical_url").isNotNull()
    answer = F.when(full, F.struct("ts", "record_id", "headers"))
    placed = base.withColumn("slice", F.coalesce(F.size(F.filter(cut, lambda x: x < at)), F.lit(0))).withColumn("answer", answer)
    # records of one time see only what is earlier: the window ends before its own time
    micros = F.coalesce(at, F.lit(-(1 << 62)))
    inside = Window.partitionBy("canonical_url", "slice").orderBy(micros).rangeBetween(Window.unboundedPreceding, -1)
    newest = lambda c: F.max_by(c, F.struct(c["ts"], c["record_id"]))
    seen = placed.withColumn("near", newest(F.col("answer")).over(inside))
    ends = placed.where("answer IS NOT NULL").groupBy("canonical_url", "slice").agg(newest(F.col("answer")).alias("last"))
    asked = placed.where("kind = 'revisit'").select("canonical_url", "slice").distinct()
    before = Window.partitionBy("canonical_url").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    carried = ends.join(asked, ["canonical_url", "slice"], "full").withColumn("far", F.last("last", ignorenulls=True).over(before)).select("canonical_url", "slice", "far")
    found = seen.where("kind = 'revisit'").join(carried, ["canonical_url", "slice"], "left").withColumn("hit", F.when(F.col("ts").isNotNull(), F.coalesce("near", "far")))
    mine, theirs = F.col("headers"), F.col("hit.headers")
    tags = _tag(mine, "etag"), _tag(theirs, "etag")
    dates = F.element_at(mine, "last-modified"), F.element_at(theirs, "last-modified")
    both_tags, both_dates = tags[0].isNotNull() & tags[1].isNotNull(), dates[0].isNotNull() & dates[1].isNotNull()
    outcome = F.when(F.col("hit").isNull(), "no_earlier").when(both_tags, F.when(tags[0] == tags[1], "resolved").otherwise("mismatch")).when(both_dates, F.when(dates[0] == dates[1], "resolved").otherwise("mismatch")).otherwise("unchecked")
    allowed = F.map_filter(mine, lambda k, _: ~k.isin(KEPT_HEADERS))
    merged = F.map_concat(F.map_filter(theirs, lambda k, _: ~F.array_contains(F.map_keys(allowed), k)), allowed)
    good = F.col("outcome").isin("resolved", "unchecked")
    return found.withColumn("outcome", outcome).select("record_id", "canonical_url", "ts", "outcome", F.when(good, F.col("hit.record_id")).alias("refers_to"), F.when(good, F.lit(200)).otherwise(F.col("status")).alias("status"), F.when(good, merged).otherwise(mine).alias("headers"))


def parse(data: bytes) -> Iterator[dict]:
    """Records of one WARC file, plain or compressed record by record.

    Of HTTP messages, the status, headers (names in lower case) and payload.
    """
    if data[:2] == b"\x1f\x8b":
        data = gzip.decompress(data)
    at = 0
    while (at := data.find(b"WARC/", at)) >= 0:
        stop = data.find(b"\r\n\r\n", at)
        if stop < 0:
            return
        head = _fields(data[at:stop])
        size = int(head.get("content-length", "0"))
        body = data[stop + 4 : stop + 4 + size]
        at = stop + 4 + size
        row = {"record_id": head.get("warc-record-id"), "kind": head.get("warc-type"), "url": head.get("warc-target-uri"), "ts": head.get("warc-date"), "status": None, "headers": {}, "payload": body}
        if body[:5] == b"HTTP/":
            http, _, payload = body.partition(b"\r\n\r\n")
            row |= {"status": int(http.split(None, 2)[1]), "headers": _fields(http), "payload": payload}
        yield row


def _fields(block: bytes) -> dict[str, str]:
    lines = block.decode("utf-8", "replace").replace("\r\n ", " ").replace("\r\n\t", " ").split("\r\n")[1:]
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines) if k.strip()}


def serialise(rows: list[dict]) -> bytes:
    """A WARC file of such records, as `parse` reads them."""
    out = []
    for r in rows:
        http = b""
        if r["status"] is not None:
            http = f"HTTP/1.1 {r['status']} \r\n".encode() + "".join(f"{k}: {v}\r\n" for k, v in r["headers"].items()).encode() + b"\r\n"
        body = http + r["payload"]
        head = f"WARC/1.1\r\nWARC-Type: {r['kind']}\r\nWARC-Record-ID: {r['record_id']}\r\nWARC-Target-URI: {r['url']}\r\nWARC-Date: {r['ts']}\r\nContent-Length: {len(body)}\r\n\r\n"
        out.append(head.encode() + body + b"\r\n\r\n")
    return b"".join(out)


def read(spark: SparkSession, path: str) -> DataFrame:
    """The records of WARC files, found by Spark's own reader of whole files."""
    common.ship(spark)
    schema = pa.schema([("record_id", pa.string()), ("kind", pa.string()), ("url", pa.string()), ("ts", pa.string()), ("status", pa.int32()), ("headers", pa.map_(pa.string(), pa.string())), ("payload", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for content in batch.column("content"):
                some = []
                for row in parse(content.as_py()):
                    some.append(row | {"headers": list(row["headers"].items())})
                    if len(some) >= 500:
                        yield pa.RecordBatch.from_pylist(some, schema=schema)
                        some = []
                if some:
                    yield pa.RecordBatch.from_pylist(some, schema=schema)

    raw = spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, RECORD_SCHEMA.replace("ts timestamp", "ts string"))
    return raw.withColumn("ts", F.to_timestamp("ts"))


def captures_of(pages: DataFrame) -> DataFrame:
    """A log of captures of the table `pages`: each page is fetched in full and,
    an odd number of seconds later, asked for again by a spelling of its URL that
    differs in case and fragment; every fifth time the server has a new tag."""
    key = F.col("page_id").cast("long")
    url = F.col("url")
    ts = F.timestamp_seconds(F.lit(1_700_000_000) + key * 2)
    tag = F.concat(F.lit('"'), F.substring(F.md5(F.coalesce("html", F.lit(""))), 1, 16), F.lit('"'))
    size = F.char_length(F.coalesce("html", F.lit(""))).cast("string")
    response = pages.select(F.concat(F.lit("r"), key).alias("record_id"), F.lit("response").alias("kind"), url.alias("url"), ts.alias("ts"), F.lit(200).alias("status"), F.create_map(F.lit("etag"), tag, F.lit("content-type"), F.lit("text/html"), F.lit("content-length"), size, F.lit("cache-control"), F.lit("max-age=60")).alias("headers"))
    later = F.timestamp_seconds(F.lit(1_700_000_001) + key * 2 + (key % 7) * 1000)
    spelled = F.concat(F.upper(F.regexp_extract(url, _URL, 1)), F.lit("://"), F.upper(F.regexp_extract(url, _URL, 2)), F.regexp_extract(url, _URL, 3), F.regexp_extract(url, _URL, 4), F.regexp_extract(url, _URL, 5), F.lit("#again"))
    asked = F.when(key % 5 == 0, F.lit('"changed"')).otherwise(F.concat(F.lit("W/"), tag))
    revisit = pages.select(F.concat(F.lit("v"), key).alias("record_id"), F.lit("revisit").alias("kind"), spelled.alias("url"), later.alias("ts"), F.lit(304).alias("status"), F.create_map(F.lit("etag"), asked, F.lit("content-length"), F.lit("0"), F.lit("cache-control"), F.concat(F.lit("max-age="), key)).alias("headers"))
    return response.union(revisit)


def digest(resolved: DataFrame) -> DataFrame:
    """Resolved revisits with their headers as sorted text."""
    text = F.array_join(F.transform(F.array_sort(F.map_keys("headers")), lambda k: F.concat(k, F.lit("="), F.element_at("headers", k))), ";")
    return resolved.select("record_id", "canonical_url", F.unix_seconds("ts").alias("seconds"), "outcome", "refers_to", "status", text.alias("headers"))


ORACLE = r"""
WITH parts AS (
  SELECT page_id, coalesce(html, '') AS html, url,
         regexp_extract(url, '^([A-Za-z][A-Za-z0-9+.-]*)://([^/?#:]*)(:[0-9]*)?([^?#]*)(\?[^#]*)?', 1) AS scheme,
         regexp_extract(url, '^([A-Za-z][A-Za-z0-9+.-]*)://([^/?#:]*)(:[0-9]*)?([^?#]*)(\?[^#]*)?', 2) AS host,
         regexp_extract(url, '^([A-Za-z][A-Za-z0-9+.-]*)://([^/?#:]*)(:[0-9]*)?([^?#]*)(\?[^#]*)?', 3) AS port,
         regexp_extract(url, '^([A-Za-z][A-Za-z0-9+.-]*)://([^/?#:]*)(:[0-9]*)?([^?#]*)(\?[^#]*)?', 4) AS path,
         regexp_extract(url, '^([A-Za-z][A-Za-z0-9+.-]*)://([^/?#:]*)(:[0-9]*)?([^?#]*)(\?[^#]*)?', 5) AS query
  FROM pages),
named AS (
  SELECT page_id, '"' || substr(md5(html), 1, 16) || '"' AS tag, CAST(length(html) AS VARCHAR) AS size,
         lower(scheme) || '://' || lower(host)
         || CASE WHEN (lower(scheme) = 'http' AND port IN (':80', ':')) OR (lower(scheme) = 'https' AND port IN (':443', ':')) THEN '' ELSE port END
         || CASE WHEN path = '' THEN '/' ELSE path END || query AS canonical_url
  FROM parts),
responses AS (SELECT 'r' || page_id AS rid, canonical_url, 1700000000 + page_id * 2 AS t, tag, size FROM named),
revisits AS (
  SELECT page_id, 'v' || page_id AS record_id, canonical_url, 1700000001 + page_id * 2 + (page_id % 7) * 1000 AS t,
         CASE WHEN page_id % 5 = 0 THEN '"changed"' ELSE 'W/' || tag END AS asked
  FROM named),
ranked AS (
  SELECT v.*, r.rid, r.tag, r.size, row_number() OVER (PARTITION BY v.record_id ORDER BY r.t DESC, r.rid DESC) AS n
  FROM revisits v LEFT JOIN responses r ON v.canonical_url = r.canonical_url AND r.t < v.t)
SELECT record_id, canonical_url, CAST(t AS BIGINT) AS seconds,
       CASE WHEN rid IS NULL THEN 'no_earlier' WHEN replace(asked, 'W/', '') = tag THEN 'resolved' ELSE 'mismatch' END AS outcome,
       CASE WHEN replace(asked, 'W/', '') = tag THEN rid END AS refers_to,
       CASE WHEN replace(asked, 'W/', '') = tag THEN 200 ELSE 304 END AS status,
       CASE WHEN replace(asked, 'W/', '') = tag
            THEN 'cache-control=max-age=' || page_id || ';content-length=' || size || ';content-type=text/html;etag=' || asked
            ELSE 'cache-control=max-age=' || page_id || ';content-length=0;etag=' || asked END AS headers
FROM ranked WHERE n = 1
"""
