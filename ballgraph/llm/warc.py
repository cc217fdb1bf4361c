"""Web-archive records: parsing, writing, and resolving "not modified" revisits.

A revisit record says that a page was fetched again and had not changed. It is resolved to the
latest earlier full response of the same canonical URL (an as-of join), the validators of both are
checked, and the headers that a 304 answer may update replace those of the response.

The as-of join works on distinct instants of a URL, after partial aggregation, and in two steps:
inside time buckets of like size, and from bucket to bucket by each bucket's last response. A URL with very many
captures is so spread over up to ``BUCKETS`` window groups, and no payload is moved.
"""

from __future__ import annotations

import gzip
import io
import zlib

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

BUCKETS = 256
#: The headers that a 304 answer may update.
PERMITTED = ["cache-control", "content-location", "date", "etag", "expires", "vary"]
RESOLVED, MISMATCH, UNCHECKED, MISSING = "resolved", "mismatch", "unchecked", "missing"
RECORDS = "record_id long, url string, ts long, kind string, headers map<string,string>, payload binary"


def canonical_url(url: Column) -> Column:
    """Host and path of a URL: no scheme, ``www.``, default port or fragment; the host in lower case."""
    bare = F.regexp_replace(F.regexp_replace(F.trim(url), "#.*$", ""), "^[A-Za-z][A-Za-z0-9+.-]*://", "")
    host = F.regexp_replace(F.regexp_replace(F.lower(F.regexp_extract(bare, "^[^/?]*", 0)), "^www[.]", ""), ":(80|443)$", "")
    rest = F.regexp_replace(bare, "^[^/?]*", "")
    return F.concat(host, F.when(F.substring(rest, 1, 1) == "/", rest).otherwise(F.concat(F.lit("/"), rest)))


def _etag(value: Column) -> Column:
    return F.regexp_replace(F.trim(value), "^W/", "")


def _tagged(records: DataFrame) -> DataFrame:
    headers = F.transform_keys(F.coalesce("headers", F.map_from_arrays(F.array().cast("array<string>"), F.array().cast("array<string>"))), lambda k, _: F.lower(k))
    return records.select("record_id", canonical_url(F.col("url")).alias("url_key"), F.col("ts").cast("long").alias("ts"), "kind", headers.alias("headers"))


def _bucket(ts: Column, cuts: list[int]) -> Column:
    """How many of the ascending ``cuts`` are at most ``ts``, by halving: a tree of comparisons as deep as log2 of their number."""
    if not cuts:
        return F.lit(0)

    def count(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        middle = (low + high) // 2
        return F.when(ts < cuts[middle], count(low, middle)).otherwise(count(middle + 1, high))

    return count(0, len(cuts))


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, value: str, buckets: int = BUCKETS) -> DataFrame:
    """``left`` with the ``value`` of the latest row of ``right`` with the same key and a smaller time.

    Buckets are cut at quantiles of all times, so a few wrong ones do not put the others into one bucket.

    ``left`` has ``key`` and ``ts``; ``right`` has one ``value`` (never null) for each key and time.
    Rows with a null key or time stay and get null.
    """
    times = left.select(ts).unionByName(right.select(ts)).where(F.col(ts).isNotNull())
    cuts = times.agg(F.percentile_approx(ts, [k / buckets for k in range(1, buckets)], 100 * buckets).alias("c")).first()["c"] if buckets > 1 else []
    instants = left.select(key, ts, F.lit(None).cast(right.schema[value].dataType).alias(value)).unionByName(right.select(key, ts, value))
    instants = instants.where(F.col(key).isNotNull() & F.col(ts).isNotNull()).groupBy(key, ts).agg(F.max_by(value, F.when(F.col(value).isNotNull(), F.lit(1))).alias(value))
    instants = instants.withColumn("__bucket", _bucket(F.col(ts), sorted(set(cuts or []))))
    near = Window.partitionBy(key, "__bucket").orderBy(ts).rowsBetween(Window.unboundedPreceding, -1)
    inner = instants.withColumn("__near", F.last(value, ignorenulls=True).over(near))
    last = instants.where(F.col(value).isNotNull()).groupBy(key, "__bucket").agg(F.max_by(value, ts).alias("__last"))
    every = instants.select(key, "__bucket").distinct().join(last, [key, "__bucket"], "left")
    before = Window.partitionBy(key).orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    carried = every.select(key, "__bucket", F.last("__last", ignorenulls=True).over(before).alias("__far"))
    found = inner.join(carried, [key, "__bucket"]).select(key, ts, F.coalesce("__near", "__far").alias(value)).where(F.col(value).isNotNull())
    return left.join(found, [key, ts], "left")


def resolve_revisits(records: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """One row for each revisit: ``(record_id, url_key, ts, response_id, status, headers)``.

    ``records`` has ``record_id, url, ts, kind ('response' or 'revisit'), headers`` (names in any
    case); other columns and kinds are ignored. Of responses of one URL at the same time the largest
    id counts, and earlier means strictly earlier. ``status`` is ``resolved`` if the entity tags
    agree (weakly), or, where one side has none, the Last-Modified dates do; ``mismatch`` if they
    differ; ``unchecked`` if the two have no validator in common; ``missing`` (null
    ``response_id``) without an earlier response or with a null URL or time. Headers are merged for
    ``resolved`` and ``unchecked`` revisits, else they are the revisit's own. Repeated rows are kept.
    """
    rows = _tagged(records)
    responses = rows.where("kind = 'response' and url_key is not null and ts is not null")
    responses = responses.groupBy("url_key", "ts").agg(F.max_by(F.struct("record_id", "headers"), "record_id").alias("response"))
    revisits = rows.where("kind = 'revisit'").select("record_id", "url_key", "ts", F.col("headers").alias("own"))
    tied = as_of(revisits, responses, "url_key", "ts", "response", buckets)
    theirs, own = F.col("response.headers"), F.col("own")
    tags, dates = (_etag(own["etag"]), _etag(theirs["etag"])), (own["last-modified"], theirs["last-modified"])
    status = (
        F.when(F.col("response").isNull(), MISSING)
        .when(tags[0].isNotNull() & tags[1].isNotNull(), F.when(tags[0] == tags[1], RESOLVED).otherwise(MISMATCH))
        .when(dates[0].isNotNull() & dates[1].isNotNull(), F.when(dates[0] == dates[1], RESOLVED).otherwise(MISMATCH))
        .otherwise(UNCHECKED)
    )
    allowed = F.map_filter(own, lambda k, _: k.isin(PERMITTED))
    merged = F.map_concat(F.map_filter(theirs, lambda k, _: ~F.map_contains_key(allowed, k)), allowed)
    out = tied.select("record_id", "url_key", "ts", F.col("response.record_id").alias("response_id"), status.alias("status"), "own", merged.alias("merged"))
    return out.select("record_id", "url_key", "ts", "response_id", "status", F.when(F.col("status").isin(RESOLVED, UNCHECKED), F.col("merged")).otherwise(F.col("own")).alias("headers"))


def with_payloads(resolved: DataFrame, records: DataFrame) -> DataFrame:
    """Resolved revisits with the payload of their response."""
    payloads = records.where("kind = 'response'").select(F.col("record_id").alias("response_id"), "payload")
    return resolved.join(payloads, "response_id", "left")


def parse(data: bytes) -> list[tuple]:
    """``(url, ts text, kind, headers, payload)`` of the records in a plain or gzipped archive."""
    if data[:2] == b"\x1f\x8b":
        parts, rest = [], data
        while rest:
            one = zlib.decompressobj(wbits=31)
            parts.append(one.decompress(rest) + one.flush())
            rest = one.unused_data
        data = b"".join(parts)
    out, stream = [], io.BytesIO(data)
    while line := stream.readline():
        if not line.startswith(b"WARC/"):
            continue
        head = _headers(stream)
        block = stream.read(int(head.get("content-length", "0")))
        http, _, payload = block.partition(b"\r\n\r\n")
        own = _headers(io.BytesIO(http.partition(b"\r\n")[2] + b"\r\n\r\n"))
        out.append((head.get("warc-target-uri"), head.get("warc-date"), head.get("warc-type"), own, payload))
    return out


def _headers(stream) -> dict[str, str]:
    out: dict[str, str] = {}
    while (line := stream.readline()) and line.strip():
        name, _, value = line.decode("utf-8", "replace").partition(":")
        out[name.strip().lower()] = value.strip()
    return out


def render(url: str, when: str, kind: str, headers: dict[str, str], payload: bytes, compress: bool = True) -> bytes:
    """One archive record, as a gzip member unless told otherwise."""
    first = b"HTTP/1.1 304 Not Modified\r\n" if kind == "revisit" else b"HTTP/1.1 200 OK\r\n"
    block = first + "".join(f"{k}: {v}\r\n" for k, v in sorted(headers.items())).encode() + b"\r\n" + payload
    head = f"WARC/1.1\r\nWARC-Type: {kind}\r\nWARC-Target-URI: {url}\r\nWARC-Date: {when}\r\nContent-Length: {len(block)}\r\n\r\n".encode()
    record = head + block + b"\r\n\r\n"
    return gzip.compress(record, mtime=0) if compress else record


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """Records of archive files through Spark's binary reader: url, date, kind, headers, payload.

    A file is parsed by one task and held in its memory; archives are customarily cut at 1 GB.
    """

    def run(batches):
        for b in batches:
            rows = [r for data in b.column(0) for r in parse(data.as_py())]
            kinds = [pa.string(), pa.string(), pa.string(), pa.map_(pa.string(), pa.string()), pa.binary()]
            columns = list(zip(*rows)) or [()] * 5
            columns[3] = [list(h.items()) for h in columns[3]]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds)], ["url", "date", "kind", "headers", "payload"])

    files = spark.read.format("binaryFile").load(path).select("content")
    return files.mapInArrow(run, "url string, date string, kind string, headers map<string,string>, payload binary")


def records_of_pages(pages: DataFrame) -> DataFrame:
    """A capture and a later revisit of every page, for a table of pages that has no headers.

    The capture of page p happens at minute p, the revisit a day after it. Its validator is the
    entity tag (weak) or the Last-Modified date, by the first hex digit of the page's md5.
    """
    digest, day = F.md5(F.col("html").cast("binary")), 86_400
    tag, made = F.concat(F.lit('"'), F.substring(digest, 1, 16), F.lit('"')), (F.col("page_id") * 60).cast("string")
    full = F.create_map(F.lit("ETag"), tag, F.lit("Last-Modified"), made, F.lit("Content-Type"), F.lit("text/html"), F.lit("Content-Length"), F.octet_length("html").cast("string"), F.lit("Date"), made)
    later = (F.col("page_id") * 60 + day).cast("string")
    weak = F.create_map(F.lit("ETag"), F.concat(F.lit("W/"), tag), F.lit("Date"), later, F.lit("Content-Type"), F.lit("text/plain"))
    dated = F.create_map(F.lit("Last-Modified"), made, F.lit("Date"), later, F.lit("Content-Type"), F.lit("text/plain"))
    response = F.struct((F.col("page_id") * 2).alias("record_id"), (F.col("page_id") * 60).alias("ts"), F.lit("response").alias("kind"), full.alias("headers"))
    revisit = F.struct((F.col("page_id") * 2 + 1).alias("record_id"), (F.col("page_id") * 60 + day).alias("ts"), F.lit("revisit").alias("kind"), F.when(F.substring(digest, 1, 1) < "8", weak).otherwise(dated).alias("headers"))
    return pages.select("url", F.explode(F.array(response, revisit)).alias("r")).select("r.record_id", "url", "r.ts", "r.kind", "r.headers")


def revisit_report(pages: DataFrame) -> DataFrame:
    """Resolved revisits of all pages, headers as one sorted text."""
    out = resolve_revisits(records_of_pages(pages))
    text = F.array_join(F.array_sort(F.transform(F.map_entries("headers"), lambda e: F.concat(e["key"], F.lit(": "), e["value"]))), "\n")
    return out.select("record_id", "url_key", "ts", "response_id", "status", text.alias("headers"))


ORACLE = """
WITH base AS (
  SELECT page_id, md5(html) AS d, octet_length(encode(html)) AS size,
    regexp_replace(regexp_replace(trim(url), '#.*$', ''), '^[A-Za-z][A-Za-z0-9+.-]*://', '') AS bare FROM pages
), keyed AS (
  SELECT *, regexp_replace(regexp_replace(lower(regexp_extract(bare, '^[^/?]*')), '^www[.]', ''), ':(80|443)$', '') AS host,
    regexp_replace(bare, '^[^/?]*', '') AS rest FROM base
), named AS (
  SELECT page_id, d, size, host || CASE WHEN rest LIKE '/%' THEN rest ELSE '/' || rest END AS url_key FROM keyed
), full_ AS (
  SELECT page_id * 2 AS response_id, url_key, page_id * 60 AS ts, '"' || substr(d, 1, 16) || '"' AS etag, (page_id * 60)::VARCHAR AS made, size FROM named
), again AS (
  SELECT page_id * 2 + 1 AS record_id, url_key, page_id * 60 + 86400 AS ts,
    CASE WHEN substr(d, 1, 1) < '8' THEN '"' || substr(d, 1, 16) || '"' END AS etag,
    CASE WHEN substr(d, 1, 1) >= '8' THEN (page_id * 60)::VARCHAR END AS made FROM named
), tied AS (
  SELECT a.*, f.response_id, f.etag AS f_etag, f.made AS f_made, f.size FROM again a ASOF LEFT JOIN full_ f ON a.url_key = f.url_key AND a.ts > f.ts
), judged AS (
  SELECT *, CASE WHEN response_id IS NULL THEN 'missing' WHEN etag IS NOT NULL THEN CASE WHEN etag = f_etag THEN 'resolved' ELSE 'mismatch' END
    ELSE CASE WHEN made = f_made THEN 'resolved' ELSE 'mismatch' END END AS status FROM tied
)
SELECT record_id, url_key, ts, response_id, status,
  CASE WHEN status = 'resolved' THEN 'content-length: ' || size || chr(10) || 'content-type: text/html' || chr(10) || 'date: ' || ts || chr(10)
      || 'etag: ' || CASE WHEN etag IS NOT NULL THEN 'W/' || etag ELSE f_etag END || chr(10) || 'last-modified: ' || f_made
    ELSE 'content-type: text/plain' || chr(10) || 'date: ' || ts || CASE WHEN etag IS NOT NULL THEN chr(10) || 'etag: W/' || etag ELSE chr(10) || 'last-modified: ' || made END
  END AS headers
FROM judged
"""
