"""WARC records: reading, writing, and resolution of not-modified revisits.

A revisit record with status 304 repeats no payload. It is joined as-of to the latest earlier full
response of its canonical url, its validators are checked against that response, and the headers
that a 304 may update are merged over the stored ones. The as-of join looks back first inside a time
bucket of a url and then over the last response of each earlier bucket, so the captures of one hot
url are spread over many tasks instead of one.

Defined results: at equal times a response comes before a revisit and the larger record id counts as
the later response. A revisit with a null url or time is ``no_response``, as is one without an earlier
response. Validators: entity tags are compared first (weakly), else dates of last change; a
difference makes ``changed``, agreement ``resolved``, nothing to compare ``unchecked`` (the response is
still named). Repeated records each get a result. Header names are compared in lower case; of
repeated names the first counts. An empty table gives an empty table.
"""

from __future__ import annotations

import gzip
import io
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Headers that a 304 response never updates in a stored response.
NEVER_MERGED = ("connection", "content-encoding", "content-length", "content-md5", "content-range", "content-type", "keep-alive", "proxy-authenticate", "proxy-authorization", "te", "trailer", "transfer-encoding", "upgrade")
BUCKET_SECONDS = 3600
RECORD = "record_id long, url string, ts timestamp, kind string, status int, headers map<string,string>, payload binary"


def canonical_url(url: Column) -> Column:
    """Scheme-free url: lower-case host without a leading ``www.`` and default port, path without a trailing slash, no fragment, no ``utm_`` parameters, the others sorted."""
    rest = F.regexp_replace(F.regexp_replace(url, r"(?s)#.*$", ""), r"(?s)^[A-Za-z][A-Za-z0-9+.-]*://", "")
    host = F.regexp_replace(F.regexp_replace(F.lower(F.regexp_extract(rest, r"(?s)^([^/?]*)", 1)), r"^www\.", ""), r":(80|443)$", "")
    path = F.regexp_replace(F.regexp_extract(rest, r"(?s)^[^/?]*([^?]*)", 1), r"/+$", "")
    query = F.array_sort(F.filter(F.split(F.regexp_extract(rest, r"(?s)\?(.*)$", 1), "&"), lambda p: (p != "") & ~F.startswith(p, F.lit("utm_"))))
    return F.concat(host, path, F.when(F.size(query) > 0, F.concat(F.lit("?"), F.array_join(query, "&"))).otherwise(F.lit("")))


def _lowered(headers: Column) -> Column:
    pairs = F.transform(F.map_entries(headers), lambda e: F.struct(F.lower(e["key"]).alias("key"), e["value"].alias("value")))
    first = F.filter(pairs, lambda e, i: ~F.exists(F.slice(pairs, F.lit(1), i), lambda o: o["key"] == e["key"]))
    return F.map_from_entries(F.coalesce(first, F.array().cast("array<struct<key:string,value:string>>")))


def merge_headers(stored: Column, fresh: Column) -> Column:
    """``stored`` with the permitted headers of ``fresh`` written over it; both with lower-case names."""
    allowed = F.map_filter(fresh, lambda k, v: ~k.isin(*NEVER_MERGED))
    return F.map_concat(F.map_filter(stored, lambda k, v: ~F.map_contains_key(allowed, k)), allowed)


def resolve_revisits(records: DataFrame, bucket_seconds: int = BUCKET_SECONDS) -> DataFrame:
    """(record_id, source_id, state, headers) for every revisit in ``records`` (columns of ``RECORD``; the payload is not read)."""
    at = F.unix_micros("ts")
    seen = records.where(F.col("kind").isin("response", "revisit")).select(
        "record_id", canonical_url(F.col("url")).alias("url"), at.alias("at"), F.floor(at / (bucket_seconds * 1_000_000)).alias("bucket"),
        (F.col("kind") == "revisit").alias("again"), _lowered(F.col("headers")).alias("headers"),
    )
    full = F.when(~F.col("again"), F.struct("at", "record_id", "headers"))
    known = seen.where("url is not null and at is not null").withColumn("full", full)
    place = ["url", "bucket"]
    inside = known.withColumn("near", F.expr("last(full, true) over (partition by url, bucket order by at, again, record_id rows between unbounded preceding and current row)"))
    lasts = known.where("not again").groupBy(*place).agg(F.max_by("full", F.struct("at", "record_id")).alias("full"))
    buckets = known.where("again").select(*place).distinct().join(lasts, place, "full_outer")
    carried = buckets.withColumn("far", F.expr("last(full, true) over (partition by url order by bucket rows between unbounded preceding and 1 preceding)")).select(*place, "far")
    met = inside.where("again").join(carried, place, "left").select("record_id", "headers", F.coalesce("near", "far").alias("full"))
    lost = seen.where("again and (url is null or at is null)").select("record_id", "headers", F.lit(None).cast(met.schema["full"].dataType).alias("full"))
    tag = lambda h: F.regexp_replace(h["etag"], r"^W/", "")
    mine, theirs = F.col("headers"), F.col("full.headers")
    date, stored_date = mine["last-modified"], theirs["last-modified"]
    by_tag = F.when(tag(mine).isNotNull() & tag(theirs).isNotNull(), tag(mine) == tag(theirs))
    same = F.coalesce(by_tag, F.when(date.isNotNull() & stored_date.isNotNull(), date == stored_date))
    state = F.when(F.col("full").isNull(), "no_response").when(same.isNull(), "unchecked").when(same, "resolved").otherwise("changed")
    both = met.unionByName(lost).withColumn("state", state)
    held = F.col("state").isin("resolved", "unchecked")
    return both.select("record_id", F.when(held, F.col("full.record_id")).alias("source_id"), "state", F.when(held, merge_headers(theirs, mine)).otherwise(mine).alias("headers"))


def parse_records(data: bytes) -> Iterator[tuple[dict, dict, int | None, bytes]]:
    """WARC headers, HTTP headers, HTTP status and payload of every record in a file's bytes (gzip or plain)."""
    stream = io.BufferedReader(gzip.GzipFile(fileobj=io.BytesIO(data))) if data[:2] == b"\x1f\x8b" else io.BytesIO(data)
    while line := stream.readline():
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError("not a WARC record")
        head = _fields(stream)
        body = stream.read(int(head.get("content-length", 0)))
        if head.get("content-type", "").startswith("application/http"):
            top, _, payload = body.partition(b"\r\n\r\n")
            inner = io.BytesIO(top + b"\r\n\r\n")
            first = inner.readline().split()
            yield head, _fields(inner), int(first[1]) if len(first) > 1 and first[1].isdigit() else None, payload
        else:
            yield head, {}, None, body


def _fields(stream) -> dict[str, str]:
    out: dict[str, str] = {}
    while (line := stream.readline()).strip():
        name, _, value = line.decode("utf-8", "replace").partition(":")
        out.setdefault(name.strip().lower(), value.strip())
    return out


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """Records (columns of ``RECORD``) of WARC files; a file is read by one task, so files should be of the usual size of about 1 GB or less."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for data in batch.column("content").to_pylist():
                for head, http, status, payload in parse_records(data):
                    row = [head.get("warc-record-id"), head.get("warc-target-uri"), head.get("warc-date"), head.get("warc-type"), status, list(http.items()), payload]
                    kinds = [pa.string()] * 4 + [pa.int32(), pa.map_(pa.string(), pa.string()), pa.binary()]
                    yield pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(row, kinds)], ["rid", "url", "date", "kind", "status", "headers", "payload"])

    raw = spark.read.format("binaryFile").load(path).select("content").mapInArrow(parse, "rid string, url string, date string, kind string, status int, headers map<string,string>, payload binary")
    number = F.coalesce(F.regexp_extract("rid", r"urn:record:(-?\d+)", 1).try_cast("long"), F.xxhash64("rid"))
    return raw.select(number.alias("record_id"), "url", F.try_to_timestamp("date").alias("ts"), "kind", "status", "headers", "payload")


def format_record(record_id: int, url: str, ts: str, kind: str, status: int, headers: dict[str, str], payload: bytes) -> bytes:
    """One WARC record, compressed as a gzip member of its own."""
    http = f"HTTP/1.1 {status} -\r\n".encode() + b"".join(f"{k}: {v}\r\n".encode() for k, v in headers.items()) + b"\r\n" + payload
    head = f"WARC/1.1\r\nWARC-Type: {kind}\r\nWARC-Record-ID: <urn:record:{record_id}>\r\nWARC-Target-URI: {url}\r\nWARC-Date: {ts}\r\nContent-Type: application/http\r\nContent-Length: {len(http)}\r\n\r\n".encode()
    return gzip.compress(head + http + b"\r\n\r\n", mtime=0)
