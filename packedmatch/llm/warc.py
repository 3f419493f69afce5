"""WARC: records of web archives, and not-modified revisits resolved by an as-of join.

A `revisit` record says that a server answered "not modified"; its body is that of the latest earlier full response
to the same URL; full are responses with status 200 (or a null one, where the log does not tell it), so partial answers, errors
and redirects in between are passed over. URLs are made canonical, the latest earlier response is found by an as-of join, the validators (ETag, else
Last-Modified, else payload digest) are compared, and the answer's headers are merged: those that a not-modified
answer may update replace the stored ones, the others stay as stored.

The as-of join has no task that holds a whole URL: time is cut into ranges, the last response before a range comes
from sums over (URL, range), and only rows of one range meet in a window.

Defined results: a revisit without an earlier response is `unresolved`, one whose validators differ is `mismatch`, one that has no
validator in common is `unverified` (body taken from the response); ties in time go to the smaller record id; a null URL
never matches; repeated revisits are resolved each, repeated responses count once, and a response without an id answers nothing; header names match
in any case and stay as they are written. `resolve_revisits` gives the revisits that have a URL and a time,
`resolve_all` (which the query uses) every revisit: those without a URL or a time are `unresolved`.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Header fields of the stored response that a not-modified answer may update.
UPDATABLE = ("age", "cache-control", "content-location", "date", "etag", "expires", "last-modified", "vary", "warning")
#: Query parameters that do not tell pages apart.
TRACKING = ("fbclid", "gclid", "ref", "sessionid", "sid")


def canonical_url(url: Column) -> Column:
    """Lower-case scheme and host without `www.` and default port, no fragment, no tracking parameters, sorted parameters, no last slash."""
    bare = F.regexp_replace(F.trim(url), "#.*$", "")
    scheme_less = F.regexp_replace(bare, "^(?i)https?://", "")
    host = F.regexp_replace(F.regexp_replace(F.lower(F.regexp_extract(scheme_less, r"^([^/?]*)", 1)), r":(80|443)$", ""), r"^www\.", "")
    rest = F.regexp_replace(scheme_less, r"^[^/?]*", "")
    path = F.regexp_replace(F.regexp_replace(rest, r"\?.*$", ""), "/+$", "")
    query = F.regexp_extract(rest, r"\?(.*)$", 1)
    kept = F.array_sort(F.filter(F.split(query, "&"), lambda p: (p != "") & ~F.lower(F.regexp_replace(p, "=.*$", "")).rlike("^(utm_.*|" + "|".join(TRACKING) + ")$")))
    return F.concat(host, path, F.when(F.size(kept) > 0, F.concat(F.lit("?"), F.array_join(kept, "&"))).otherwise(F.lit("")))


_RECORD_START = re.compile(rb"WARC/1\.[01]\r\n")


def unpacked(data: bytes) -> bytes:
    """The bytes of a file of gzip members (as far as they are whole), or of a plain one."""
    if data[:2] != b"\x1f\x8b":
        return data
    out = []
    while data[:2] == b"\x1f\x8b":
        member = zlib.decompressobj(31)
        try:
            out.append(member.decompress(data))
        except zlib.error:
            break
        data = member.unused_data
    return b"".join(out)


def parse_records(data: bytes) -> Iterator[dict]:
    """Records of a WARC file, compressed or not: header fields (lower-case names) and block.

    Bytes that are no record are passed over up to the next record; a record cut off by the end of the file is left out.
    """
    data, at = unpacked(data), 0
    while (m := _RECORD_START.search(data, at)) and (end := data.find(b"\r\n\r\n", m.end() - 2)) >= 0:
        fields = {}
        for line in data[m.end() : end].split(b"\r\n"):
            if line:
                k, _, v = line.partition(b":")
                fields[k.strip().decode("utf-8", "replace").lower()] = v.strip().decode("utf-8", "replace")
        length = fields.get("content-length", "0")
        start, n = end + 4, int(length) if length.isascii() and length.isdigit() else 0
        if start + n > len(data):
            return
        yield {"fields": fields, "block": data[start : start + n]}
        at = start + n


def format_record(fields: dict[str, str], block: bytes) -> bytes:
    head = "".join(f"{k}: {v}\r\n" for k, v in fields.items() if k.lower() != "content-length")
    return f"WARC/1.1\r\n{head}Content-Length: {len(block)}\r\n\r\n".encode() + block + b"\r\n\r\n"


def split_http(block: bytes) -> tuple[int, dict[str, str], bytes]:
    """(status, header fields by lower-case name, body) of an HTTP response."""
    head, _, body = block.partition(b"\r\n\r\n")
    first, *lines = head.split(b"\r\n")
    status = int(first.split()[1]) if len(first.split()) > 1 and first.split()[1].isdigit() else 0
    return status, {k.strip().decode("utf-8", "replace").lower(): v.strip().decode("utf-8", "replace") for k, _, v in (x.partition(b":") for x in lines)}, body


RECORD = "record_id string, record_type string, url string, ts long, status int, headers map<string,string>, body string"


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """Records of WARC files, plain or gzip (RECORD); one task a file, a file at a time."""
    files = spark.read.format("binaryFile").load(path).select("content")

    def run(batches):
        import pyarrow as pa

        for b in batches:
            for data in b.column("content").to_pylist():
                rows = []
                for n, r in enumerate(parse_records(data)):
                    f = r["fields"]
                    status, headers, body = split_http(r["block"])
                    stamp = re.sub(r"\D", "", f.get("warc-date", ""))[:14] or "0"
                    rows.append({"record_id": f.get("warc-record-id", str(n)), "record_type": f.get("warc-type"), "url": f.get("warc-target-uri"), "ts": int(stamp), "status": status, "headers": list(headers.items()), "body": body.decode("utf-8", "replace")})
                if rows:
                    kinds = pa.schema([("record_id", pa.string()), ("record_type", pa.string()), ("url", pa.string()), ("ts", pa.int64()), ("status", pa.int32()), ("headers", pa.map_(pa.string(), pa.string())), ("body", pa.string())])
                    yield pa.RecordBatch.from_pylist(rows, schema=kinds)

    return files.mapInArrow(run, RECORD)


def _full(records: DataFrame) -> Column:
    """Whether a record is a full response; never null."""
    status = F.col("status") if "status" in records.columns else F.lit(None)
    return F.coalesce((F.col("record_type") == "response") & F.coalesce(status == 200, F.lit(True)), F.lit(False))


def resolve_revisits(records: DataFrame, ranges: int = 64) -> DataFrame:
    """Each revisit that has a URL and a time, with the response it repeats: (record_id, url_key, ts, source_id, resolution, merged headers, body).

    `records` has record_id, record_type, url, ts, headers, body and status or not (others are passed over).
    """
    keyed = records.select("record_id", "record_type", "ts", "headers", _full(records).alias("_answer"), canonical_url(F.col("url")).alias("url_key"))
    span = keyed.agg(F.min("ts"), F.max("ts"), F.count(F.lit(1))).first()
    ranges = max(ranges, span[2] >> 17)  # a URL that holds very many records is cut finer
    low, width = (span[0] or 0), max(1, -(-((span[1] or 0) - (span[0] or 0) + 1) // ranges))
    timed = keyed.where("url_key is not null and ts is not null").withColumn("_range", F.floor((F.col("ts") - low) / width))
    # only what orders and names a response travels through the windows; (ts, -id order) ties: the smaller id is later in the order
    full = F.col("_answer") & F.col("record_id").isNotNull()
    last = timed.where(full).groupBy("url_key", "_range").agg(F.max("ts").alias("_t"), F.min_by("record_id", F.struct(-F.col("ts"), F.col("record_id"))).alias("_i"))
    revisits = timed.where(F.col("record_type") == "revisit").select("record_id", "url_key", "ts", "_range", "headers")
    asked = revisits.select("url_key", "_range").distinct()
    steps = last.select("url_key", "_range", "_t", "_i", F.lit(1).alias("_full")).unionByName(asked.select("url_key", "_range", F.lit(None).cast("long").alias("_t"), F.lit(None).cast("string").alias("_i"), F.lit(0).alias("_full")))
    earlier = Window.partitionBy("url_key").orderBy("_range").rangeBetween(Window.unboundedPreceding, -1)
    carried = steps.withColumn("_before", F.max(F.when(F.col("_full") == 1, F.struct("_range", "_t", "_i"))).over(earlier)).where("_full = 0").select(F.col("url_key").alias("_u"), F.col("_range").alias("_r"), F.struct(F.col("_before._t").alias("t"), F.col("_before._i").alias("i")).alias("_before"))
    within = Window.partitionBy("url_key", "_range").orderBy("ts", F.when(full, 1).otherwise(0), F.desc("record_id")).rowsBetween(Window.unboundedPreceding, -1)
    near = timed.withColumn("_near", F.last(F.when(full, F.struct(F.col("ts").alias("t"), F.col("record_id").alias("i"))), ignorenulls=True).over(within)).where(F.col("record_type") == "revisit").select("record_id", "url_key", "ts", "_range", "headers", "_near")
    found = near.join(carried, (F.col("url_key") == F.col("_u")) & (F.col("_range") == F.col("_r"))).withColumn("_source", F.coalesce("_near", "_before")).withColumn("source_id", F.col("_source.i"))
    # a response is told by id, URL and time; rows that repeat one count once
    stored = records.where(_full(records) & F.col("record_id").isNotNull()).select(F.col("record_id").alias("_sid"), canonical_url(F.col("url")).alias("_su"), F.col("ts").alias("_st"), F.col("headers").alias("_stored"), F.col("body").alias("_body"))
    stored = stored.where("_su is not null and _st is not null").dropDuplicates(["_sid", "_su", "_st"])
    out = found.join(stored, (F.col("source_id") == F.col("_sid")) & (F.col("url_key") == F.col("_su")) & (F.col("_source.t") == F.col("_st")), "left")

    def field(headers, name):
        """The value under a name, whatever its case."""
        return F.regexp_replace(F.get(F.map_values(F.map_filter(headers, lambda k, _: F.lower(k) == name)), F.lit(0)), "^W/", "")

    def agrees(name):
        mine, theirs = field("headers", name), field("_stored", name)
        return F.when(mine.isNotNull() & theirs.isNotNull(), mine == theirs)

    same = F.coalesce(agrees("etag"), agrees("last-modified"), agrees("digest"))
    resolution = F.when(F.col("source_id").isNull(), "unresolved").when(same, "resolved").when(same.isNull(), "unverified").otherwise("mismatch")
    usable = resolution.isin("resolved", "unverified")
    allowed = F.map_filter("headers", lambda k, _: F.lower(k).isin(*UPDATABLE))
    replaced = F.transform(F.map_keys(allowed), F.lower)
    merged = F.when(usable, F.map_concat(F.map_filter("_stored", lambda k, _: ~F.array_contains(replaced, F.lower(k))), allowed))
    return out.select("record_id", "url_key", "ts", "source_id", resolution.alias("resolution"), merged.alias("headers"), F.when(usable, F.col("_body")).alias("body"))


def resolve_all(records: DataFrame, ranges: int = 64) -> DataFrame:
    """Every revisit, as `resolve_revisits` gives it; those that have no URL or no time are unresolved."""
    found = resolve_revisits(records, ranges)
    blank = {"source_id": F.lit(None), "resolution": F.lit("unresolved"), "headers": F.lit(None), "body": F.lit(None)}
    revisits = records.where(F.col("record_type") == "revisit").select("record_id", canonical_url(F.col("url")).alias("url_key"), "ts")
    lone = revisits.where("url_key is null or ts is null").select("record_id", "url_key", "ts", *[v.cast(found.schema[k].dataType).alias(k) for k, v in blank.items()])
    return found.unionByName(lone)


def capture_log(pages: DataFrame, delay: int = 2001) -> DataFrame:
    """A crawl log of the pages: each is fetched in full at 2 x page_id and asked for again `delay` later, when the server
    answers "not modified" with the validators of the page's own body (another page of the same canonical URL may have been fetched between)."""
    etag = F.concat(F.lit('"'), F.md5("html"), F.lit('"'))
    full = pages.select(F.concat(F.lit("r"), F.col("page_id")).alias("record_id"), F.lit("response").alias("record_type"), "url", (F.col("page_id") * 2).cast("long").alias("ts"), F.create_map(F.lit("etag"), etag, F.lit("date"), (F.col("page_id") * 2).cast("string"), F.lit("content-type"), F.lit("text/html")).alias("headers"), F.col("html").alias("body"))
    again = pages.select(F.concat(F.lit("v"), F.col("page_id")).alias("record_id"), F.lit("revisit").alias("record_type"), F.regexp_replace("url", "^http:", "https:").alias("url"), (F.col("page_id") * 2 + delay).cast("long").alias("ts"), F.create_map(F.lit("etag"), etag, F.lit("date"), (F.col("page_id") * 2 + delay).cast("string"), F.lit("content-type"), F.lit("text/plain")).alias("headers"), F.lit(None).cast("string").alias("body"))
    return full.unionByName(again)


def op9_revisit_resolution(spark: SparkSession, sf_dir: str) -> DataFrame:
    log = capture_log(spark.read.parquet(f"{sf_dir}/pages.parquet"))
    out = resolve_all(log)
    return out.select("record_id", "url_key", "ts", "source_id", "resolution", F.col("headers")["etag"].alias("etag"), F.col("headers")["date"].alias("date"), F.col("headers")["content-type"].alias("content_type"), F.md5("body").alias("body_md5"))


OP9_SQL = r"""
WITH u AS (
  SELECT page_id, html, regexp_replace(regexp_replace(trim(url), '#.*$', ''), '^https?://', '', 'i') AS s FROM pages),
p AS (
  SELECT page_id, html,
    regexp_replace(regexp_replace(lower(regexp_extract(s, '^([^/?]*)', 1)), ':(80|443)$', ''), '^www\.', '') AS host,
    regexp_replace(regexp_replace(regexp_replace(s, '^[^/?]*', ''), '\?.*$', ''), '/+$', '') AS path,
    list_sort(list_filter(string_split(regexp_extract(regexp_replace(s, '^[^/?]*', ''), '\?(.*)$', 1), '&'),
      lambda x: x <> '' AND NOT regexp_full_match(lower(regexp_replace(x, '=.*$', '')), 'utm_.*|fbclid|gclid|ref|sessionid|sid'))) AS q
  FROM u),
k AS (SELECT page_id, html, host || path || CASE WHEN len(q) > 0 THEN '?' || array_to_string(q, '&') ELSE '' END AS url_key FROM p),
v AS (SELECT 'v' || page_id AS record_id, url_key, page_id * 2 + 2001 AS ts, '"' || md5(html) || '"' AS etag FROM k),
r AS (SELECT 'r' || page_id AS sid, url_key, page_id * 2 AS ts, '"' || md5(html) || '"' AS etag, html FROM k),
j AS (SELECT v.*, r.sid, r.etag AS stored, r.html FROM v ASOF LEFT JOIN r ON v.url_key = r.url_key AND v.ts > r.ts)
SELECT record_id, url_key, ts, sid AS source_id,
  CASE WHEN sid IS NULL THEN 'unresolved' WHEN etag = stored THEN 'resolved' ELSE 'mismatch' END AS resolution,
  CASE WHEN etag = stored THEN etag END AS etag,
  CASE WHEN etag = stored THEN CAST(ts AS VARCHAR) END AS date,
  CASE WHEN etag = stored THEN 'text/html' END AS content_type,
  CASE WHEN etag = stored THEN md5(html) END AS body_md5
FROM j
"""
