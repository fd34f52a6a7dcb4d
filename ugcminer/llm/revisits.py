"""WARC records, and the resolution of not-modified revisits.

A revisit stands for the latest earlier full response of the same canonical URL, if its validators agree. The as-of
join has two levels: inside (URL, time slot) a running last response, and between the slots of a URL the last response
of an earlier slot. A URL with a third of all captures is thus spread over its slots, and no theta join is needed.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
import zlib
from collections.abc import Iterable, Iterator
from datetime import UTC, datetime

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ugcminer.functions.urls import canonical
from ugcminer.llm.token_counts import slices
from ugcminer.plans.runtime import ship

SLOT = 3600
#: Fixed value: profile of a revisit that the server answered with 304.
NOT_MODIFIED = "http://netpreserve.org/warc/1.1/revisit/server-not-modified"
#: Fields of a 304 that never replace stored ones: about the connection, or about the stored payload (fixed values).
NOT_MERGED = ("connection", "keep-alive", "proxy-authenticate", "proxy-authentication-info", "proxy-authorization", "proxy-connection", "te", "trailer", "transfer-encoding", "upgrade", "content-encoding", "content-length", "content-range", "content-type")
RECORD = T.StructType([
    T.StructField("record_id", T.StringType()), T.StructField("type", T.StringType()), T.StructField("profile", T.StringType()), T.StructField("uri", T.StringType()), T.StructField("ts", T.LongType()), T.StructField("status", T.IntegerType()),
    T.StructField("headers", T.MapType(T.StringType(), T.StringType())), T.StructField("digest", T.StringType()), T.StructField("payload", T.BinaryType()), T.StructField("error", T.StringType()),
])
CHUNK = 1 << 20


class Source:
    """Lines and bytes of a plain file, or of one gzip member, which is inflated as it is read."""

    def __init__(self, data: bytes, at: int = 0, packed: bool = False):
        self.data, self.at, self.held, self.end = data, at, b"", False
        self.inflate = zlib.decompressobj(31) if packed else None

    def _more(self) -> bool:
        if self.end:
            return False
        part = self.data[self.at : self.at + CHUNK]
        if self.inflate is None:
            self.at += len(part)
            self.end = not part
        else:
            out = self.inflate.decompress(part)
            self.at += len(part) - len(self.inflate.unused_data)
            self.end = self.inflate.eof
            if not part and not self.end:
                self.end = True
                raise zlib.error("the member is cut off")
            part = out
        self.held += part
        return True

    def readline(self) -> bytes:
        seen = 0
        while (k := self.held.find(b"\n", seen)) < 0:
            seen = len(self.held)
            if not self._more():
                k = len(self.held) - 1
                break
        line, self.held = self.held[: k + 1], self.held[k + 1 :]
        return line

    def read(self, n: int) -> bytes:
        while len(self.held) < n and self._more():
            pass
        out, self.held = self.held[:n], self.held[n:]
        return out

    def push(self, data: bytes) -> None:
        self.held = data + self.held


def parse_warc(data: bytes) -> Iterator[dict]:
    """Records of a WARC file, plain or gzipped by member, of which one is inflated at a time.

    A broken record gives one row with ``error`` set; reading goes on at the next line that starts a record, or in a
    gzipped file at the next member.
    """
    if data[:2] != b"\x1f\x8b":
        yield from _records(Source(data))
        return
    at = 0
    while at < len(data):
        member = Source(data, at, True)
        try:
            yield from _records(member)
            at = member.at
        except zlib.error as e:
            yield dict.fromkeys(RECORD.names) | {"error": f"{type(e).__name__}: {e}"}
            at += 1
        at = data.find(b"\x1f\x8b\x08", at)
        if at < 0:
            return


def _records(stream: Source) -> Iterator[dict]:
    lost = False
    while line := stream.readline():
        if not line.startswith(b"WARC/"):
            if line.strip() and not lost:
                lost = True
                yield dict.fromkeys(RECORD.names) | {"error": "ValueError: no record starts here"}
            continue
        lost = False
        row = dict.fromkeys(RECORD.names)
        body = b""
        try:
            head = _fields(stream)
            body = stream.read(size := max(0, int(head["content-length"])))
            if len(body) < size:
                raise ValueError("the record is cut off")
            stamp = datetime.fromisoformat(head["warc-date"].replace("Z", "+00:00"))
            row |= {"record_id": head.get("warc-record-id"), "type": head.get("warc-type"), "profile": head.get("warc-profile"), "uri": head.get("warc-target-uri", "").strip("<>") or None, "ts": int(stamp.replace(tzinfo=stamp.tzinfo or UTC).timestamp())}
            row["digest"] = head.get("warc-payload-digest")
            if row["type"] in ("response", "revisit") and body.startswith(b"HTTP/"):
                http = Source(body)
                m = re.match(rb"HTTP/\S+\s+(\d{3})", http.readline())
                row |= {"status": int(m[1]) if m else None, "headers": _fields(http), "payload": http.read(len(body))}
            else:
                row["payload"] = body
            if row["type"] == "response" and row["digest"] is None:
                row["digest"] = "sha1:" + base64.b32encode(hashlib.sha1(row["payload"]).digest()).decode()
        except (ValueError, KeyError) as e:
            stream.push(body)  # a wrong length may have taken in the next records
            lost = True
            yield row | {"error": f"{type(e).__name__}: {e}"}
            continue
        yield row


def _fields(stream: Source) -> dict[str, str]:
    """Header fields up to an empty line: names in lower case, repeated ones joined by commas, folded lines by a space."""
    found: dict[str, str] = {}
    last = None
    while (line := stream.readline()).strip():
        text = line.decode("utf-8", "replace")
        if text[0] in " \t" and last is not None:
            found[last] = f"{found[last]} {text.strip()}".strip()
            continue
        name, _, value = text.partition(":")
        last, value = name.strip().lower(), value.strip()
        found[last] = f"{found[last]}, {value}" if last in found else value
    return found


def warc_bytes(records: Iterable[dict], compress: bool = True) -> bytes:
    """A WARC file of response and revisit rows; what :func:`parse_warc` reads back."""
    out = []
    for r in records:
        head = f"HTTP/1.1 {r['status']} -\r\n" + "".join(f"{k}: {v}\r\n" for k, v in (r["headers"] or {}).items()) + "\r\n"
        body = head.encode() + (r["payload"] or b"")
        stamp = datetime.fromtimestamp(r["ts"], UTC).strftime("%Y-%m-%dT%H:%M:%SZ")
        lead = f"WARC/1.1\r\nWARC-Type: {r['type']}\r\nWARC-Record-ID: {r['record_id']}\r\nWARC-Date: {stamp}\r\nWARC-Target-URI: {r['uri'] or ''}\r\n"
        lead += "".join(f"{name}: {r[key]}\r\n" for name, key in (("WARC-Profile", "profile"), ("WARC-Payload-Digest", "digest")) if r.get(key)) + f"Content-Length: {len(body)}\r\n\r\n"
        record = lead.encode() + body + b"\r\n\r\n"
        out.append(gzip.compress(record) if compress else record)
    return b"".join(out)


def warc_files(records: DataFrame) -> DataFrame:
    """``content``: the records (columns of ``RECORD`` but error; profile may be absent) as gzipped WARC files of one Arrow batch each."""
    ship(records.sparkSession)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "payload", 16 << 20):
                rows = [r | {"headers": dict(r["headers"] or ())} for r in b.to_pylist()]
                yield pa.RecordBatch.from_pydict({"content": pa.array([warc_bytes(rows)], pa.binary())})

    kept = [F.col("record_id").cast("string").alias("record_id"), *(F.col(c) for c in ("type", "profile", "uri", "ts", "status", "headers", "digest") if c in records.columns), F.coalesce("payload", F.lit(b"")).alias("payload")]
    return records.select(*kept).mapInArrow(kernel, "content binary")


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """Records of all WARC files under ``path``; a task holds one file, as it is stored, at a time."""
    return records_of(spark.read.format("binaryFile").load(path).select("content"))


def records_of(files: DataFrame) -> DataFrame:
    """Records (``RECORD``) of WARC files held in a binary column ``content``."""
    ship(files.sparkSession)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                rows: list[dict] = []
                held = 0
                for r in parse_warc(b.column("content")[k].as_py() or b""):
                    rows.append(r | {"headers": list(r["headers"].items()) if r["headers"] is not None else None})
                    held += len(r["payload"] or b"")
                    if held > 16 << 20:
                        yield _batch(rows)
                        rows, held = [], 0
                if rows:
                    yield _batch(rows)

    return files.mapInArrow(kernel, RECORD)


def _batch(rows: list[dict]) -> pa.RecordBatch:
    kinds = {"ts": pa.int64(), "status": pa.int32(), "headers": pa.map_(pa.string(), pa.string()), "payload": pa.binary()}
    return pa.RecordBatch.from_pydict({n: pa.array([r[n] for r in rows], kinds.get(n, pa.string())) for n in RECORD.names})


def merged_headers(stored: Column, fresh: Column) -> Column:
    """The stored fields, replaced and extended by the permitted ones of the 304."""
    new = F.map_filter(F.coalesce(fresh, F.create_map().cast("map<string,string>")), lambda k, _: ~k.isin(*NOT_MERGED))
    old = F.map_filter(F.coalesce(stored, F.create_map().cast("map<string,string>")), lambda k, _: ~F.array_contains(F.map_keys(new), k))
    return F.map_concat(old, new)


def _weak(etag: Column) -> Column:
    return F.regexp_replace(F.trim(etag), "^W/", "")


def resolve_revisits(records: DataFrame, slot: int = SLOT) -> DataFrame:
    """Each revisit with ``response_id``, ``outcome``, merged ``headers``, ``status`` and ``digest`` of what it stands for.

    ``records``: record_id, type, uri, ts, status, headers, digest, and profile if there is one (other columns are not
    read). Outcomes: resolved; mismatch (entity tag differs, or without one the modification date); unconfirmed (the
    revisit names no validator, the response does); missing (no earlier full response); other (the revisit says something
    else than not modified: by its profile, or without one by a status other than 304). Only a resolved revisit takes over
    status, headers and digest. Full responses are those with type response and status 200. Records with a null uri or ts are missing
    their key: such revisits stay missing. Of responses at one moment that with the largest id counts; a response at the
    very moment of the revisit is not earlier. Repeated rows are records of their own.
    """
    full = (F.col("type") == "response") & F.coalesce(F.col("status") == 200, F.lit(False))
    profile = F.col("profile") if "profile" in records.columns else F.lit(None).cast("string")
    unmodified = F.coalesce(F.lower(profile).rlike("/server-not-modified/?$"), F.col("status") == 304, F.lit(False))
    r = records.select("record_id", "type", unmodified.alias("__unmodified"), F.col("uri"), canonical(F.col("uri")).alias("canonical_url"), "ts", "status", "headers", "digest").filter((F.col("type") == "revisit") | full)
    r = r.withColumns({"__full": F.col("type") == "response", "__slot": F.floor(F.col("ts") / slot)})
    body = F.when(F.col("__full") & F.col("ts").isNotNull() & F.col("canonical_url").isNotNull(), F.struct("ts", "record_id", "status", "headers", "digest"))
    r = r.withColumn("__body", body)
    inside = Window.partitionBy("canonical_url", "__slot").orderBy("ts", F.col("__full"), "record_id").rowsBetween(Window.unboundedPreceding, -1)
    # Revisits sort before responses of the same moment, so those are not earlier.
    near = r.withColumn("__near", F.last("__body", ignorenulls=True).over(inside)).filter(~F.col("__full"))
    key = F.struct(F.col("__body")["ts"].alias("a"), F.col("__body")["record_id"].alias("b"))
    slots = r.groupBy("canonical_url", "__slot").agg(F.max_by("__body", key).alias("__last"))
    before = Window.partitionBy("canonical_url").orderBy("__slot").rowsBetween(Window.unboundedPreceding, -1)
    carry = slots.select(F.col("canonical_url").alias("__u"), F.col("__slot").alias("__k"), F.last("__last", ignorenulls=True).over(before).alias("__carry"))
    j = near.join(carry, (F.col("canonical_url") == F.col("__u")) & (F.col("__slot") == F.col("__k")), "left").withColumn("__hit", F.coalesce("__near", "__carry"))
    hit = F.col("__hit")
    said, had = F.col("headers"), hit["headers"]
    etag, date = said["etag"], said["last-modified"]
    agrees = F.when(etag.isNotNull(), _weak(etag) == _weak(had["etag"])).when(date.isNotNull(), F.trim(date) == F.trim(had["last-modified"]))
    none = etag.isNull() & date.isNull()
    bare = had["etag"].isNull() & had["last-modified"].isNull()
    outcome = F.when(~F.col("__unmodified"), "other").when(hit.isNull(), "missing").when(none & bare, "resolved").when(none, "unconfirmed").when(F.coalesce(agrees, F.lit(False)), "resolved").otherwise("mismatch")
    j = j.withColumn("outcome", outcome)
    ok = F.col("outcome") == "resolved"
    return j.select("record_id", "canonical_url", "ts", "outcome", F.when(F.col("__unmodified"), hit["record_id"]).alias("response_id"), F.when(ok, hit["status"]).otherwise(F.col("status")).alias("status"), F.when(ok, merged_headers(had, said)).otherwise(said).alias("headers"), F.when(ok, hit["digest"]).alias("digest"))


def page_captures(pages: DataFrame) -> DataFrame:
    """Capture records of every page: a response, a revisit under a variant of its URL, and a later response.

    Times, gaps and which validators the revisit names come from digests of the URL, so each outcome occurs.
    """
    seed = F.conv(F.substring(F.md5(F.coalesce("url", F.lit(""))), 1, 6), 16, 10).cast("long")
    digest = F.md5(F.coalesce("html", F.lit("")))
    d = pages.select("page_id", "url", seed.alias("s"), digest.alias("g"), F.octet_length(F.coalesce("html", F.lit(""))).cast("string").alias("n"))
    d = d.withColumns({"t": F.lit(1_700_000_000) + F.col("s") % 1_000_000, "e": F.concat(F.lit('"'), F.substring("g", 1, 16), F.lit('"')), "m": (F.col("s") % 1000).cast("string")})
    variant = F.concat(F.when(F.col("s") % 2 == 0, F.lit("http://")).otherwise(F.lit("https://")), F.regexp_replace("url", "^[a-z]+://", ""), F.when(F.col("url").contains("#"), F.lit("")).otherwise(F.lit("#again")))
    pairs = lambda *kv: F.map_from_arrays(F.array(*map(F.lit, kv[::2])), F.array(*kv[1::2]))
    case = F.col("s") % 5
    first = F.struct((F.col("page_id") * 3).alias("record_id"), F.lit("response").alias("type"), F.col("url").alias("uri"), F.col("t").alias("ts"), F.lit(200).alias("status"), pairs("etag", F.col("e"), "last-modified", F.col("m"), "content-length", F.col("n"), "cache-control", F.lit("max-age=60")).alias("headers"), F.col("g").alias("digest"))
    named = F.map_filter(pairs("etag", F.when(case == 0, F.col("e")).when(case == 1, F.concat(F.lit("W/"), F.col("e"))).when(case == 2, F.lit('"other"')), "last-modified", F.when(case == 3, F.col("m"))), lambda _, v: v.isNotNull())
    again = F.struct((F.col("page_id") * 3 + 1).alias("record_id"), F.lit("revisit").alias("type"), variant.alias("uri"), (F.col("t") + F.when(F.col("s") % 7 == 0, -1).otherwise(1 + F.col("s") % 100_000)).alias("ts"), F.lit(304).alias("status"), F.map_concat(pairs("cache-control", F.lit("max-age=600"), "content-length", F.lit("0")), named).alias("headers"), F.lit(None).cast("string").alias("digest"))
    later = F.struct((F.col("page_id") * 3 + 2).alias("record_id"), F.lit("response").alias("type"), F.col("url").alias("uri"), (F.col("t") + 200_000).alias("ts"), F.lit(200).alias("status"), pairs("etag", F.lit('"later"'), "content-length", F.col("n")).alias("headers"), F.md5("g").alias("digest"))
    return d.select(F.explode(F.array(first, again, later)).alias("r")).select("r.*")


def warc_captures(pages: DataFrame) -> DataFrame:
    """:func:`page_captures` after being written as WARC files and read back; ids are numbers again."""
    html = pages.select(F.col("page_id").alias("p"), F.coalesce("html", F.lit("")).cast("binary").alias("payload"))
    made = page_captures(pages).withColumn("p", F.floor(F.col("record_id") / 3)).join(html, "p").withColumn("payload", F.when(F.col("type") == "response", F.col("payload"))).drop("p")
    read = records_of(warc_files(made.withColumn("profile", F.when(F.col("type") == "revisit", F.lit(NOT_MODIFIED)))))
    return read.filter("error IS NULL").withColumn("record_id", F.col("record_id").cast("long"))


def revisit_report(pages: DataFrame, through_files: bool = False) -> DataFrame:
    """One row for each revisit, the merged headers as sorted lines; with ``through_files`` the records are read from WARC bytes."""
    r = resolve_revisits(warc_captures(pages) if through_files else page_captures(pages))
    lines = F.array_join(F.sort_array(F.transform(F.map_entries("headers"), lambda e: F.concat(e["key"], F.lit(": "), e["value"]))), "\n")
    return r.select("record_id", "canonical_url", "ts", "outcome", "response_id", "status", lines.alias("headers"), "digest")


ORACLE = """
WITH d AS (SELECT page_id, url, ('0x' || substr(md5(coalesce(url, '')), 1, 6))::BIGINT AS s, md5(coalesce(html, '')) AS g, strlen(coalesce(html, ''))::VARCHAR AS n FROM pages),
x AS (SELECT *, 1700000000 + s % 1000000 AS t, '"' || substr(g, 1, 16) || '"' AS e, (s % 1000)::VARCHAR AS m, s % 5 AS k FROM d),
f AS (SELECT page_id * 3 AS record_id, url AS uri, t AS ts, e AS etag, m AS lm, n, 'max-age=60' AS cc, g AS digest FROM x
      UNION ALL SELECT page_id * 3 + 2, url, t + 200000, '"later"', NULL, n, NULL, md5(g) FROM x),
v AS (SELECT page_id * 3 + 1 AS record_id, CASE WHEN s % 2 = 0 THEN 'http://' ELSE 'https://' END || regexp_replace(url, '^[a-z]+://', '') || CASE WHEN contains(url, '#') THEN '' ELSE '#again' END AS uri,
             t + CASE WHEN s % 7 = 0 THEN -1 ELSE 1 + s % 100000 END AS ts, CASE k WHEN 0 THEN e WHEN 1 THEN 'W/' || e WHEN 2 THEN '"other"' END AS etag, CASE WHEN k = 3 THEN m END AS lm FROM x),
p AS (SELECT uri, regexp_replace(trim(uri), '#.*$', '') AS b FROM (SELECT uri FROM f UNION SELECT uri FROM v)),
c AS (SELECT uri, lower(regexp_replace(regexp_extract(b, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?]*)', 1), ':(?:80|443)?$', '')) || regexp_replace(regexp_extract(b, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?]*([^?]*)', 1), '/+$', '')
             || CASE WHEN len(q) > 0 THEN '?' || array_to_string(list_sort(q), '&') ELSE '' END AS canonical_url
      FROM (SELECT uri, b, list_filter(string_split(regexp_extract(b, '\\?(.*)$', 1), '&'), lambda z: z <> '' AND NOT regexp_matches(z, '^(?:utm_[a-z]+|fbclid|gclid|ref)(?:=|$)')) AS q FROM p)),
j AS (SELECT v.record_id, c.canonical_url, v.ts, v.etag, v.lm, max_by(h, (h.ts, h.record_id)) FILTER (WHERE h.ts < v.ts) AS h
      FROM v JOIN c ON v.uri = c.uri LEFT JOIN (SELECT f.*, c.canonical_url FROM f JOIN c ON f.uri = c.uri) h ON h.canonical_url = c.canonical_url GROUP BY 1, 2, 3, 4, 5),
o AS (SELECT *, CASE WHEN h IS NULL THEN 'missing' WHEN etag IS NULL AND lm IS NULL THEN 'unconfirmed' WHEN etag IS NOT NULL THEN CASE WHEN regexp_replace(etag, '^W/', '') = h.etag THEN 'resolved' ELSE 'mismatch' END
                  WHEN lm = h.lm THEN 'resolved' ELSE 'mismatch' END AS outcome FROM j)
SELECT record_id, canonical_url, ts, outcome, h.record_id AS response_id, CASE WHEN outcome = 'resolved' THEN 200 ELSE 304 END::INTEGER AS status,
       CASE WHEN outcome = 'resolved' THEN array_to_string(list_filter(['cache-control: max-age=600', 'content-length: ' || h.n, 'etag: ' || coalesce(etag, h.etag), 'last-modified: ' || coalesce(lm, h.lm)], lambda z: z IS NOT NULL), chr(10))
            ELSE array_to_string(list_filter(['cache-control: max-age=600', 'content-length: 0', 'etag: ' || etag, 'last-modified: ' || lm], lambda z: z IS NOT NULL), chr(10)) END AS headers,
       CASE WHEN outcome = 'resolved' THEN h.digest END AS digest
FROM o
"""
