"""WARC records: not-modified revisits resolved to the response they stand for.

A revisit that the server answered with "not modified" holds no payload. It is joined, by canonical URL, to the latest earlier
full response; it counts only if a validator agrees, and the headers that such an answer may renew
are merged into those of the response. Payloads stay where they are: the join carries ids, validators and headers.
"""

from __future__ import annotations

import datetime as dt
import gzip
import math
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from octmat.sources.shared import table, written

#: Headers that a not-modified answer may renew (HTTP caching): fixed values.
RENEWED = ("cache-control", "content-location", "date", "etag", "expires", "vary")
#: Rows of one URL that one task may order; more are divided by time.
ROWS_A_BLOCK = 200_000
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
RECORD = "record_id string, kind string, url string, date timestamp, status int, payload_digest string, headers map<string,string>, payload binary, profile string, damaged long, file string"
#: Bytes that are inflated at once, and of payloads in a batch.
PIECE = 1 << 20
BATCH_BYTES = 32 << 20
#: What the profile of a not-modified revisit ends with (the WARC format): a fixed value.
NOT_MODIFIED = "server-not-modified"


def canonical(url: Column) -> Column:
    """Host in lower case without "www.", a default port or the scheme; path without a last slash; query sorted, without utm_ fields; no fragment. Null where there is no host."""
    host = F.regexp_replace(F.translate(F.regexp_extract(url, "://([^/?#]*)", 1), UPPER, LOWER), r"^www[0-9]*\.|:(80|443)$", "")
    path = F.regexp_replace(F.regexp_extract(url, "://[^/?#]*([^?#]*)", 1), "/+$", "")
    fields = F.filter(F.split(F.regexp_extract(url, r"://[^?#]*\?([^#]*)", 1), "&"), lambda x: (x != "") & ~x.startswith("utm_"))
    query = F.array_join(F.array_sort(fields), "&")
    return F.when(host != "", F.concat(host, F.when(path == "", F.lit("/")).otherwise(path), F.when(query == "", F.lit("")).otherwise(F.concat(F.lit("?"), query))))


def weak(tag: Column) -> Column:
    """An entity tag for weak comparison."""
    return F.regexp_replace(F.trim(tag), "^W/", "")


def resolve(records: DataFrame, rows_a_block: int = ROWS_A_BLOCK) -> DataFrame:
    """One row a revisit of ``records`` (record_id, kind 'response' or 'revisit', url, date timestamp, status, payload_digest, headers with lower-case names).

    Gives record_id, canonical_url, response_id, response_digest, outcome and headers. ``outcome`` is ``resolved`` (an entity
    tag agrees by weak comparison, or there is none and Last-Modified agrees), ``mismatch``, ``no_validator``,
    ``no_response`` or ``other_profile``, that of a revisit which isn't a not-modified answer: its ``profile``, where there is that column, is another,
    or without one its status is neither null nor 304; it stands for no response. All but the first keep null response_digest and the revisit's own headers. A response is full with status 200; earlier means
    a smaller date, or an equal one and a smaller record_id. Rows without url or date are never an answer and find none.
    Repeated rows give repeated results; null headers are empty; an empty table gives an empty result; further columns are left out.
    """
    profile = F.col("profile") if "profile" in records.columns else F.lit(None).cast("string")
    modified = F.coalesce(~F.rtrim(profile, F.lit("/")).endswith(NOT_MODIFIED), F.coalesce(F.col("status"), F.lit(304)) != 304)
    base = records.select("record_id", "kind", "url", "date", "status", "payload_digest", modified.alias("other"), F.coalesce("headers", F.create_map().cast("map<string,string>")).alias("headers"))
    base = base.withColumn("canonical_url", canonical(F.col("url"))).drop("url")
    revisit = F.col("kind") == "revisit"
    full = (F.col("kind") == "response") & (F.col("status") == 200)
    usable = F.col("canonical_url").isNotNull() & F.col("date").isNotNull()
    base = base.where(revisit | (full & usable))
    rows = written(base, "captures")
    n = rows.where(usable).groupBy("canonical_url").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    lo, hi = rows.agg(F.min(F.unix_micros("date")), F.max(F.unix_micros("date"))).first()
    blocks = max(1, math.ceil(n / rows_a_block))
    width = max(1, ((hi or 0) - (lo or 0)) // blocks + 1)
    rows = rows.withColumn("block", F.coalesce(F.floor((F.unix_micros("date") - F.lit(lo or 0)) / width), F.lit(-1)))
    # rows that cannot be joined are spread by their id
    url = F.when(usable, F.concat(F.lit("u"), F.col("canonical_url"))).otherwise(F.concat(F.lit("-"), F.coalesce("record_id", F.lit("")).cast("string")))
    rows = rows.withColumn("by", url)
    answer = F.struct("date", "record_id", "payload_digest", "headers")
    carried = rows.where(full & usable).groupBy("by", "block").agg(F.max_by(answer, F.struct("date", "record_id")).alias("last"))
    marks = rows.select("by", "block").distinct().join(carried, ["by", "block"], "left")
    before = Window.partitionBy("by").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    marks = marks.select("by", "block", F.last("last", True).over(before).alias("carried"))
    here = Window.partitionBy("by", "block").orderBy("date", "record_id", F.when(full, 1).otherwise(0)).rowsBetween(Window.unboundedPreceding, -1)
    found = rows.withColumn("found", F.last(F.when(full & usable, answer), True).over(here)).where(revisit)
    found = found.join(marks, ["by", "block"], "left").withColumn("found", F.when(~F.col("other"), F.coalesce("found", "carried")))
    own, theirs = F.col("headers"), F.col("found.headers")
    tag, seen = own["etag"], own["last-modified"]
    agrees = F.when(tag.isNotNull(), F.coalesce(weak(tag) == weak(theirs["etag"]), F.lit(False))).when(seen.isNotNull(), F.coalesce(seen == theirs["last-modified"], F.lit(False)))
    outcome = F.when(F.col("other"), "other_profile").when(F.col("found").isNull(), "no_response").when(agrees.isNull(), "no_validator").when(agrees, "resolved").otherwise("mismatch")
    renewed = F.map_filter(own, lambda k, v: k.isin(*RENEWED))
    merged = F.map_concat(F.map_filter(theirs, lambda k, v: ~F.array_contains(F.map_keys(renewed), k)), renewed)
    found = found.withColumn("outcome", outcome)
    yes = F.col("outcome") == "resolved"
    return found.select(
        "record_id",
        "canonical_url",
        F.col("found.record_id").alias("response_id"),
        F.when(yes, F.col("found.payload_digest")).alias("response_digest"),
        "outcome",
        F.when(yes, merged).otherwise(own).alias("headers"),
    )


def captures(pages: DataFrame) -> DataFrame:
    """Records of a crawl of ``pages`` (page_id, url, html): each page a response in its minute, and half an hour later a revisit of its URL.

    The revisit's entity tag is the page's own, so it agrees as long as no later capture of the same canonical URL stands between; of
    every seven, one has Last-Modified only and one has no validator. Fixed rules on page_id, so reruns agree.
    """
    start = F.lit(1_704_067_200)
    at = start + F.col("page_id") * 60
    tag = F.concat(F.lit('"'), F.substring(F.md5(F.encode(F.coalesce("html", F.lit("")), "UTF-8")), 1, 16), F.lit('"'))
    day = F.floor(at / 86400).cast("string")
    response = pages.select(
        (F.col("page_id") * 2).alias("record_id"), F.lit("response").alias("kind"), "url", F.timestamp_seconds(at).alias("date"), F.lit(200).alias("status"),
        F.sha2(F.encode(F.coalesce("html", F.lit("")), "UTF-8"), 256).alias("payload_digest"),
        F.create_map(F.lit("etag"), tag, F.lit("last-modified"), day, F.lit("date"), at.cast("string"), F.lit("content-type"), F.lit("text/html"), F.lit("content-length"), F.octet_length(F.coalesce("html", F.lit(""))).cast("string")).alias("headers"),
    )
    later = (at + 1800).cast("string")
    kind = F.pmod("page_id", F.lit(7))
    headers = (
        F.when(kind == 5, F.create_map(F.lit("last-modified"), day, F.lit("date"), later, F.lit("content-length"), F.lit("0")))
        .when(kind == 6, F.create_map(F.lit("date"), later))
        .otherwise(F.create_map(F.lit("etag"), F.concat(F.lit("W/"), tag), F.lit("date"), later, F.lit("expires"), later, F.lit("content-length"), F.lit("0")))
    )
    revisit = pages.select((F.col("page_id") * 2 + 1).alias("record_id"), F.lit("revisit").alias("kind"), "url", F.timestamp_seconds(at + 1800).alias("date"), F.lit(304).alias("status"), F.lit(None).cast("string").alias("payload_digest"), headers.alias("headers"))
    return response.unionByName(revisit)


def _inflated(data: bytes) -> Iterator[bytes | None]:
    """The bytes of gzip members, or the plain bytes, in pieces; None where a member is damaged, behind which the next one is sought."""
    if data[:2] != b"\x1f\x8b":
        yield from (data[i : i + PIECE] for i in range(0, len(data), PIECE))
        return
    at = 0
    while at >= 0:
        inflater, i = zlib.decompressobj(31), at
        try:
            while i < len(data) and not inflater.eof:
                yield inflater.decompress(data[i : i + PIECE], PIECE)
                while inflater.unconsumed_tail:
                    yield inflater.decompress(inflater.unconsumed_tail, PIECE)
                i += PIECE
        except zlib.error:
            pass
        at = min(i, len(data)) - len(inflater.unused_data) if inflater.eof else at + 1
        if inflater.eof and not data[at:].strip(b"\0"):
            return
        if not inflater.eof or data[at : at + 2] != b"\x1f\x8b":
            yield None
            at = data.find(b"\x1f\x8b\x08", at)


class _Stream:
    """Lines and blocks of pieces of bytes; what is held is a block and a piece. ``broken`` is set where None stands among the pieces: there a line or block ends."""

    def __init__(self, pieces: Iterator[bytes | None]):
        self.pieces, self.held, self.broken, self.ended = pieces, b"", False, False

    def line(self) -> bytes | None:
        """None at the end of all."""
        parts = [self.held]
        while b"\n" not in parts[-1]:
            got = self._next()
            if got is None:
                self.held = b""
                whole = b"".join(parts)
                return None if self.ended and not whole else whole
            parts.append(got)
        whole = b"".join(parts)
        end = whole.index(b"\n") + 1
        self.held = whole[end:]
        return whole[:end]

    def take(self, n: int) -> bytes:
        parts, size = [self.held], len(self.held)
        while size < n and (got := self._next()) is not None:
            parts.append(got)
            size += len(got)
        whole = b"".join(parts)
        self.held = whole[n:]
        return whole[:n]

    def _next(self) -> bytes | None:
        """The next piece; None at a break, until ``broken`` is taken back, and at the end."""
        if self.broken or self.ended:
            return None
        got = next((x for x in self.pieces if x is None or x), b"")
        self.broken, self.ended = got is None, got == b""
        return got or None

    def fields(self) -> dict[str, str]:
        out: dict[str, str] = {}
        while (line := self.line()) and line.strip():
            name, _, value = line.decode("utf-8", "replace").partition(":")
            out[name.strip().lower()] = value.strip()
        return out


def parse(data: bytes) -> Iterator[tuple]:
    """Records of a WARC file's bytes (plain, or gzip by record), one after the other: the columns of RECORD but the file.

    What is damaged (a gzip member, a header without a length, lines that begin no record) is left out and reading goes on at the next record;
    ``damaged`` of a record is how many such places stand before it. If the last ones are damaged, a last row says so with null columns.
    """
    stream, damaged, lost = _Stream(_inflated(data)), 0, False
    while (line := stream.line()) is not None:
        if stream.broken:
            stream.broken, damaged, lost = False, damaged + 1, False
            continue
        if not line.strip():
            continue
        if not re.match(rb"WARC/\d", line):
            damaged, lost = damaged + (not lost), True
            continue
        head = stream.fields()
        size = head.get("content-length", "")
        body = stream.take(int(size)) if size.isdecimal() else b""
        if not size.isdecimal() or len(body) < int(size) or stream.broken:
            if not stream.broken:
                damaged, lost = damaged + 1, True
            continue
        status, http, payload = None, {}, body
        if head.get("content-type", "").startswith("application/http"):
            inner = _Stream(iter((body,)))
            first = (inner.line() or b"").split()
            status = int(first[1]) if len(first) > 1 and first[1].isdigit() else None
            http = inner.fields()
            payload = inner.take(len(body))
        yield head.get("warc-record-id"), head.get("warc-type"), head.get("warc-target-uri"), _moment(head.get("warc-date")), status, head.get("warc-payload-digest"), list(http.items()), payload, head.get("warc-profile"), damaged
        damaged, lost = 0, False
    if damaged:
        yield *[None] * 6, [], None, None, damaged


def _moment(text: str | None) -> dt.datetime | None:
    try:
        at = dt.datetime.fromisoformat((text or "").replace("Z", "+00:00"))
    except ValueError:
        return None
    return at if at.tzinfo else at.replace(tzinfo=dt.UTC)


def record_bytes(record_id: str, kind: str, url: str, date: str, digest: str | None, status: int, headers: dict[str, str], payload: bytes = b"") -> bytes:
    """A gzip member that holds one record."""
    body = f"HTTP/1.1 {status} -\r\n".encode() + b"".join(f"{k}: {v}\r\n".encode() for k, v in headers.items()) + b"\r\n" + payload
    head = [("WARC-Record-ID", record_id), ("WARC-Type", kind), ("WARC-Target-URI", url), ("WARC-Date", date), ("Content-Type", "application/http"), ("Content-Length", len(body))]
    head += [("WARC-Payload-Digest", digest)] if digest else []
    return gzip.compress(b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + body + b"\r\n\r\n", mtime=0)


def read(spark: SparkSession, path: str) -> DataFrame:
    """Records of the WARC files at ``path``, a task for each file, which is inflated piece by piece: RECORD's columns, as ``resolve`` takes them.

    ``damaged`` counts the records left out before each one (see ``parse``); its sum over a file is 0 if that was read whole. Files of more than
    2 GB are an error of the reader of binary files: split them between records.
    """

    def run(batches):
        names = [x.split()[0] for x in RECORD.split(", ")]
        kinds = [pa.string()] * 3 + [pa.timestamp("us", tz="UTC"), pa.int32(), pa.string(), pa.map_(pa.string(), pa.string()), pa.binary(), pa.string(), pa.int64(), pa.string()]

        def batch(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)

        for b in batches:
            for i in range(b.num_rows):
                rows, held = [], 0
                for record in parse(b.column(0)[i].as_py()):
                    rows.append((*record, b.column(1)[i].as_py()))
                    held += len(record[7] or b"")
                    if held >= BATCH_BYTES:
                        yield batch(rows)
                        rows, held = [], 0
                if rows:
                    yield batch(rows)

    return spark.read.format("binaryFile").load(path).select("content", "path").mapInArrow(run, RECORD)


def op1(spark, sf_dir):
    found = resolve(captures(table(spark, sf_dir, "pages").select("page_id", "url", "html")))
    names = F.array_sort(F.map_keys("headers"))
    return found.select("record_id", "canonical_url", "response_id", "response_digest", "outcome", F.array_join(F.transform(names, lambda k: F.concat(k, F.lit("="), F.col("headers")[k])), ";").alias("headers"))


ORACLE = r"""
WITH u AS (
  SELECT page_id, html, 1704067200 + page_id * 60 AS t0, '"' || substr(md5(coalesce(html, '')), 1, 16) || '"' AS tag,
         regexp_replace(translate(regexp_extract(url, '://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '^www[0-9]*\.|:(80|443)$', '', 'g') AS host,
         regexp_replace(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '/+$', '') AS path,
         array_to_string(list_sort(list_filter(string_split(regexp_extract(url, '://[^?#]*\?([^#]*)', 1), '&'), lambda x: x <> '' AND NOT starts_with(x, 'utm_'))), '&') AS q
  FROM pages),
c AS (
  SELECT *, CASE WHEN host <> '' THEN host || CASE WHEN path = '' THEN '/' ELSE path END || CASE WHEN coalesce(q, '') = '' THEN '' ELSE '?' || q END END AS cu
  FROM u),
f AS (
  SELECT r.*, s.page_id AS sid, s.t0 AS st0, s.tag AS stag, s.html AS shtml,
         row_number() OVER (PARTITION BY r.page_id ORDER BY s.t0 DESC, s.page_id DESC) AS k
  FROM c r LEFT JOIN c s ON r.cu = s.cu AND (s.t0 < r.t0 + 1800 OR s.t0 = r.t0 + 1800 AND s.page_id * 2 < r.page_id * 2 + 1)),
o AS (
  SELECT *, CASE WHEN sid IS NULL THEN 'no_response' WHEN page_id % 7 = 6 THEN 'no_validator'
         WHEN page_id % 7 = 5 THEN CASE WHEN t0 // 86400 = st0 // 86400 THEN 'resolved' ELSE 'mismatch' END
         WHEN tag = stag THEN 'resolved' ELSE 'mismatch' END AS outcome
  FROM f WHERE k = 1)
SELECT page_id * 2 + 1 AS record_id, cu AS canonical_url, sid * 2 AS response_id,
       CASE WHEN outcome = 'resolved' THEN sha256(coalesce(shtml, '')) END AS response_digest, outcome,
       CASE WHEN outcome = 'resolved' AND page_id % 7 = 5 THEN 'content-length=' || strlen(shtml) || ';content-type=text/html;date=' || (t0 + 1800) || ';etag=' || stag || ';last-modified=' || (st0 // 86400)
            WHEN outcome = 'resolved' THEN 'content-length=' || strlen(shtml) || ';content-type=text/html;date=' || (t0 + 1800) || ';etag=W/' || tag || ';expires=' || (t0 + 1800) || ';last-modified=' || (st0 // 86400)
            WHEN page_id % 7 = 5 THEN 'content-length=0;date=' || (t0 + 1800) || ';last-modified=' || (t0 // 86400)
            WHEN page_id % 7 = 6 THEN 'date=' || (t0 + 1800)
            ELSE 'content-length=0;date=' || (t0 + 1800) || ';etag=W/' || tag || ';expires=' || (t0 + 1800) END AS headers
FROM o"""
