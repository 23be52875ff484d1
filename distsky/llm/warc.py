"""WARC archives and transaction assembly.

Writing: each capture gives a request, a response (or, for a payload that another capture already
holds, a revisit) and a metadata record, linked by WARC-Concurrent-To; every task begins with a warcinfo record.
Records are WARC/1.1 in HTTP form; files come from Spark's own text sink, so every file system Spark reaches works
and task retries leave no half files.  With gzip (the default) every record is a gzip member of its own, as the format
recommends, and the sink's line separator is an *empty* member: readers of gzip skip it, and Spark can divide a
file at it without unpacking anything.

Reading: Spark's text source splits such files at the empty members (plain or foreign ones at record starts), so files
of any size are read in parts and one record is in memory at a time; a foreign file that is gzipped as a whole is one
part, as its codec demands.  In plain files a response body that itself contains a record start is
written with HTTP ``Content-Encoding: gzip``, so no block ever holds the separator; a foreign record
whose block length differs from its Content-Length is flagged (``truncated``).

Assembly: flat records are parsed once, written to the shared folder and joined through their identifiers - metadata
and request name the response they are concurrent to, a revisit names the record it refers to - into one nested row
for each capture.  Only the columns that are selected travel through the joins.  A response that very many revisits
refer to is copied to at most ``SALTS`` places, and only to those where one of its revisits is.

Edge cases: null html is an empty payload; a null id has the empty key and takes no part in revisits; a record is
named by id and payload, so rows with one id and different payloads are captures of their own, and rows equal in both
give one capture each with the same request and metadata; urls may be null (then the target URI is
``urn:capture:<id>``); other columns of the input are ignored, whatever their names; an empty table writes an archive
without captures and reads none.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from distsky.llm.shared import as_bytes, in_portions, written
from distsky.sources.ship import ship

VERSION = b"WARC/1.1\r\n"
RECORD_END = "\r\n\r\n"
MIN_REVISIT_BYTES = 1000
SALTS = 64
#: what stands between two records in gzip form: a member without content
EMPTY_MEMBER = gzip.compress(b"", mtime=0)
#: fixed values of the format
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
CAPTURE_DATE = "2024-01-01T00:00:00Z"


def _record(kind: str, record_id: str, uri: str, block: bytes, content_type: str, **more: str) -> bytes:
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <{record_id}>", f"WARC-Date: {CAPTURE_DATE}", f"WARC-Target-URI: {uri}"]
    head += [f"{k.replace('_', '-')}: {v}" for k, v in more.items()]
    head += [f"Content-Type: {content_type}", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block


def digest_label(sha1: bytes) -> str:
    return "sha1:" + base64.b32encode(sha1).decode()


def _uri(url: bytes | None, key: str) -> str:
    uri = "".join((url or b"").decode("utf-8", "replace").split()) or f"urn:capture:{key}"
    return f"{uri[:-1]}%31" if uri.endswith("WARC/1.1") else uri  # else the header line would be a record start


def _record_name(kind: str, key: str, sha1: bytes) -> str:
    return f"urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{kind}:{key}:{sha1.hex()}')}"


def capture_records(key: str, url: bytes | None, payload: bytes, refers_to: str | None) -> list[bytes]:
    """The three records of one capture; ``refers_to``: the key of the capture that holds an equal payload."""
    uri = _uri(url, key)
    sha1 = hashlib.sha1(payload).digest()
    name, request, meta = (_record_name(kind, key, sha1) for kind in ("capture", "request", "metadata"))
    host, _, path = uri.partition("://")[2].partition("/")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nX-Capture-Id: {key}\r\n"
    body, coding, stamp = payload, "", 0
    while VERSION in body + b"\r\n":
        body, coding, stamp = gzip.compress(payload, mtime=stamp), "Content-Encoding: gzip\r\n", stamp + 1
    if refers_to is None:
        block = f"{http}{coding}Content-Length: {len(body)}\r\n\r\n".encode() + body
        main = _record("response", name, uri, block, "application/http; msgtype=response", WARC_Payload_Digest=digest_label(sha1))
    else:
        block = f"{http}Content-Length: {len(payload)}\r\n\r\n".encode()
        target = _record_name("capture", refers_to, sha1)
        main = _record("revisit", name, uri, block, "application/http; msgtype=response", WARC_Payload_Digest=digest_label(sha1), WARC_Profile=REVISIT_PROFILE, WARC_Refers_To=f"<{target}>")
    ask = f"GET /{path} HTTP/1.1\r\nHost: {host}\r\nAccept: text/html\r\n\r\n".encode()
    about = f"captureId: {key}\r\npayloadBytes: {len(payload)}\r\n".encode()
    return [
        _record("request", request, uri, ask, "application/http; msgtype=request", WARC_Concurrent_To=f"<{name}>"),
        main,
        _record("metadata", meta, uri, about, "application/warc-fields", WARC_Concurrent_To=f"<{name}>"),
    ]


def _info_record() -> bytes:
    block = b"software: distsky\r\nformat: WARC File Format 1.1\r\n"
    head = ["WARC/1.1", "WARC-Type: warcinfo", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, 'warcinfo')}>", f"WARC-Date: {CAPTURE_DATE}", "Content-Type: application/warc-fields", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block


def member(record: bytes) -> bytes:
    """A record as one gzip member that does not hold the empty one."""
    packed, stamp = gzip.compress(record + RECORD_END.encode(), 6, mtime=0), 0
    while EMPTY_MEMBER in packed:
        stamp += 1
        packed = gzip.compress(record + RECORD_END.encode(), stamp % 9 + 1, mtime=stamp)
    return packed


def _write_rows(members: bool):
    form = member if members else bytes

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = True
        for part in in_portions(batches, "payload"):
            out: list[bytes] = [form(_info_record())] if first and part.num_rows else []
            first = first and not out
            for key, url, payload, refers in zip(part.column("key").to_pylist(), as_bytes(part.column("url")), as_bytes(part.column("payload")), part.column("refers_to").to_pylist(), strict=True):
                out += map(form, capture_records(key, url, payload or b"", refers))
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["record"])

    return run


def with_revisits(captures: DataFrame, min_bytes: int = MIN_REVISIT_BYTES) -> DataFrame:
    """(id, url, payload) -> the same with ``refers_to``: null, or the largest id with an equal payload of at
    least ``min_bytes`` bytes.  Digests are aggregated alone; no payload takes part in the grouping.  The rows of one
    digest are spread over 16 salts, to which its single row of facts is copied."""
    digest = F.sha1(F.col("payload").cast("binary"))
    narrow = captures.where(F.octet_length("payload") >= min_bytes).select("id", digest.alias("digest"))
    groups = narrow.groupBy("digest").agg(F.max("id").alias("latest"), F.min("id").alias("first")).where("first < latest").select("digest", "latest", F.explode(F.sequence(F.lit(0), F.lit(15))).alias("salt"))
    salted = narrow.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(16)).cast("int"))
    revisits = salted.join(groups, ["digest", "salt"]).where("id < latest").groupBy(F.col("id").alias("r_id"), F.col("digest").alias("r_digest")).agg(F.max("latest").alias("refers_to"))
    return captures.join(revisits, (F.col("id") == F.col("r_id")) & (digest == F.col("r_digest")), "left").drop("r_id", "r_digest")


def write_archive(captures: DataFrame, path: str, min_bytes: int = MIN_REVISIT_BYTES, compression: str = "gzip") -> None:
    """Write (id, url, payload) as WARC files under ``path``: ``gzip`` (a member for each record) or ``none``."""
    if compression not in ("gzip", "none"):
        raise ValueError("compression is gzip or none")
    ship(captures.sparkSession)
    members = compression == "gzip"
    rows = with_revisits(captures.select("id", "url", "payload"), min_bytes).select(F.coalesce(F.col("id").cast("string"), F.lit("")).alias("key"), F.col("url").cast("string").alias("url"), F.col("payload"), F.col("refers_to").cast("string").alias("refers_to"))
    records = rows.mapInArrow(_write_rows(members), T.StructType([T.StructField("record", T.BinaryType())]))
    # the sink writes a string's bytes as they are; ISO-8859-1 makes the separator's characters its bytes
    sink = records.select(F.col("record").cast("string").alias("value")).write.option("compression", "none").option("encoding", "ISO-8859-1")
    sink.option("lineSep", EMPTY_MEMBER.decode("latin-1") if members else RECORD_END).text(path)


_FLAT = T.StructType([
    T.StructField("record_type", T.StringType()), T.StructField("record_id", T.StringType()), T.StructField("uri", T.StringType()), T.StructField("date", T.StringType()),
    T.StructField("concurrent_to", T.StringType()), T.StructField("refers_to", T.StringType()), T.StructField("profile", T.StringType()), T.StructField("content_type", T.StringType()),
    T.StructField("declared_digest", T.StringType()), T.StructField("http_header", T.StringType()), T.StructField("capture_key", T.StringType()), T.StructField("payload", T.BinaryType()),
    T.StructField("payload_bytes", T.LongType()), T.StructField("payload_digest", T.StringType()), T.StructField("truncated", T.BooleanType()),
])


def parse_record(data: bytes) -> dict | None:
    """One record as it stands between two record starts; None for what is no record."""
    head, found, block = data.partition(b"\r\n\r\n")
    if not found:
        return None
    fields: dict[str, str] = {}
    for line in head.split(b"\r\n"):
        name, colon, value = line.partition(b":")
        if colon:
            fields.setdefault(name.decode("utf-8", "replace").strip().lower(), value.decode("utf-8", "replace").strip())
    if "warc-type" not in fields:
        return None
    length = int(fields.get("content-length", "0") or 0)
    bare = lambda k: fields[k].strip("<>") if k in fields else None
    whole = len(block) >= length
    block, kind = block[:length], fields["warc-type"]
    row = {"record_type": kind, "record_id": bare("warc-record-id"), "uri": fields.get("warc-target-uri"), "date": fields.get("warc-date"), "concurrent_to": bare("warc-concurrent-to"), "refers_to": bare("warc-refers-to"), "profile": fields.get("warc-profile"), "content_type": fields.get("content-type"), "declared_digest": fields.get("warc-payload-digest"), "truncated": not whole}
    if "http" in fields.get("content-type", ""):
        http, _, body = block.partition(b"\r\n\r\n")
        pairs = {n.strip().lower(): v.strip() for n, c, v in (x.partition(b":") for x in http.split(b"\r\n")[1:]) if c}
        if pairs.get(b"content-encoding") == b"gzip" and body:
            body = gzip.decompress(body)
        row |= {"http_header": http.decode("utf-8", "replace"), "capture_key": pairs[b"x-capture-id"].decode() if b"x-capture-id" in pairs else None}
        if kind == "response":
            row |= {"payload": body, "payload_bytes": len(body), "payload_digest": hashlib.sha1(body).hexdigest()}
    else:
        row["payload"] = block
    return row


_ARROW_FLAT = pa.schema([(f.name, {"string": pa.string(), "binary": pa.binary(), "bigint": pa.int64(), "boolean": pa.bool_()}[f.dataType.simpleString()]) for f in _FLAT])


def _read_rows(members: bool):
    def parsed(data: bytes) -> dict | None:
        if not members:
            return parse_record(data)
        whole = gzip.decompress(data) if data else b""
        return parse_record(whole.removeprefix(VERSION)) if whole.startswith(VERSION) else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in in_portions(batches, "value"):
            rows = [r for r in map(parsed, as_bytes(part.column("value"))) if r]
            yield pa.RecordBatch.from_pylist(rows, schema=_ARROW_FLAT)

    return run


def read_records(spark: SparkSession, path: str, members: bool = True) -> DataFrame:
    """All records under ``path``, flat.  ``members``: files as :func:`write_archive` writes them with gzip; otherwise plain
    files, or foreign ones (``.warc.gz`` too), which are divided at record starts."""
    ship(spark)
    separator = EMPTY_MEMBER.decode("latin-1") if members else VERSION.decode()
    lines = spark.read.option("encoding", "ISO-8859-1").option("lineSep", separator).text(path)
    return lines.select(F.col("value").cast("binary").alias("value")).mapInArrow(_read_rows(members), _FLAT)


def assemble(records: DataFrame, payloads: bool = True) -> DataFrame:
    """One nested row for each capture: (capture_key, uri, main, request, metadata, original); ``main`` is the
    response or revisit, ``original`` the response that a revisit refers to.  Without ``payloads`` the bodies of responses
    are null (their length and digest, taken from what was read, stay), and none is written between."""
    side = ["record_id", "http_header", "payload", "date"]
    if not payloads:
        records = records.withColumn("payload", F.when(F.col("record_type") != "response", F.col("payload")))
    records = written(records, "warc-records")
    mains = records.where(F.col("record_type").isin("response", "revisit")).withColumn("salt", F.pmod(F.xxhash64("record_id"), F.lit(SALTS)).cast("int"))

    def linked(kind: str, name: str) -> DataFrame:
        one = records.where(F.col("record_type") == kind)
        return one.select(F.col("concurrent_to").alias(f"{name}_of"), *[F.col(c).alias(f"{name}_{c}") for c in side]).dropDuplicates([f"{name}_of"])

    responses = records.where(F.col("record_type") == "response").select(F.col("record_id").alias("o_id"), F.col("capture_key").alias("o_key"), F.col("payload").alias("o_payload"), F.col("payload_bytes").alias("o_bytes"), F.col("payload_digest").alias("o_digest")).dropDuplicates(["o_id"])
    out = mains.join(linked("request", "q"), F.col("record_id") == F.col("q_of"), "left").join(linked("metadata", "m"), F.col("record_id") == F.col("m_of"), "left")
    places = mains.where("refers_to is not null").select(F.col("refers_to").alias("o_for"), F.col("salt").alias("o_salt")).distinct()  # at most SALTS for each response
    copied = responses.join(places, F.col("o_id") == F.col("o_for"))
    out = out.join(copied, (F.col("refers_to") == F.col("o_id")) & (F.col("salt") == F.col("o_salt")), "left")
    nested = lambda name: F.struct(*[F.col(f"{name}_{c}").alias(c) for c in side])
    main = F.struct("record_type", "record_id", "date", "refers_to", "profile", "declared_digest", "http_header", "payload", "payload_bytes", "payload_digest", "truncated")
    original = F.struct(F.col("o_id").alias("record_id"), F.col("o_key").alias("capture_key"), F.col("o_payload").alias("payload"), F.col("o_bytes").alias("payload_bytes"), F.col("o_digest").alias("payload_digest"))
    return out.select("capture_key", "uri", main.alias("main"), nested("q").alias("request"), nested("m").alias("metadata"), original.alias("original"))
