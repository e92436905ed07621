"""Content-addressed WARC archive.

Payload bytes are stored in gzip-compressed WARC ``resource`` records keyed by their SHA-256 digest (the
strong digest; SHA-1 in base32 is what record headers print). The exact header block of every
page's own record is a row of a Parquet table beside them: a ``response``, or a ``revisit`` that refers
to the response with the same payload. ``reconstruct`` joins both by digest and gives the original records
byte for byte; ``read_back`` parses each of these, verifies its digest and derives the query's columns.

No payload is shuffled. A first pass keeps a digest a page; the page whose record is the response owns the payload (largest page
id, by one aggregation with map-side combining). The second pass writes owners' payloads from the map side: a bitmap of their ids, of
bounded size, tells a task which pages these are. Every owner is in it; a page that it wrongly takes for one, or one without an id, may
store a payload once more, and one address of each digest is elected. Revisit links travel as ids and digests.

Defined results: a null html is an empty payload; payloads under ``min_bytes`` (0 here) are never
revisits; of rows with equal payloads and equal page ids one is the response (by url, then order), the others
revisit it; a null page id sorts lowest; extra columns are ignored; an empty table gives no rows."""

from __future__ import annotations

import base64
import gzip
import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitegraph.llm.common import bitmap, bits_for, in_bitmap, spot_of
from sitegraph.llm.shards import Reader, Roller
from sitegraph.session import materialize, work_dir

DATE = "2024-01-01T00:00:00Z"


def base32_sha1(raw: bytes) -> str:
    return base64.b32encode(hashlib.sha1(raw).digest()).decode()


def header_block(page_id, url, kind: str, sha1: str, n: int, refers) -> str:
    """The record's header lines, ending with the empty line; a revisit's block is empty."""
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{page_id}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {' '.join((url or '').split())}", f"WARC-Payload-Digest: sha1:{sha1}"]
    if kind == "revisit":
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers}>"]
    lines += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {n if kind == 'response' else 0}"]
    return "\r\n".join(lines) + "\r\n\r\n"


def _payload_record(digest: str, sha1: str, raw: bytes) -> bytes:
    head = f"WARC/1.1\r\nWARC-Type: resource\r\nWARC-Record-ID: <urn:sha256:{digest}>\r\nWARC-Date: {DATE}\r\nWARC-Block-Digest: sha1:{sha1}\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(raw)}\r\n\r\n"
    return head.encode() + raw + b"\r\n\r\n"


def parse_record(blob: bytes) -> tuple[dict, bytes]:
    """Header fields and block of one uncompressed record."""
    head, _, rest = blob.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    n = int(fields["Content-Length"])
    if rest[n:] != b"\r\n\r\n":
        raise ValueError("record length")
    return fields, rest[:n]


def digests(pages: DataFrame) -> DataFrame:
    """uid (a number of the row), page_id, url, digest, n_bytes, sha1; to be written before use, so the numbers stay."""

    def run(batches):
        for b in batches:
            raw = [(t.as_py() or "").encode() for t in b.column("html")]
            cols = [pa.array([hashlib.sha256(x).digest() for x in raw], pa.binary()), pa.array([len(x) for x in raw], pa.int64()), pa.array([base32_sha1(x) for x in raw], pa.string())]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), *cols], ["page_id", "url", "digest", "n_bytes", "sha1"])

    d = pages.select("page_id", "url", "html").mapInArrow(run, "page_id long, url string, digest binary, n_bytes long, sha1 string")
    return d.withColumn("uid", F.monotonically_increasing_id())


def write(pages: DataFrame, min_bytes: int = 0, level: int = 6, segment_bytes: int = 256 << 20) -> tuple[str, DataFrame, DataFrame]:
    """Archive the pages: (folder, payload index, record headers).

    Payload index: digest, segment, offset, length. Headers: page_id, digest, record_type, refers_to, head (exact header block)."""
    spark = pages.sparkSession
    root = work_dir(spark, "warc")
    d = materialize(digests(pages), "warc-digests")
    # the largest id first (~x falls as x grows and never overflows), rows without one last
    rank = F.struct(F.col("page_id").isNull().alias("none"), F.bitwise_not("page_id").alias("low"), "url", "uid")
    owner = materialize(d.groupBy("digest").agg(F.min(rank).alias("r")).select("digest", F.bitwise_not("r.low").alias("owner"), F.col("r.uid").alias("first")), "warc-owners")
    bits = bits_for(owner.count())
    shared = spark.sparkContext.broadcast(bitmap(owner.filter("owner is not null").select(spot_of("owner", bits).alias("p")), bits))

    def put(batches):
        out = Roller(root, "payload", ".warc.gz", segment_bytes)
        seen: set[bytes] = set()
        for b in batches:
            p = b.column("p").to_numpy()
            own = np.flatnonzero((p < 0) | in_bitmap(shared.value, np.maximum(p, 0)))
            rows = []
            for t in b.column("html").take(pa.array(own)):
                raw = (t.as_py() or "").encode()
                key = hashlib.sha256(raw).digest()
                if key in seen:
                    continue
                if len(seen) > 500_000:  # bounds this task's memory; a repeat is then stored again
                    seen.clear()
                seen.add(key)
                z = gzip.compress(_payload_record(key.hex(), base32_sha1(raw), raw), level, mtime=0)
                rows.append((key, *out.write(z), len(z)))
            c = list(zip(*rows, strict=True)) or [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c[0], pa.binary()), pa.array(c[1], pa.string()), pa.array(c[2], pa.int64()), pa.array(c[3], pa.int64())], ["digest", "segment", "offset", "length"])
        out.finish()

    written = pages.select("html", spot_of("page_id", bits).alias("p")).mapInArrow(put, "digest binary, segment string, offset long, length long")
    written = materialize(written, "warc-written")
    index = written.groupBy("digest").agg(F.min(F.struct("segment", "offset", "length")).alias("a")).select("digest", "a.*")

    # ids and digests only; both sides are tables, so adaptive execution can split a hot digest
    rec = d.join(owner, "digest")
    resp = (F.col("uid") == F.col("first")) | (F.col("n_bytes") < min_bytes)
    rec = rec.select("page_id", "url", "digest", "n_bytes", "sha1", F.when(resp, "response").otherwise("revisit").alias("record_type"), F.when(~resp, F.col("owner")).alias("refers_to"))

    def heads(batches):
        for b in batches:
            h = [header_block(*x) for x in zip(*(b.column(c).to_pylist() for c in ("page_id", "url", "record_type", "sha1", "n_bytes", "refers_to")), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(c) for c in ("page_id", "digest", "record_type", "refers_to")] + [pa.array(h, pa.string())], ["page_id", "digest", "record_type", "refers_to", "head"])

    headers = materialize(rec.mapInArrow(heads, "page_id long, digest binary, record_type string, refers_to long, head string"), "warc-headers")
    return root, index, headers


def _payload(r: Reader, digest: bytes, segment: str, offset: int, length: int) -> bytes:
    """A payload from the archive, verified."""
    fields, raw = parse_record(gzip.decompress(r.read(segment, offset, length)))
    if hashlib.sha256(raw).digest() != digest or fields["WARC-Record-ID"] != f"<urn:sha256:{digest.hex()}>":
        raise OSError(f"{segment} at {offset}: payload differs from its digest")
    return raw


def _located(index: DataFrame, headers: DataFrame) -> DataFrame:
    """Headers with the address of the payload that the record holds: none for revisits. Responses have a digest of their own each."""
    r = headers.filter("record_type = 'response'").join(index, "digest").select("digest", "head", "record_type", "page_id", "segment", "offset", "length")
    v = headers.filter("record_type = 'revisit'").select("digest", "head", "record_type", "page_id", F.lit(None).cast("string").alias("segment"), F.lit(0).cast("long").alias("offset"), F.lit(0).cast("long").alias("length"))
    return r.sortWithinPartitions("segment", "offset").unionByName(v)


def _records(batch: pa.RecordBatch, r: Reader):
    """(page_id, digest, record bytes) of the rows of ``_located``: header block, payload where there is one, closing lines."""
    for page, digest, head, segment, offset, length in zip(*(batch.column(c).to_pylist() for c in ("page_id", "digest", "head", "segment", "offset", "length")), strict=True):
        body = _payload(r, digest, segment, offset, length) if segment is not None else b""
        yield page, digest, head.encode() + body + b"\r\n\r\n"


def reconstruct(index: DataFrame, headers: DataFrame, root: str) -> DataFrame:
    """page_id, record_type, record: the original records, byte for byte."""

    def run(batches):
        r = Reader(root)
        for b in batches:
            rec = [x[2] for x in _records(b, r)]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("record_type"), pa.array(rec, pa.binary())], ["page_id", "record_type", "record"])
        r.close()

    return _located(index, headers).mapInArrow(run, "page_id long, record_type string, record binary")


_URN = re.compile(r"<urn:page:(-?\d+)>")


def read_back(index: DataFrame, headers: DataFrame, root: str) -> DataFrame:
    """Reconstruct every record, parse it, verify its block against the digest that its header prints: page_id, digest, record_type,
    refers_to, block_bytes, payload_digest. What a record says is taken from its bytes alone."""

    def run(batches):
        r = Reader(root)
        for b in batches:
            rows = []
            for _, digest, blob in _records(b, r):
                fields, block = parse_record(blob)
                sha1 = fields["WARC-Payload-Digest"].removeprefix("sha1:")
                if fields["WARC-Type"] == "response" and base32_sha1(block) != sha1:
                    raise OSError(f"{fields['WARC-Record-ID']}: payload differs from its digest")
                page, to = _URN.fullmatch(fields["WARC-Record-ID"]), _URN.fullmatch(fields.get("WARC-Refers-To", ""))
                rows.append((int(page[1]) if page else None, digest, fields["WARC-Type"], int(to[1]) if to else None, len(block), sha1))
            c = list(zip(*rows, strict=True)) or [[]] * 6
            types = (pa.int64(), pa.binary(), pa.string(), pa.int64(), pa.int64(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(c, types, strict=True)], ["page_id", "digest", "record_type", "refers_to", "block_bytes", "payload_digest"])
        r.close()

    return _located(index, headers).mapInArrow(run, "page_id long, digest binary, record_type string, refers_to long, block_bytes long, payload_digest string")


def archive(pages: DataFrame) -> DataFrame:
    """The query's form: write the archive, read every record back; a revisit's payload is that of the response it refers to."""
    root, index, headers = write(pages)
    got = materialize(read_back(index, headers, root), "warc-records")
    cols = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    r = got.filter("record_type = 'response'").withColumnRenamed("block_bytes", "payload_bytes")
    v = got.filter("record_type = 'revisit'").drop("block_bytes", "payload_digest").join(r.select("digest", "payload_bytes", "payload_digest"), "digest")
    return r.select(*cols).unionByName(v.select(*cols))
