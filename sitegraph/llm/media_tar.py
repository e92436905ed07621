"""Media columns: content-addressed payloads in tar shards, metadata by header-only range reads.

A text's UTF-8 bytes, padded with zero bytes to a positive multiple of 64, are stored as an
8-bit greyscale PNG of 64 samples a row (the lossless deflate of the format), member ``<sha256 of the file>.png`` of a tar
shard in the shared folder. Rows carry the digest of their payload; a digest has one address (shard, offset, length).

* ``digests`` reads every text and keeps its digest; the row with the least id owns a payload that several rows have.
* ``store`` appends owners' payloads to the shards. A task knows owners by a bitmap of their ids, of bounded size: every owner is in
  it, so nothing is missed, and no payload is shuffled. A row that the bitmap wrongly takes for an owner, or that has
  no id, may store a payload once more; one address of each digest is elected, the other member is never referred to.
* ``headers`` fills metadata columns of the addresses from the first 33 bytes of a member, a range read.
* ``read_back`` reads whole members, verifies digests and decodes, once for each address; rows get the values by a join on the digest.

Shards are ordinary tar files that any tool can list.

Defined results: a null text is an empty text: 64 zero samples; equal texts give equal values (the
encoder is deterministic); repeated rows: a row each, sharing a member; extra columns are ignored."""

from __future__ import annotations

import hashlib
import struct
import tarfile
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitegraph.llm.common import bitmap, bits_for, in_bitmap, spot_of
from sitegraph.llm.shards import Reader, Roller
from sitegraph.session import materialize, work_dir

ROW = 64
MAGIC = b"\x89PNG\r\n\x1a\n"
HEAD = 33  # signature and the header chunk


def pad(raw: bytes) -> bytes:
    return raw + b"\0" * (-len(raw) % ROW if raw else ROW)


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def to_png(payload: bytes, level: int = 6) -> bytes:
    """8-bit greyscale image whose samples are the payload, row filter 0."""
    rows = len(payload) // ROW
    img = np.zeros((rows, ROW + 1), np.uint8)
    img[:, 1:] = np.frombuffer(payload, np.uint8).reshape(rows, ROW)
    return MAGIC + _chunk(b"IHDR", struct.pack(">IIBBBBB", ROW, rows, 8, 0, 0, 0, 0)) + _chunk(b"IDAT", zlib.compress(img.tobytes(), level)) + _chunk(b"IEND", b"")


def read_header(head: bytes) -> dict:
    if len(head) < HEAD or head[:8] != MAGIC or head[12:16] != b"IHDR":
        raise ValueError("not a PNG header")
    w, h, depth, colour, *_ = struct.unpack(">IIBBBBB", head[16:29])
    return {"width": w, "height": h, "bit_depth": depth, "colour_type": colour}


def from_png(blob: bytes) -> bytes:
    info, at, data = read_header(blob[:HEAD]), HEAD, []
    while at < len(blob):
        (n,) = struct.unpack(">I", blob[at : at + 4])
        kind, body = blob[at + 4 : at + 8], blob[at + 8 : at + 8 + n]
        if zlib.crc32(kind + body) != struct.unpack(">I", blob[at + 8 + n : at + 12 + n])[0]:
            raise ValueError("chunk check failed")
        if kind == b"IDAT":
            data.append(body)
        at += 12 + n
    img = np.frombuffer(zlib.decompress(b"".join(data)), np.uint8).reshape(info["height"], info["width"] + 1)
    if img[:, 0].any():
        raise ValueError("row filter other than 0")
    return img[:, 1:].tobytes()


def feature(payload: bytes, info: dict) -> str:
    """Size, mean, spread and a 64-bit average hash of the samples on an 8 x 8 grid."""
    x = np.frombuffer(payload, np.uint8)
    grid = np.array([b.mean() for b in np.array_split(x.astype(np.float64), 64)])
    bits = int("".join("1" if v else "0" for v in grid >= grid.mean()), 2)
    return f"{info['width']}x{info['height']}x{info['bit_depth']};mean={x.mean():.3f};std={x.std():.3f};ahash={bits:016x}"


def digests(documents: DataFrame) -> DataFrame:
    """doc_id, n_bytes, digest (SHA-256 of the padded payload) of every row."""

    def run(batches):
        for b in batches:
            raw = [(t.as_py() or "").encode() for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([len(x) for x in raw], pa.int64()), pa.array([hashlib.sha256(pad(x)).digest() for x in raw], pa.binary())], ["doc_id", "n_bytes", "digest"])

    return documents.select("doc_id", "text").mapInArrow(run, "doc_id long, n_bytes long, digest binary")


def store(documents: DataFrame, rows: DataFrame, root: str, level: int = 6, shard_bytes: int = 256 << 20) -> DataFrame:
    """Write the shards; digest, media_sha256, shard, offset, length: the address of every digest in ``rows`` (written ``digests``)."""
    owners = rows.groupBy("digest").agg(F.min("doc_id").alias("owner")).filter("owner is not null")
    bits = bits_for(rows.count())
    shared = documents.sparkSession.sparkContext.broadcast(bitmap(owners.select(spot_of("owner", bits).alias("p")), bits))

    def run(batches):
        out = Roller(root, "media", ".tar", shard_bytes)
        seen: set[bytes] = set()
        for b in batches:
            p = b.column("p").to_numpy()
            own = np.flatnonzero((p < 0) | in_bitmap(shared.value, np.maximum(p, 0)))
            found = []
            for t in b.column("text").take(pa.array(own)):
                payload = pad((t.as_py() or "").encode())
                key = hashlib.sha256(payload).digest()
                if key in seen:
                    continue
                if len(seen) >= 200_000:  # bounds this task's memory; a repeat is then stored again
                    seen.clear()
                seen.add(key)
                png = to_png(payload, level)
                sha = hashlib.sha256(png)
                info = tarfile.TarInfo(f"{sha.hexdigest()}.png")
                info.size = len(png)
                head = info.tobuf(tarfile.USTAR_FORMAT)
                shard, at = out.write(head + png + b"\0" * (-len(png) % 512))
                found.append((key, sha.digest(), shard, at + len(head), len(png)))
            cols = list(zip(*found, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.binary(), pa.binary(), pa.string(), pa.int64(), pa.int64()), strict=True)], ["digest", "media_sha256", "shard", "offset", "length"])
        out.finish(b"\0" * 1024)

    written = documents.select("text", spot_of("doc_id", bits).alias("p")).mapInArrow(run, "digest binary, media_sha256 binary, shard string, offset long, length long")
    written = materialize(written, "media-written")  # the shards are there once this is
    one = written.groupBy("digest").agg(F.min(F.struct("shard", "offset", "length", "media_sha256")).alias("a"))
    return one.select("digest", "a.media_sha256", "a.shard", "a.offset", "a.length")


def headers(addresses: DataFrame, root: str) -> DataFrame:
    """The addresses plus width, height, bit_depth, colour_type, each from a 33-byte range read."""

    def run(batches):
        r = Reader(root)
        for b in batches:
            info = [read_header(r.read(s, o, HEAD)) for s, o in zip(b.column("shard").to_pylist(), b.column("offset").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns, *(pa.array([x[k] for x in info], pa.int32()) for k in ("width", "height", "bit_depth", "colour_type"))], [*b.schema.names, "width", "height", "bit_depth", "colour_type"])
        r.close()

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in addresses.schema)
    return addresses.mapInArrow(run, fields + ", width int, height int, bit_depth int, colour_type int")


def read_back(addresses: DataFrame, root: str, with_payload: bool = False) -> DataFrame:
    """Read every address's member, verify its digests, decode: the digest, what the columns of ``headers`` say, and the contract's
    values (and the payload if asked)."""
    made = "digest binary, payload_bytes long, payload_sha256 binary, tail_crc32 long, media_bytes long, media_sha256 binary, feature string" + (", payload binary" if with_payload else "")
    names = [x.split()[0] for x in made.split(", ")]

    def run(batches):
        r = Reader(root)
        for b in batches:
            rows = []
            for key, sha, shard, at, size, w, h, depth in zip(*(b.column(c).to_pylist() for c in ("digest", "media_sha256", "shard", "offset", "length", "width", "height", "bit_depth")), strict=True):
                blob = r.read(shard, at, size)
                payload = from_png(blob)
                own = hashlib.sha256(payload).digest()
                if hashlib.sha256(blob).digest() != sha or own != key or len(payload) != w * h * depth // 8:
                    raise OSError(f"{shard} at {at}: stored bytes differ from their digest or header")
                rows.append((key, len(payload), own, zlib.crc32(payload[-64:]), len(blob), sha, feature(payload, {"width": w, "height": h, "bit_depth": depth}), *([payload] if with_payload else [])))
            cols = list(zip(*rows, strict=True)) or [[]] * len(names)
            kind = {"long": pa.int64(), "binary": pa.binary(), "string": pa.string()}
            yield pa.RecordBatch.from_arrays([pa.array(c, kind[x.split()[1]]) for c, x in zip(cols, made.split(", "), strict=True)], names)
        r.close()

    return addresses.mapInArrow(run, made)


def digest(documents: DataFrame, name: str = "media") -> DataFrame:
    """The query's form: store, fill metadata by header reads, read everything back; a row for each row of ``documents``."""
    root = work_dir(documents.sparkSession, name)
    rows = materialize(digests(documents), name + "-digests")
    addresses = store(documents, rows, root)
    # few bytes, much work: dealt out in the order of the shards
    parts = int(documents.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    meta = headers(addresses.repartitionByRange(parts, "shard", "offset"), root)
    got = read_back(meta, root)
    j = rows.join(got, "digest")
    return j.select("doc_id", "n_bytes", "payload_bytes", F.lower(F.hex("payload_sha256")).alias("payload_sha256"), "tail_crc32", "media_bytes", F.lower(F.hex("media_sha256")).alias("media_sha256"), "feature")
