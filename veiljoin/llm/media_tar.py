"""Media columns: content-addressed payloads in tar shards.

A payload is stored losslessly as an 8-bit grayscale image (PNG) named by its SHA-256.
Rows of the manifest carry digest, shard, offset and length, one place per digest; a
range read of the first bytes of a member fills the metadata columns without touching
its samples.  Shards are files of the shared folder, named by what they hold and moved
into place when complete, so that a repeated task writes the same file again.  A task
stores a payload once and sends none through a shuffle; a copy that another task stored
as well is a member that no row refers to.

Defined cases: null text is empty and is stored as 192 spaces; equal texts share one
member and get equal values; an empty table writes nothing.
"""

from __future__ import annotations

import hashlib
import io
import os
import struct
import tarfile
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WIDTH = 192
SHARD_BYTES = 64 << 20
LEVEL = 4
MANIFEST = "digest string, shard string, offset long, length long, media_sha256 string"
FEATURES = "digest string, width int, height int, depth int, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
_SIGNATURE = b"\x89PNG\r\n\x1a\n"


def encode(payload: bytes) -> bytes:
    """PNG of WIDTH samples a row."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    lines = np.zeros((len(rows), WIDTH + 1), np.uint8)
    lines[:, 1:] = rows
    chunk = lambda kind, body: struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))
    head = struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)
    return _SIGNATURE + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(lines.tobytes(), LEVEL)) + chunk(b"IEND", b"")


def header(start: bytes) -> tuple[int, int, int]:
    """Width, height and bit depth from the first 26 bytes of a member."""
    if start[:8] != _SIGNATURE:
        raise ValueError("not a stored image")
    w, h, depth = struct.unpack(">IIB", start[16:25])
    return w, h, depth


def decode(png: bytes) -> bytes:
    """Samples of an image written by ``encode``."""
    w, h, _ = header(png)
    at, body = 8, []
    while at < len(png):
        n, kind = struct.unpack(">I4s", png[at : at + 8])
        if kind == b"IDAT":
            body.append(png[at + 8 : at + 8 + n])
        at += 12 + n
    return np.frombuffer(zlib.decompress(b"".join(body)), np.uint8).reshape(h, w + 1)[:, 1:].tobytes()


def pad(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode("utf-8")
    return len(raw), raw + b" " * (max(1, -(-len(raw) // WIDTH)) * WIDTH - len(raw))


def payload_digest(text: Column) -> tuple[Column, Column]:
    """Unpadded bytes, and the SHA-256 that addresses the payload, as expressions."""
    t = F.coalesce(text, F.lit(""))
    n = F.octet_length(t)
    fill = F.greatest(F.ceil(n / F.lit(WIDTH)), F.lit(1)) * F.lit(WIDTH) - n
    return n.cast("long"), F.sha2(F.concat(F.encode(t, "UTF-8"), F.encode(F.repeat(F.lit(" "), fill.cast("int")), "UTF-8")), 256)


def _store(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def _write_shards(batches: Iterator[pa.RecordBatch], uri: str, limit: int) -> Iterator[pa.RecordBatch]:
    """A task's payloads, each once, rolled into shards; gives their places."""
    fs, root = _store(uri)
    fs.create_dir(root, recursive=True)
    open_, rows = None, []

    def close() -> pa.RecordBatch:
        out, temporary, name = open_
        out.write(b"\0" * 1024)
        out.close()
        shard = f"{name.hexdigest()[:40]}.tar"
        fs.move(temporary, f"{root}/{shard}")
        return pa.RecordBatch.from_pylist([r | {"shard": shard} for r in rows], schema=pa.schema([("digest", pa.string()), ("shard", pa.string()), ("offset", pa.int64()), ("length", pa.int64()), ("media_sha256", pa.string())]))

    at, seen = 0, set()
    for batch in batches:
        for text in batch.column(0):
            _, payload = pad(text.as_py())
            digest = hashlib.sha256(payload).hexdigest()
            if bytes.fromhex(digest) in seen:
                continue
            seen.add(bytes.fromhex(digest))
            png = encode(payload)
            if open_ is None:
                temporary = f"{root}/.{uuid.uuid4().hex}.part"
                open_, rows, at = (fs.open_output_stream(temporary), temporary, hashlib.sha256()), [], 0
            info = tarfile.TarInfo(f"{digest}.png")
            info.size = len(png)
            head = info.tobuf(tarfile.USTAR_FORMAT)
            body = head + png + b"\0" * (-len(png) % 512)
            open_[0].write(body)
            open_[2].update(digest.encode())
            rows.append({"digest": digest, "offset": at + len(head), "length": len(png), "media_sha256": hashlib.sha256(png).hexdigest()})
            at += len(body)
            if at >= limit:
                yield close()
                open_ = None
    if open_ is not None:
        yield close()


def store_texts(docs: DataFrame, uri: str, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """Write the payloads; gives the manifest, one place per digest (evaluate it once, into a table)."""
    places = docs.select("text").mapInArrow(lambda it: _write_shards(it, uri, shard_bytes), MANIFEST)
    one = places.groupBy("digest").agg(F.min(F.struct("shard", "offset", "length", "media_sha256")).alias("at"))
    return one.select("digest", "at.*").repartition("shard").sortWithinPartitions("shard", "offset")


def _read(batches: Iterator[pa.RecordBatch], uri: str, whole: bool) -> Iterator[pa.RecordBatch]:
    fs, root = _store(uri)
    name, file = None, None
    fields = [x.split() for x in FEATURES.split(", ")]
    kinds = {"string": pa.string(), "int": pa.int32(), "long": pa.int64()}
    schema = pa.schema([(n, kinds[t]) for n, t in fields])
    for batch in batches:
        rows = []
        for r in batch.to_pylist():
            if r["shard"] != name:
                name, file = r["shard"], fs.open_input_file(f"{root}/{r['shard']}")
            file.seek(r["offset"])
            w, h, depth = header(file.read(26))
            row = dict.fromkeys(schema.names) | {"digest": r["digest"], "width": w, "height": h, "depth": depth}
            if whole:
                file.seek(r["offset"])
                png = file.read(r["length"])
                payload = decode(png)
                row |= {"payload_bytes": len(payload), "payload_sha256": hashlib.sha256(payload).hexdigest(), "tail_crc32": zlib.crc32(payload[-16:]), "media_bytes": len(png), "media_sha256": hashlib.sha256(png).hexdigest(), "feature": feature(payload, w, h)}
            rows.append(row)
        yield pa.RecordBatch.from_pylist(rows, schema=schema)


def feature(payload: bytes, width: int, height: int) -> str:
    """Size, mean, standard deviation, entropy in bits and distinct levels of the samples."""
    n = np.bincount(np.frombuffer(payload, np.uint8), minlength=256)
    p = n / n.sum()
    level = np.arange(256)
    mean = float((p * level).sum())
    sd = float(np.sqrt(max(0.0, (p * level * level).sum() - mean * mean)))
    q = p[p > 0]
    return f"{width}x{height}:{mean:.3f}:{sd:.3f}:{float(-(q * np.log2(q)).sum()):.4f}:{len(q)}"


def metadata(manifest: DataFrame, uri: str) -> DataFrame:
    """Width, height and depth per member by header-only range reads."""
    return manifest.mapInArrow(lambda it: _read(it, uri, False), FEATURES).select("digest", "width", "height", "depth")


def read_back(manifest: DataFrame, uri: str) -> DataFrame:
    """Header fields, checksums and features of every member, from its stored bytes."""
    return manifest.mapInArrow(lambda it: _read(it, uri, True), FEATURES)


def extract(uri: str, shard: str, offset: int, length: int) -> bytes:
    """Payload of one member."""
    fs, root = _store(uri)
    with fs.open_input_file(os.path.join(root, shard)) as f:
        f.seek(offset)
        return decode(f.read(length))


def members(uri: str, shard: str) -> list[str]:
    """Names in a shard, read as an ordinary tar file."""
    fs, root = _store(uri)
    with fs.open_input_file(os.path.join(root, shard)) as f:
        return tarfile.open(fileobj=io.BytesIO(f.read())).getnames()
