"""Substring de-duplication on a log-structured index of window hashes.

Every 13-word window of a batch of documents is hashed.  The index holds immutable runs,
each sorted by hash and split by the hash's leading bits into buckets.  A new batch sends
its distinct hashes, packed and sorted, to the bucket they belong to; there they are
merge-joined with the runs of earlier batches, which are read in place and never shuffled,
and with each other.  A hit is verified on a second, independent 32-bit hash of the
window (96 bits in all).  What no run holds becomes the batch's own run; when ``fanout``
runs have come together, ``compact`` merges them into one.

A bucket packs its hits by documents' shares, as many as there are buckets: one row a share,
whatever number of documents have hits.  One task a share then gives the hits as rows (doc_id,
crc32 of the text, places of windows in the text), one a document, in the shared folder.  A join on the first two brings them back to the texts, so that nothing depends on
how a scan deals its rows to tasks, and every hit is read once.

Defined cases: null text has no words; a document of fewer than 13 words has no window;
a null doc_id keeps all its words and is not indexed; rows of one doc_id are the same
age and do not shorten each other; an empty table gives an empty result.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textkit
from .storage import Scratch

WINDOW = 13
CHUNK_BYTES = 4 << 20
BUCKET_BYTES = 16 << 20
_SECOND = np.uint64(0xA24BAED4963EE407)
_SHARE = np.uint64(0x9E3779B97F4A7C15)
#: A batch at most: each has its own run, so the index grows by runs of bounded size.
BATCH_BYTES = 1 << 40
BATCHES, FANOUT = 3, 2
BLOB = "bucket int, hashes binary, checks binary, owners binary"
PACKED = "share int, owners binary"
HITS = "doc_id long, crc long, places array<int>"
RESULT = "doc_id long, n_words long, n_removed long, kept string"


def pack_sorted(h: np.ndarray) -> bytes:
    """Sorted 64-bit values as byte planes of their differences; the leading planes are all but empty."""
    d = np.diff(h, prepend=np.uint64(0))
    return np.ascontiguousarray(d.view(np.uint8).reshape(-1, 8).T).tobytes()


def unpack_sorted(raw: bytes) -> np.ndarray:
    d = np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(8, -1).T)
    return np.cumsum(d.view(np.uint64).reshape(-1), dtype=np.uint64)


def _pack_owners(ids: np.ndarray, crcs: np.ndarray, owner: np.ndarray, place: np.ndarray) -> bytes:
    """Window owners of a blob: a table of the documents present, and a place in the run of all their windows' bounds.

    A window is numbered by its document's base, the sum of the largest places before it, plus its place.
    """
    used, at = np.unique(owner, return_inverse=True)
    wide = np.zeros(len(used), np.int64)
    np.maximum.at(wide, at, place + 1)
    number = (np.cumsum(wide) - wide)[at] + place
    table = zlib.compress(pack_sorted(ids[used].view(np.uint64)) + wide.astype(np.uint32).tobytes(), 1) + crcs[used].tobytes()
    planes = max(1, (int(wide.sum()).bit_length() + 7) // 8)
    body = np.ascontiguousarray(number.astype(np.uint64).view(np.uint8).reshape(-1, 8)[:, :planes].T).tobytes()
    return struct.pack("<III", len(used), len(table), planes) + table + body


def _unpack_owners(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """doc_id, crc32 of the text and place of each window of a blob."""
    n, size, planes = struct.unpack_from("<III", raw)
    table, body = raw[12 : 12 + size], np.frombuffer(raw, np.uint8, offset=12 + size).reshape(planes, -1)
    head = zlib.decompress(table[: size - 4 * n])
    ids, wide = unpack_sorted(head[: 8 * n]).view(np.int64), np.frombuffer(head, np.uint32, offset=8 * n).astype(np.int64)
    number = np.zeros((body.shape[1], 8), np.uint8)
    number[:, :planes] = body.T
    number = number.view(np.int64).reshape(-1)
    end = np.cumsum(wide)
    at = np.searchsorted(end, number, "right")
    return ids[at], np.frombuffer(table, np.uint32, n, size - 4 * n)[at], number - (end - wide)[at]


def _sorted_groups(h: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Stable order by (h, c) and the first places of equal pairs in it."""
    order = np.argsort(h, kind="stable")
    hs, cs = h[order], c[order]
    same = hs[1:] == hs[:-1]
    if (same & (cs[1:] != cs[:-1])).any():
        order = np.lexsort((c, h))
        hs, cs = h[order], c[order]
        same = (hs[1:] == hs[:-1]) & (cs[1:] == cs[:-1])
    return order, np.flatnonzero(np.concatenate([[True], ~same])) if len(h) else np.zeros(0, np.int64)


class _Chunk:
    """Some documents of a task, in order of id, with their distinct windows."""

    def __init__(self, rows: list[tuple[int, str | None]], k: int):
        rows = sorted(rows, key=lambda r: r[0])
        self.ids = np.array([r[0] for r in rows], np.int64)
        raw = [(r[1] or "").encode() for r in rows]
        self.crcs = np.array([zlib.crc32(x) for x in raw], np.uint32)
        offsets = np.concatenate([[0], np.cumsum([len(x) for x in raw])]).astype(np.int64)
        hashes, checks, owners, places = [], [], [], []
        i = 0
        while i < len(rows):  # in slices, to keep the passes in cache
            j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + 2 * textkit.SLICE, "right")) - 1)
            data = np.frombuffer(b"".join(raw[i:j]), np.uint8)
            w = textkit.words(data, offsets[i : j + 1] - offsets[i], False)
            h, at = textkit.grams(w, k)
            c, _ = textkit.grams(w, k, textkit.mix(w.hash ^ _SECOND))
            owner = np.searchsorted(w.first, at, "right") - 1
            hashes.append(h), checks.append((c >> np.uint64(32)).astype(np.uint32)), owners.append((owner + i).astype(np.int32)), places.append((at - w.first[owner]).astype(np.int32))
            i = j
        self.h, self.c = np.concatenate(hashes), np.concatenate(checks)
        self.owner, self.place = np.concatenate(owners), np.concatenate(places)
        self.order = np.argsort(self.h, kind="stable")

    def bounds(self, buckets: int) -> np.ndarray:
        edges = (np.arange(1, buckets, dtype=np.uint64)) * np.uint64(2**64 // buckets if buckets > 1 else 0)
        return np.concatenate([[0], np.searchsorted(self.h[self.order], edges), [len(self.order)]])


def _chunks(batches: Iterator[pa.RecordBatch], k: int, limit: int) -> Iterator[_Chunk]:
    rows, held = [], 0
    for batch in batches:
        for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text")):
            text = text.as_py()
            rows.append((doc, text))
            held += len(text or "") + 8
            if held >= limit:
                yield _Chunk(rows, k)
                rows, held = [], 0
                textkit.release()
    if rows:
        yield _Chunk(rows, k)
        textkit.release()


def _send(batches: Iterator[pa.RecordBatch], k: int, buckets: int, limit: int) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in BLOB.split(", ")]
    for chunk in _chunks(batches, k, limit):
        h, c, o, p = (x[chunk.order] for x in (chunk.h, chunk.c, chunk.owner, chunk.place))
        edge = chunk.bounds(buckets)
        out = [[], [], [], []]
        for b in np.flatnonzero(np.diff(edge)):
            s = slice(edge[b], edge[b + 1])
            for column, x in zip(out, (int(b), pack_sorted(h[s]), c[s].tobytes(), _pack_owners(chunk.ids, chunk.crcs, o[s], p[s]))):
                column.append(x)
        if out[0]:
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, [pa.int32(), pa.binary(), pa.binary(), pa.binary()])], names)


class Run:
    """One run's files: a sorted, immutable part per bucket."""

    @staticmethod
    def write(uri: str, bucket: int, h: np.ndarray, c: np.ndarray) -> None:
        fs, root = pafs.FileSystem.from_uri(uri)
        fs.create_dir(root, recursive=True)
        part = f"{root}/.{uuid.uuid4().hex}.part"
        with fs.open_output_stream(part) as f:
            body = zlib.compress(pack_sorted(h), 1)
            f.write(struct.pack("<QQ", len(h), len(body)) + body + c.tobytes())
        fs.move(part, f"{root}/{bucket:08d}.run")

    @staticmethod
    def read(uri: str, bucket: int) -> tuple[np.ndarray, np.ndarray]:
        fs, root = pafs.FileSystem.from_uri(uri)
        name = f"{root}/{bucket:08d}.run"
        if fs.get_file_info(name).type == pafs.FileType.NotFound:
            return np.zeros(0, np.uint64), np.zeros(0, np.uint32)
        with fs.open_input_stream(name) as f:
            n, size = struct.unpack("<QQ", f.read(16))
            return unpack_sorted(zlib.decompress(f.read(size))), np.frombuffer(f.read(4 * n), np.uint32)


def _held(h: np.ndarray, c: np.ndarray, old_h: np.ndarray, old_c: np.ndarray) -> np.ndarray:
    """Which (h, c) the sorted run holds."""
    at = np.searchsorted(old_h, h, "left")
    found = np.zeros(len(h), bool)
    todo = np.arange(len(h))
    while len(todo):  # as many rounds as a hash has different checks: nearly always one
        inside = at[todo] < len(old_h)
        todo = todo[inside]
        todo = todo[old_h[at[todo]] == h[todo]]
        ok = old_c[at[todo]] == c[todo]
        found[todo[ok]] = True
        todo = todo[~ok]
        at[todo] += 1
    return found


def _merge(batches: Iterator[pa.RecordBatch], runs: list[str], new: str | None, shares: int) -> Iterator[pa.RecordBatch]:
    """Joins one bucket's new hashes with all runs; writes the new run; gives the windows that are not the first, packed by share."""
    batches = [x for x in batches if x.num_rows]
    if not batches:
        return
    blobs = pa.Table.from_batches(batches)
    bucket = blobs.column("bucket")[0].as_py()
    h = np.concatenate([unpack_sorted(x.as_py()) for x in blobs.column("hashes")])
    c = np.concatenate([np.frombuffer(x.as_py(), np.uint32) for x in blobs.column("checks")])
    d, crc, place = (np.concatenate(x) for x in zip(*(_unpack_owners(x.as_py()) for x in blobs.column("owners"))))
    order, first = _sorted_groups(h, c)
    oldest = np.minimum.reduceat(d[order], first)
    group = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(order))))
    uh, uc = h[order[first]], c[order[first]]
    known = np.zeros(len(first), bool)
    for run in runs:
        known |= _held(uh, uc, *Run.read(run, bucket))
    later = np.empty(len(h), bool)
    later[order] = known[group] | (d[order] > oldest[group])
    if new:
        Run.write(new, bucket, uh[~known], uc[~known])
    del h, c, order, group, uh, uc, known
    d, crc, place = d[later], crc[later], place[later]
    with np.errstate(over="ignore"):
        share = (textkit.mix((d.view(np.uint64) ^ (crc.astype(np.uint64) << np.uint64(32))) * _SHARE) % np.uint64(shares)).astype(np.int32)
    by = np.lexsort((place, crc, d, share))
    d, crc, place, share = d[by], crc[by], place[by], share[by]
    owner = np.cumsum(np.concatenate([[0], (d[1:] != d[:-1]) | (crc[1:] != crc[:-1])])) if len(d) else by
    at = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]])) if len(d) else by
    ids, crcs = d[at], crc[at]
    edge = np.searchsorted(share, np.arange(shares + 1))
    full = np.flatnonzero(np.diff(edge))
    packed = [_pack_owners(ids, crcs, owner[edge[i] : edge[i + 1]], place[edge[i] : edge[i + 1]]) for i in full]
    textkit.release()
    yield pa.RecordBatch.from_arrays([pa.array(full, pa.int32()), pa.array(packed, pa.binary())], ["share", "owners"])


def _gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row a document of a share, with all its places."""
    parts = [_unpack_owners(x.as_py()) for batch in batches for x in batch.column("owners")]
    if not parts:
        return
    d, crc, place = (np.concatenate(x) for x in zip(*parts))
    del parts
    by = np.lexsort((place, crc, d))
    d, crc, place = d[by], crc[by], place[by].astype(np.int32)
    first = np.flatnonzero(np.concatenate([[True], (d[1:] != d[:-1]) | (crc[1:] != crc[:-1])]))
    bounds = pa.array(np.append(first, len(d)), pa.int32())
    yield pa.RecordBatch.from_arrays([pa.array(d[first]), pa.array(crc[first].astype(np.int64)), pa.ListArray.from_arrays(bounds, pa.array(place))], ["doc_id", "crc", "places"])
    textkit.release()


def _mark(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    """Rows (doc_id, text, hits: lists of places) without the words that a hit covers."""
    for batch in batches:
        for part in textkit.slices(batch):
            n_words, removed, kept = [], [], []
            for text, hits in zip(part.column("text"), part.column("hits")):
                words = (text.as_py() or "").encode().split()
                cut = 0
                if hits.is_valid and len(hits.values):
                    mark = np.zeros(len(words) + 1, np.int32)
                    for one in hits.values:
                        place = one.values.to_numpy()
                        np.add.at(mark, place, 1)
                        np.add.at(mark, place + k, -1)
                    gone = np.cumsum(mark)[:-1] > 0
                    n_words.append(len(words))
                    cut = int(gone.sum())
                    words = [w for w, x in zip(words, gone.tolist()) if not x]
                else:
                    n_words.append(len(words))
                removed.append(cut)
                kept.append(b" ".join(words).decode())
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n_words, pa.int64()), pa.array(removed, pa.int64()), pa.array(kept, pa.string())], ["doc_id", "n_words", "n_removed", "kept"])
        textkit.release()


def without(docs: DataFrame, hits: DataFrame, k: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_removed, kept of every row of ``docs``, by its hits."""
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    own = hits.groupBy("doc_id", "crc").agg(F.collect_list("places").alias("hits"))  # bounded by one text's words
    named = docs.where("doc_id is not null").withColumn("crc", F.crc32(F.encode(F.coalesce("text", F.lit("")), "UTF-8")))
    marked = named.join(own, ["doc_id", "crc"], "left").select("doc_id", "text", "hits").mapInArrow(lambda it: _mark(it, k), RESULT)
    words = F.filter(F.split(F.coalesce("text", F.lit("")), "[ \t-\r]+"), lambda x: x != "")
    return marked.unionByName(docs.where("doc_id is null").select("doc_id", F.size(words).cast("long").alias("n_words"), F.lit(0).cast("long").alias("n_removed"), F.array_join(words, " ").alias("kept")))


class WindowIndex:
    """The index in the shared folder: runs in order of arrival."""

    def __init__(self, spark: SparkSession, scratch: Scratch, k: int = WINDOW, buckets: int = 64, chunk_bytes: int = CHUNK_BYTES, fanout: int = 8):
        self.spark, self.scratch, self.k, self.buckets, self.chunk_bytes, self.fanout = spark, scratch, k, buckets, chunk_bytes, fanout
        self.runs: list[str] = []
        self.n = self.compacted = 0

    def add(self, docs: DataFrame, keep_run: bool = True) -> DataFrame:
        """Hits of a batch: windows that earlier batches, or smaller ids of its own, have; the rest is indexed.

        Rows with null ids are left out.
        """
        self.n += 1
        docs = docs.select(F.col("doc_id").cast("long"), "text").where("doc_id is not null")
        k, buckets, limit, runs = self.k, self.buckets, self.chunk_bytes, list(self.runs)
        new = self.scratch.path(f"run-{self.n}-{uuid.uuid4().hex[:8]}") if keep_run else None
        sent = docs.mapInArrow(lambda it: _send(it, k, buckets, limit), BLOB).repartitionById(buckets, "bucket")  # one task a bucket
        packed = sent.mapInArrow(lambda it: _merge(it, runs, new, buckets), PACKED).repartitionById(buckets, "share")  # one task a share
        hits = self.scratch.table(packed.mapInArrow(_gather, HITS), f"hits-{self.n}")
        if new:
            self.runs.append(new)
            if len(self.runs) >= self.fanout:
                self.compact()
        return hits

    def compact(self) -> None:
        """Merges all runs into one, bucket by bucket; the old ones go."""
        if len(self.runs) < 2:
            return
        runs, new = list(self.runs), self.scratch.path(f"run-{self.n}-{uuid.uuid4().hex[:8]}")

        def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for b in batch.column(0).to_pylist():
                    parts = [Run.read(r, b) for r in runs]
                    h, c = np.concatenate([x[0] for x in parts]), np.concatenate([x[1] for x in parts])
                    order, first = _sorted_groups(h, c)
                    Run.write(new, b, h[order[first]], c[order[first]])
                    yield pa.RecordBatch.from_arrays([pa.array([b], pa.int64())], ["id"])

        self.spark.range(0, self.buckets, 1, self.buckets // 4 + 1).mapInArrow(merge, "id long").count()
        self.runs = [new]
        self.compacted += 1
        for r in runs:
            self.scratch.drop(r.removeprefix(self.scratch.root + "/"))


def id_ranges(docs: DataFrame, n: int) -> list[Column]:
    """Conditions that deal the ids into ``n`` ascending ranges of about equal row counts."""
    cut = sorted(set(docs.approxQuantile("doc_id", [i / n for i in range(1, n)], 0.01))) if n > 1 else []
    cut = [int(x) for x in cut]
    d = F.col("doc_id")
    edges = [None, *cut, None]
    return [(d.isNotNull() if a is None else d > a) & (F.lit(True) if b is None else d <= b) for a, b in zip(edges, edges[1:])]


def dedup_windows(docs: DataFrame, scratch: Scratch, k: int = WINDOW, batches: int = BATCHES, stable: bool = False, bucket_bytes: int = BUCKET_BYTES, fanout: int = FANOUT) -> DataFrame:
    """doc_id, n_words, n_removed, kept: every word goes that a window shares with a smaller doc_id.

    The table is taken in as ``batches`` ranges of ascending ids or more, if these exceed
    BATCH_BYTES, so that all earlier runs are of smaller ids.  ``stable``: the table gives
    the same rows whenever it is read; anything else is written down first.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    if not stable:
        docs = scratch.table(docs, "docs")
    total = int(docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0])
    batches = max(batches, -(-total // BATCH_BYTES))
    buckets = 1 << (total // batches // bucket_bytes).bit_length()
    index = WindowIndex(spark, scratch, k, buckets, fanout=fanout)
    ranges = id_ranges(docs.where("doc_id is not null"), batches)
    hits = [index.add(docs.where(one), i + 1 < len(ranges)) for i, one in enumerate(ranges)]
    for run in index.runs:  # this index serves one table
        scratch.drop(run.removeprefix(scratch.root + "/"))
    return without(docs, reduce(DataFrame.unionByName, hits), k)
