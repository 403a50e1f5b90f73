"""Near-duplicates: MinHash with banding, signature verification, exact confirmation, components.

A document's set holds its distinct k-word shingles (a shorter text is one shingle).
Equal sets become one node.  128 universal hash minima make 32 bands of four; a pair at
similarity 0.8 shares no band with probability 5e-8.  Candidates are never all pairs of
a band's bucket: first every member meets the bucket's least node.  In buckets that still
hold more than one component, the signatures of the members outside the largest one are
then compared with all others', block against block of bounded size, in memory; what is
sent on are only pairs of different components whose signatures agree.  So no link between
components is lost, and a group of copies gives rows in proportion to its size.  A pair is
discarded if its minima lie five standard deviations below the threshold, or if the parity
sketches of its sets, 2,048 bits each, differ in more bits than sets at the threshold can:
that bound is exact.  The rest is decided on full sets.

Sets are named by 128-bit hashes; each distinct name gets a number of its own, the node.
A bucket of b nodes outside its largest component sends each row about b / BLOCK times.

Defined cases: null or empty text has an empty set and links with nothing; a null doc_id
links nothing and has a null component; rows are judged by their texts, so two texts under
one doc_id may be in two components, each named by the least doc_id it reaches (a row is
kept if that is its own); ties go to the least doc_id; equal rows get equal results; an
empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit
from .components import star_components
from .storage import Scratch

BANDS, ROWS = 32, 4
HASHES = BANDS * ROWS
SKETCH = 2048
WIDTH = HASHES + SKETCH // 8
BLOCK = 512
#: Size of the bit field of wanted document ids: 8 MB, whatever the data.
FILTER_BITS = 1 << 26
#: Rows of a few hundred bytes that one task takes well.
ROWS_A_TASK = 8_000
_RNG = np.random.Generator(np.random.PCG64(99))
_A = _RNG.integers(0, 2**31, HASHES, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
_B = _RNG.integers(0, 2**32, HASHES, dtype=np.uint32)
_BAND = _RNG.integers(1, 2**63, BANDS, dtype=np.uint64)
SIGNED = "doc_id long, text_key long, n_shingles long, name binary, bands array<long>, sig binary"


def minima(shingles: np.ndarray) -> np.ndarray:
    """The minimum of each universal hash over a non-empty set of 64-bit shingles."""
    x = (shingles >> np.uint64(32)).astype(np.uint32)
    low = np.full(HASHES, 0xFFFFFFFF, np.uint32)
    for i in range(0, len(x), 2048):
        h = _A[:, None] * x[None, i : i + 2048]
        h += _B[:, None]
        np.minimum(low, h.min(1), out=low)
    return low


def parity(shingles: np.ndarray) -> np.ndarray:
    """One bit per hash cell: whether an odd number of shingles falls into it.

    Two sets' sketches differ in at most as many bits as the sets do in shingles.
    """
    return np.packbits(np.bincount((shingles & np.uint64(SKETCH - 1)).astype(np.int64), minlength=SKETCH) & 1)


def set_name(shingles: np.ndarray) -> bytes:
    """128-bit name of a set."""
    return hashlib.blake2b(shingles.tobytes(), digest_size=16).digest()


def _sign(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in textkit.slices(batch):
            value, bound = textkit.gram_sets(textkit.words(*textkit.text_bytes(part.column("text")), True), k)
            size = np.diff(bound)
            names, bands, sigs = [], [], []
            known: dict[bytes, tuple] = {}
            for i in range(part.num_rows):
                if not size[i]:
                    names.append(None), bands.append(None), sigs.append(None)
                    continue
                own = value[bound[i] : bound[i + 1]]
                name = set_name(own)
                if name not in known:
                    low = minima(own)
                    with np.errstate(over="ignore"):
                        b = _BAND.copy()
                        for r in range(ROWS):
                            b = textkit.mix(b + low[r::ROWS].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
                    known[name] = (b.view(np.int64), low.astype(np.uint8).tobytes() + parity(own).tobytes())
                names.append(name), bands.append(known[name][0]), sigs.append(known[name][1])
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("text_key"), pa.array(size, pa.int64()), pa.array(names, pa.binary()), pa.array(bands, pa.list_(pa.int64())), pa.array(sigs, pa.binary())], ["doc_id", "text_key", "n_shingles", "name", "bands", "sig"])
        textkit.release()


def signatures(docs: DataFrame, k: int) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_key"), "text").mapInArrow(lambda it: _sign(it, k), SIGNED)


def _sets(batches: Iterator[pa.RecordBatch], k: int, wanted: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Sets of the documents whose id has its bit in ``wanted``."""
    for batch in batches:
        ids = batch.column("doc_id").fill_null(-1).to_numpy(zero_copy_only=False)
        at = ids & (FILTER_BITS - 1)
        picked = batch.filter(pa.array((wanted[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1))
        for part in textkit.slices(picked):
            value, bound = textkit.gram_sets(textkit.words(*textkit.text_bytes(part.column("text")), True), k)
            own = [value[bound[i] : bound[i + 1]] for i in range(part.num_rows)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([set_name(x) if len(x) else None for x in own], pa.binary()), pa.array([x.tobytes() for x in own], pa.binary())], ["rep", "name", "shingles"])
        textkit.release()


class _Signatures:
    """Minima and parity sketches of some nodes, in memory."""

    def __init__(self, sig: pa.ChunkedArray | pa.Array, n: np.ndarray, percent: int):
        raw = np.frombuffer(b"".join(sig.to_pylist()), np.uint8).reshape(-1, WIDTH)
        self.minima = np.ascontiguousarray(raw[:, :HASHES])
        self.odd = np.ascontiguousarray(raw[:, HASHES:]).view(np.uint64)
        self.n, self.percent = n, percent
        s = percent / 100
        self.least = int(HASHES * s - 5 * (HASHES * s * (1 - s)) ** 0.5)

    def close(self, a: np.ndarray, other: _Signatures, b: np.ndarray) -> np.ndarray:
        """Whether the pairs (a, b), broadcast together, may be at the threshold by their sketches."""
        d = np.bitwise_count(self.odd[a] ^ other.odd[b]).sum(-1, dtype=np.int64)
        return d * (100 + self.percent) <= (self.n[a] + other.n[b]) * (100 - self.percent)

    def near(self, a: np.ndarray, other: _Signatures, b: np.ndarray) -> np.ndarray:
        """Whether enough minima are equal."""
        return (self.minima[a] == other.minima[b]).sum(-1) >= self.least


def _alike(batches: Iterator[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    """Pairs that their signatures do not rule out."""
    for batch in batches:
        if batch.num_rows:
            x, y = (_Signatures(batch.column(f"sig_{s}"), batch.column(f"n_{s}").to_numpy(), percent) for s in "uv")
            at = np.arange(batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column("u"), batch.column("v")], ["u", "v"]).filter(pa.array(x.close(at, y, at) & x.near(at, y, at)))


def _confirm(batches: Iterator[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        keep = []
        for a, b in zip(batch.column("set_u"), batch.column("set_v")):
            x, y = np.frombuffer(a.as_buffer(), np.uint64), np.frombuffer(b.as_buffer(), np.uint64)
            common = len(np.intersect1d(x, y, assume_unique=True))
            keep.append(100 * common >= percent * (len(x) + len(y) - common))
        yield pa.RecordBatch.from_arrays([batch.column("u"), batch.column("v")], ["u", "v"]).filter(pa.array(keep, pa.bool_()))


def _blocks(batches: Iterator[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    """Per (band, i, j), in sorted rows: pairs of different components that may be at the threshold.

    A pair is given by the first of the bands that it shares, by the keys of the buckets: the
    bytes of the minima in a signature also agree in bands that the pair does not share.
    """
    keys, parts = ("band", "i", "j"), ("minor", "node", "c", "n")

    def compare(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        minor, node, c, n = (rows.column(x).to_numpy() for x in parts)
        if minor.all() or not minor.any():
            return
        pos = rows.column("pos")[0].as_py()
        sig = _Signatures(rows.column("sig"), n, percent)
        bands = rows.column("bands").combine_chunks().flatten().to_numpy().reshape(-1, BANDS)
        every, few = np.flatnonzero(~minor), np.flatnonzero(minor)
        for k in range(0, len(few), 32):
            some = few[k : k + 32]
            other = c[some][:, None] != c[every][None, :]
            if other.any():
                x, y = np.nonzero(other & sig.close(some[:, None], sig, every[None, :]))
                a, b = some[x], every[y]
                own = (bands[a] == bands[b]).argmax(1) == pos
                own &= sig.near(a, sig, b)
                if own.any():
                    a, b = node[a[own]], node[b[own]]
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["u", "v"])

    def starts(rows: pa.Table) -> np.ndarray:
        k = [rows.column(x).to_numpy() for x in keys]
        return np.flatnonzero(np.concatenate([[True], np.any([x[1:] != x[:-1] for x in k], axis=0)]))

    held: pa.Table | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = pa.Table.from_batches([batch])
        rows = pa.concat_tables([held, rows]).combine_chunks() if held is not None else rows
        first = starts(rows)
        for a, b in zip(first[:-1], first[1:]):
            yield from compare(rows.slice(a, b - a))
        held = rows.slice(first[-1])
    if held is not None:
        yield from compare(held)


class _Search:
    """Candidate search over one table of documents."""

    def __init__(self, docs: DataFrame, scratch: Scratch, k: int, percent: int):
        self.docs, self.scratch, self.k, self.percent, self.n = docs.select(F.col("doc_id").cast("long"), "text"), scratch, k, percent, 0
        self.signed = scratch.table(signatures(docs, k), "signed")
        self.tasks = self.signed.count() // ROWS_A_TASK + 1
        have = self.signed.where("name is not null and doc_id is not null")
        distinct = have.groupBy("name").agg(F.min("doc_id").alias("rep"), F.first("bands").alias("bands"), F.first("sig").alias("sig"), F.first("n_shingles").alias("n"))
        self.nodes = scratch.table(distinct.withColumn("node", F.monotonically_increasing_id()), "nodes", self.tasks)  # the numbers are fixed once written

    def _table(self, df: DataFrame, name: str, tasks: int | None = None) -> DataFrame:
        """A table of about as many rows as there are documents, or of ``tasks`` tasks."""
        self.n += 1
        return self.scratch.table(df, f"{name}-{self.n}", tasks or self.tasks)

    def alike(self, pairs: DataFrame) -> DataFrame:
        """Pairs (u, v) whose signatures are near the threshold or above."""
        sig, percent = self.nodes.select("node", "sig", "n"), self.percent
        both = pairs.join(sig.toDF("u", "sig_u", "n_u"), "u").join(sig.toDF("v", "sig_v", "n_v"), "v")
        return both.mapInArrow(lambda it: _alike(it, percent), "u long, v long")

    def links(self, pairs: DataFrame) -> DataFrame:
        """Pairs (u, v) of nodes at the threshold or above, decided on their full sets."""
        near = self._table(pairs, "near")
        ids = near.select(F.col("u").alias("node")).unionByName(near.select(F.col("v").alias("node"))).distinct()
        wanted = self._table(ids.join(self.nodes.select("node", "name", "rep"), "node"), "wanted")
        k, percent = self.k, self.percent
        # a bit field of fixed size keeps texts that are not wanted from being hashed and sent; the join decides
        code = F.pmod("rep", F.lit(FILTER_BITS)) + 1
        field = wanted.groupBy(F.bitmap_bucket_number(code).alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(code)).alias("bits"))
        bits = np.zeros(FILTER_BITS // 8, np.uint8)
        for r in field.collect():  # FILTER_BITS / 8 bytes at most
            bits[(r["b"] - 1) * 4096 : r["b"] * 4096] = np.frombuffer(r["bits"], np.uint8)
        held = self.docs.sparkSession.sparkContext.broadcast(bits)
        found = self.docs.mapInArrow(lambda it: _sets(it, k, held.value), "rep long, name binary, shingles binary")
        sets = self._table(found.join(wanted, ["name", "rep"]).groupBy("node").agg(F.first("shingles").alias("shingles")), "sets")
        both = near.join(sets.toDF("u", "set_u"), "u").join(sets.toDF("v", "set_v"), "v")
        return self._table(both.mapInArrow(lambda it: _confirm(it, percent), "u long, v long"), "links")

    def run(self) -> DataFrame:
        """(node, component) of all linked nodes."""
        every = self.nodes.select("node", F.posexplode("bands").alias("pos", "band"))
        shared = self._table(every.groupBy("band").agg(F.min("node").alias("first"), F.count("*").alias("n")).where("n > 1").drop("n"), "shared")
        members = self._table(every.join(shared, "band"), "members")
        pairs = members.where("node <> first").select(F.least("first", "node").alias("u"), F.greatest("first", "node").alias("v")).distinct()
        comp = self._table(star_components(self.links(self.alike(pairs)), self.scratch, "first"), "comp")
        more = self.links(self.across(members, comp))
        edges = comp.select(F.col("node").alias("u"), F.col("component").alias("v")).unionByName(more)
        return self._table(star_components(edges, self.scratch, "second"), "comp")

    def across(self, members: DataFrame, comp: DataFrame) -> DataFrame:
        """Candidate pairs of different components that share a bucket."""
        own = self._table(members.select("pos", "band", "node").join(comp, "node", "left").select("pos", "band", "node", F.coalesce("component", "node").alias("c")), "own")
        sizes = own.groupBy("band", "c").agg(F.count("*").alias("n"))
        top = sizes.groupBy("band").agg(F.max(F.struct("n", "c")).alias("top"), F.sum("n").alias("all"), F.count("*").alias("k")).where("k > 1")
        size = lambda c: F.ceil(c / F.lit(BLOCK)).cast("int")
        active = self._table(top.select("band", F.col("top.c").alias("largest"), size(F.col("all")).alias("ni"), size(F.col("all") - F.col("top.n")).alias("nj")), "active")
        rows = own.join(active, "band").withColumn("minor", F.explode(F.when(F.col("c") != F.col("largest"), F.array(F.lit(False), F.lit(True))).otherwise(F.array(F.lit(False)))))
        block = lambda n: F.pmod(F.xxhash64("node"), n).cast("int")
        # each block of all members meets each block of minor ones
        at = F.when(F.col("minor"), F.transform(F.sequence(F.lit(0), F.col("ni") - 1), lambda i: F.struct(i.alias("i"), block(F.col("nj")).alias("j"))))
        at = at.otherwise(F.transform(F.sequence(F.lit(0), F.col("nj") - 1), lambda j: F.struct(block(F.col("ni")).alias("i"), j.alias("j"))))
        rows = rows.select("pos", "band", "node", "c", "minor", F.explode(at).alias("at")).select("pos", "band", "at.i", "at.j", "node", "c", "minor")
        rows = rows.join(self.nodes.select("node", "sig", "n", "bands"), "node").repartition("band", "i", "j").sortWithinPartitions("band", "i", "j")
        percent = self.percent
        return rows.mapInArrow(lambda it: _blocks(it, percent), "u long, v long").distinct()


def near_duplicates(docs: DataFrame, scratch: Scratch, k: int = 5, percent: int = 80) -> DataFrame:
    """Per row: doc_id, text_key (64-bit hash of the text), n_shingles, component_id (least doc_id reachable), kept (it is that document)."""
    search = _Search(docs, scratch, k, percent)
    comp = search.run()
    named = search.nodes.select("node", "rep").join(comp, "node")
    least = named.groupBy("component").agg(F.min("rep").alias("component_id"))
    of_node = scratch.table(named.join(least, "component").select("node", "component_id"), "of-node")
    # nodes without links are named by their least document
    all_nodes = search.nodes.select("node", "name", "rep").join(of_node, "node", "left").select("name", F.coalesce("component_id", "rep").alias("component_id"))
    rows = search.signed.select("doc_id", "text_key", "n_shingles", "name").join(scratch.table(all_nodes, "all-nodes"), "name", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    out = rows.select("doc_id", "text_key", "n_shingles", component.alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)))
