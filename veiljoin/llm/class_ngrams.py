"""Language-model scoring with class n-grams.

Words are put into classes by exchange clustering, which seeks the largest likelihood of
class bigrams.  A token's probability is its class's transition times the word given its
class, both smoothed and interpolated with the unigram model.

Clustering starts from full sweeps over the bigrams of the SEEDS most frequent words; that
is a start, not a limit.  Distributed sweeps over the whole text then move words of the
whole vocabulary by the same gain, seeds included: the first gives every other word its
class, each further one moves half of all words by turns (by hash, so that neighbours
don't swap places at once), with class bigrams counted anew each time.  Every word seen twice or more
has a class of its own choice, whatever its frequency and the corpus's size; words seen
once tell what unknown words are like, and share a class with them.

Counts cover all words of all training texts and stay distributed.  Texts are read once into
blocks of bounded size: a block's distinct words and its bigrams, by the words' places in it.
Each pass goes over these.  The ``head`` most frequent words are broadcast, which only saves
questions: a block asks once a pass for the classes of its other words, by buckets of
their hashes, with the same result (a test compares them).  A bit field of fixed size keeps
words seen once out of these questions.

Words are told apart by 64-bit hashes.  Gains leave out bigrams of a word with its own class.

Defined cases: null or empty text is the end token alone; a null doc_id counts as empty
text when documents are held out; equal rows get equal scores but for the rounding of sums;
an empty training table gives the smoothed values of an empty count table.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkit
from .storage import Scratch

CLASSES = 64
#: Words that are broadcast (with the bit field, 11 MB): a matter of speed alone.
HEAD = 1 << 17
SEEDS = 1024
SWEEPS = 3
ADD = 0.1
#: Weight of the class model; the rest is the unigram model's, so that a small corpus can't make it far worse than that.
LAMBDA = 0.9
END, RARE = 0, 1
FIRST = 2  # classes from here hold words
UNSET = -1
#: Size of the bit field of words seen twice or more that aren't broadcast: 8 MB, whatever the data.
FIELD_BITS = 1 << 26
#: Bytes of text per bucket of word statistics.
BUCKET_BYTES = 16 << 20
#: Tokens after which a block is given up: bounds what a task holds.
BLOCK_TOKENS = 1 << 20
BLOCK = "block long, ends long, size long, hash binary, seen binary, follow binary, next binary, times binary"
ASKED = "block long, bucket int, payload binary"
PASS = "bucket int, payload binary, cell array<int>, n array<long>"


def _each(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, textkit.Words]]:
    for batch in batches:
        for part in textkit.slices(batch, limit=textkit.SLICE):
            yield part, textkit.words(*textkit.text_bytes(part.column("text")), True)
        textkit.release()


def _summed(keys: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, rising, and the sum of each one's ``n``."""
    if not len(keys):
        return keys, n
    if keys.min() >= 0 and keys.max() < 1 << 31 and n.max() < 1 << 32:  # one sort of both is much faster
        both = (keys << 32) | n
        both.sort()
        keys, n = both >> 32, both & 0xFFFFFFFF
    else:
        order = np.argsort(keys, kind="stable")
        keys, n = keys[order], n[order]
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[first], np.add.reduceat(n, first)


def _pack(x: np.ndarray) -> bytes:
    """Numbers below 2**32 by byte planes, which compress well."""
    return np.ascontiguousarray(x.astype(np.uint32).view(np.uint8).reshape(-1, 4).T).tobytes()


def _unpack(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(4, -1).T).view(np.uint32).reshape(-1).astype(np.int64)


def _block(number: int, held: list[textkit.Words]) -> dict:
    """A row of BLOCK: words by rising hash; bigrams by places from 1, as an end is 0; ``follow`` counts each first one's."""
    hashes, at = np.unique(np.concatenate([w.hash for w in held]), return_inverse=True)
    ends = sum(len(w.first) - 1 for w in held)
    line, i, j = np.zeros(len(at) + ends + 1, np.int64), 0, 1
    for w in held:
        line[j + np.arange(len(w.hash)) + w.text] = at[i : i + len(w.hash)] + 1
        i, j = i + len(w.hash), j + len(w.hash) + len(w.first) - 1
    keys, n = np.unique(line[:-1] * (len(hashes) + 1) + line[1:], return_counts=True)
    before, after = np.divmod(keys, len(hashes) + 1)
    return {
        "block": number, "ends": ends, "size": sum(len(w.data) for w in held), "hash": hashes.tobytes(), "seen": _pack(np.bincount(at, minlength=len(hashes))),
        "follow": _pack(np.bincount(before, minlength=len(hashes) + 1)), "next": _pack(after), "times": _pack(n),
    }


def _blocks(docs: DataFrame) -> DataFrame:
    schema = pa.schema([("block", pa.int64()), ("ends", pa.int64()), ("size", pa.int64()), *((c, pa.binary()) for c in ("hash", "seen", "follow", "next", "times"))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number, held, tokens = TaskContext.get().partitionId() << 32, [], 0
        for _, w in _each(batches):
            held.append(w)
            tokens += len(w.hash) + len(w.first) - 1
            if tokens > BLOCK_TOKENS:
                yield pa.RecordBatch.from_pylist([_block(number, held)], schema=schema)
                number, held, tokens = number + 1, [], 0
        if held:
            yield pa.RecordBatch.from_pylist([_block(number, held)], schema=schema)

    return docs.select("text").mapInArrow(run, BLOCK)


def _bigrams(row: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    follow = _unpack(row["follow"])
    return np.repeat(np.arange(len(follow)), follow), _unpack(row["next"]), _unpack(row["times"])


def _tallied(blocks: DataFrame, columns: list[str], keys) -> DataFrame:
    """Sum per key over all blocks; ``keys`` maps a row of a block to distinct 64-bit keys and their numbers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, held = [], 0

        def given() -> Iterator[pa.RecordBatch]:
            k, n = _summed(np.concatenate([k for k, _ in parts]), np.concatenate([n for _, n in parts]))
            for i in range(0, len(k), 500_000):
                yield pa.RecordBatch.from_arrays([pa.array(k[i : i + 500_000]), pa.array(n[i : i + 500_000])], ["key", "n"])

        for batch in batches:
            for i in range(batch.num_rows):
                parts.append(keys(batch.slice(i, 1).to_pylist()[0]))
                held += len(parts[-1][0])
                if held > 1_500_000:
                    yield from given()
                    parts, held = [], 0
            textkit.release()
        if parts:
            yield from given()

    return blocks.select(*columns).mapInArrow(run, "key long, n long").groupBy("key").agg(F.sum("n").alias("n"))


def _edges(buckets: int) -> np.ndarray:
    """The least hash of each bucket after the first."""
    return np.arange(1, buckets, dtype=np.uint64) * np.uint64(2**64 // buckets if buckets > 1 else 0)


def _by_bucket(hashes: np.ndarray, buckets: int) -> Iterator[tuple[int, int, int]]:
    """Each bucket that has some of the rising hashes, and their bounds."""
    at = np.concatenate([[0], np.searchsorted(hashes, _edges(buckets)), [len(hashes)]])
    return ((int(b), int(at[b]), int(at[b + 1])) for b in np.flatnonzero(np.diff(at)))


def _answers(asked: DataFrame, lexicon: DataFrame, buckets: int) -> DataFrame:
    """Classes, then counts, of the hashes that blocks ask for; RARE and 0 where ``lexicon`` (key, n, cls) has none."""

    def run(asked: pa.Table, lexicon: pa.Table) -> pa.Table:
        h = lexicon.column("key").to_numpy().astype(np.int64).view(np.uint64)
        order = np.argsort(h)
        h, cls, n = h[order], lexicon.column("cls").to_numpy()[order].astype(np.int8), lexicon.column("n").to_numpy()[order].astype(np.int64)
        out = []
        for x in asked.column("payload").to_pylist():
            q = np.frombuffer(x, np.uint64)
            c, m = np.full(len(q), RARE, np.int8), np.zeros(len(q), np.int64)
            if len(h):
                at = np.minimum(np.searchsorted(h, q), len(h) - 1)
                hit = h[at] == q
                c[hit], m[hit] = cls[at[hit]], n[at[hit]]
            out.append(c.tobytes() + m.tobytes())
        return pa.table({"block": asked.column("block"), "bucket": asked.column("bucket"), "payload": pa.array(out, pa.binary())})

    lexicon = lexicon.select(_bucket(F.col("key"), buckets), "key", "n", "cls")
    return asked.groupBy("bucket").cogroup(lexicon.groupBy("bucket")).applyInArrow(run, ASKED)


def _answered(answers: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Class and count of all hashes that a block asked for, in their order."""
    rows = [x for _, x in sorted(zip(answers.column("bucket").to_pylist(), answers.column("payload").to_pylist()))]
    cls = [np.frombuffer(x, np.int8, len(x) // 9) for x in rows]
    n = [np.frombuffer(x, np.int64, len(x) // 9, len(x) // 9) for x in rows]
    return np.concatenate([np.zeros(0, np.int8), *cls]).astype(np.int64), np.concatenate([np.zeros(0, np.int64), *n])


def _bucket(key: Column, buckets: int) -> Column:
    return (F.shiftrightunsigned(key, 64 - (buckets.bit_length() - 1)) if buckets > 1 else F.lit(0)).cast("int").alias("bucket")


@dataclass
class Vocabulary:
    """The broadcast words sorted by hash: hash, count, class; and the bit field of the others seen twice or more."""

    hash: np.ndarray
    count: np.ndarray
    cls: np.ndarray
    field: np.ndarray

    def __post_init__(self):
        self.bits = max(1, int(np.ceil(np.log2(max(2, len(self.hash))))))
        self.edge = np.searchsorted(self.hash >> np.uint64(64 - self.bits), np.arange((1 << self.bits) + 1, dtype=np.uint64)).astype(np.int32)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Place of each hash, or -1."""
        cell = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        at, end = self.edge[cell], self.edge[cell + 1]
        out = np.full(len(h), -1, np.int64)
        todo = np.flatnonzero(at < end)
        at, end = at[todo], end[todo]
        while len(todo):
            hit = self.hash[at] == h[todo]
            out[todo[hit]] = at[hit]
            at = at + 1
            more = ~hit & (at < end)
            todo, at, end = todo[more], at[more], end[more]
        return out

    def classes(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Place of each hash, or -1, its class, and whether that is to be asked for."""
        at = self.find(h)
        cell = h & np.uint64(FIELD_BITS - 1)
        tail = (at < 0) & ((self.field[(cell >> np.uint64(3)).astype(np.int64)] >> (cell & np.uint64(7)).astype(np.uint8)) & 1 == 1)
        return at, np.where(at >= 0, self.cls[at], RARE) if len(self.cls) else np.full(len(at), RARE), tail

    def read(self, w: textkit.Words) -> _Line:
        """All tokens in a line, an end before the first and after each text."""
        at, cls, tail = self.classes(w.hash)
        n = len(w.first) - 1
        place = np.arange(len(at)) + w.text + 1
        line = _Line(*(np.full(len(at) + n + 1, x, t) for x, t in ((END, np.int32), (-1, np.int64), (0, np.uint64), (False, bool))), place)
        line.cls[place], line.at[place], line.hash[place], line.tail[place] = cls, at, w.hash, tail
        return line


@dataclass
class _Line:
    """Class, place in the vocabulary (or -1), hash and whether the class is to be asked for, of each token of a slice."""

    cls: np.ndarray
    at: np.ndarray
    hash: np.ndarray
    tail: np.ndarray
    place: np.ndarray


def exchange(counts: np.ndarray, classes: int, sweeps: int = 6) -> np.ndarray:
    """Classes 0..classes-1 of words from their bigram counts (words, words), by exchange clustering.

    Words are in order of frequency.  Each is moved to the class that raises the
    likelihood of class bigrams most, until no word moves or the sweeps are used up.
    """
    m = len(counts)
    cls = np.arange(m) % classes
    counts = counts.astype(float)
    phi = lambda x: np.where(x > 0, x * np.log(np.maximum(x, 1e-300)), 0.0)
    hot = np.zeros((m, classes))
    hot[np.arange(m), cls] = 1
    table = hot.T @ counts @ hot
    right_sum, left_sum = counts.sum(1), counts.sum(0)
    out_sum, in_sum = table.sum(1), table.sum(0)
    for _ in range(sweeps):
        moved = 0
        for w in range(m):
            g, self_n = cls[w], counts[w, w]
            r = np.bincount(cls, counts[w], classes)
            l = np.bincount(cls, counts[:, w], classes)  # noqa: E741
            r[g] -= self_n
            l[g] -= self_n
            table[g] -= r
            table[:, g] -= l
            table[g, g] -= self_n
            out_sum[g] -= right_sum[w]
            in_sum[g] -= left_sum[w]
            gain = (phi(table + r[None, :]) - phi(table)).sum(1) + (phi(table + l[:, None]) - phi(table)).sum(0)
            d = np.arange(classes)
            diag = table[d, d]
            gain += phi(diag + r + l + self_n) - phi(diag + r) - phi(diag + l) + phi(diag)
            gain -= phi(out_sum + right_sum[w]) - phi(out_sum) + phi(in_sum + left_sum[w]) - phi(in_sum)
            best = int(gain.argmax())
            if gain[best] <= gain[g] + 1e-9:
                best = g
            moved += best != g
            cls[w] = best
            table[best] += r
            table[:, best] += l
            table[best, best] += self_n
            out_sum[best] += right_sum[w]
            in_sum[best] += left_sum[w]
        if not moved:
            break
    return cls


def _phi(x: np.ndarray) -> np.ndarray:
    return np.where(x > 0, x * np.log(np.maximum(x, 1e-300)), 0.0)


class Gains:
    """What the likelihood of class bigrams gains by a word's being in each class, from its neighbours' classes."""

    SMALL = 16  # counts with a table of their own
    BLOCK = 20_000  # entries at a time

    def __init__(self, table: np.ndarray):
        self.table, self.out, self.into = table, table.sum(1), table.sum(0)
        # rows by side * CLASSES + class of the neighbour: the cells that a word of class c would add to
        self.cells = np.concatenate([table, table.T])  # [left neighbour j -> c], [right neighbour j <- c]
        n = np.arange(self.SMALL + 1)[:, None, None]
        self.small = (_phi(self.cells[None] + n) - _phi(self.cells)[None]).astype(np.float32)
        self.phi = _phi(self.cells)

    def best(self, word: np.ndarray, code: np.ndarray, n: np.ndarray, cls: np.ndarray) -> np.ndarray:
        """The class of the largest gain per word.

        ``word``: rising index of each entry's word; ``code``: side * CLASSES + the neighbour's
        class (side 1: it follows); ``cls``: the words' classes now, or UNSET.
        """
        out = np.empty(len(cls), np.int64)
        start = np.searchsorted(word, np.arange(len(cls) + 1))
        i = 0
        while i < len(cls):  # blocks of words, to bound what is held
            j = max(i + 1, int(np.searchsorted(start, start[i] + self.BLOCK, "right")) - 1)
            s = slice(start[i], start[j])
            out[i:j] = self._best(word[s] - i, code[s], n[s], cls[i:j])
            i = j
        return out

    def _best(self, word: np.ndarray, code: np.ndarray, n: np.ndarray, cls: np.ndarray) -> np.ndarray:
        side = code >= CLASSES
        right, left = (np.bincount(word, np.where(x, n, 0), len(cls)) for x in (side, ~side))
        gain = self.small[np.minimum(n, self.SMALL), code].astype(np.float64)
        big = np.flatnonzero(n > self.SMALL)
        if len(big):
            gain[big] = _phi(self.cells[code[big]] + n[big, None]) - self.phi[code[big]]
        # from its own class a word is taken out first
        own = cls[word]
        has = np.flatnonzero(own >= 0)
        cell = self.cells[code[has], own[has]]
        gain[has, own[has]] = _phi(cell) - _phi(np.maximum(cell - n[has], 0))
        total = np.zeros((len(cls), CLASSES))
        if len(word):
            first = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
            total[word[first]] = np.add.reduceat(gain, first, axis=0)
        total -= _phi(self.out[None] + right[:, None]) - _phi(self.out)[None] + _phi(self.into[None] + left[:, None]) - _phi(self.into)[None]
        has = np.flatnonzero(cls >= 0)
        g = cls[has]
        total[has, g] += _phi(self.out[g] + right[has]) - 2 * _phi(self.out[g]) + _phi(np.maximum(self.out[g] - right[has], 0))
        total[has, g] += _phi(self.into[g] + left[has]) - 2 * _phi(self.into[g]) + _phi(np.maximum(self.into[g] - left[has], 0))
        total[has, g] += 1e-6  # ties stay
        return FIRST + total[:, FIRST:].argmax(1)


def likelihood(table: np.ndarray) -> float:
    """Log-likelihood of class bigrams, but for what classes can't change."""
    return float(_phi(table).sum() - _phi(table.sum(1)).sum() - _phi(table.sum(0)).sum())


def _moves(hashes: np.ndarray, cls: np.ndarray, turn: int) -> np.ndarray:
    """Whether a word may move in this sweep: those without a class in the first, then half of all by turns."""
    return cls == UNSET if turn == 0 else (hashes & np.uint64(1)) == np.uint64(turn % 2)


class _Words:
    """All words of the training texts, the broadcast ones and the table of the others seen twice or more."""

    def __init__(self, docs: DataFrame, scratch: Scratch, head: int):
        self.spark, self.scratch, self.rounds = docs.sparkSession, scratch, 0
        self.blocks = scratch.table(_blocks(docs), "blocks")
        r = self.blocks.agg(F.coalesce(F.sum("ends"), F.lit(0)).alias("n"), F.coalesce(F.sum("size"), F.lit(0)).alias("b")).first()
        self.ends, size = r["n"], int(r["b"])
        self.buckets = 1 << (size // BUCKET_BYTES).bit_length()
        self.counts = scratch.table(_tallied(self.blocks, ["hash", "seen"], lambda r: (np.frombuffer(r["hash"], np.int64), _unpack(r["seen"]))), "counts")
        band = F.floor(F.log2("n") * 4)
        bands = self.counts.groupBy(band.alias("band")).agg(F.count("*").alias("types"), F.sum("n").alias("tokens")).orderBy(F.desc("band")).collect()
        self.tokens, self.types = sum(r["tokens"] for r in bands) + self.ends, sum(r["types"] for r in bands) + (self.ends > 0)
        least, total = None, 0
        for r in bands:
            total += r["types"]
            if total > head:
                break
            least = r["band"]
        inside = (band >= least if least is not None else F.lit(False)) & (F.col("n") > 1)
        top = self.counts.where(inside).toArrow()
        h, n = top.column("key").to_numpy().astype(np.int64).view(np.uint64), top.column("n").to_numpy().astype(np.int64)
        del top
        order = np.argsort(h)
        self.tail = scratch.table(self.counts.where(~inside & (F.col("n") > 1)).withColumn("cls", F.lit(UNSET)), "tail-0")
        field = np.zeros(FIELD_BITS // 8, np.uint8)
        code = F.pmod("key", F.lit(FIELD_BITS)) + 1
        for r in self.tail.groupBy(F.bitmap_bucket_number(code).alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(code)).alias("bits")).collect():  # FIELD_BITS / 8 bytes at most
            field[(r["b"] - 1) * 4096 : r["b"] * 4096] = np.frombuffer(r["bits"], np.uint8)
        self.voc = Vocabulary(h[order], n[order], np.full(len(h), UNSET, np.int8), field)
        self.asked = scratch.table(self.questions(), "asked")
        textkit.release()

    def questions(self) -> DataFrame:
        """The words whose classes a block asks for, by bucket; the same in all passes."""
        held, buckets = self.spark.sparkContext.broadcast(self.voc), self.buckets

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for block, raw in zip(batch.column("block").to_pylist(), batch.column("hash")):
                    h = np.frombuffer(raw.as_buffer(), np.uint64)
                    h = h[held.value.classes(h)[2]]
                    cut = [(b, h[i:j].tobytes()) for b, i, j in _by_bucket(h, buckets)]
                    yield pa.RecordBatch.from_arrays([pa.array([block] * len(cut), pa.int64()), pa.array([b for b, _ in cut], pa.int32()), pa.array([x for _, x in cut], pa.binary())], ["block", "bucket", "payload"])
                textkit.release()

        return self.blocks.select("block", "hash").mapInArrow(run, ASKED)

    def seed(self, seeds: int) -> None:
        """Classes of the most frequent words, by full sweeps over their bigrams."""
        by_count = np.lexsort((self.voc.hash, -self.voc.count))
        m = min(seeds, len(by_count))
        rank = np.full(len(by_count), -1, np.int16)
        rank[by_count[:m]] = np.arange(m)
        held = self.spark.sparkContext.broadcast((self.voc, rank))

        def bigrams(row: dict) -> tuple[np.ndarray, np.ndarray]:
            voc, rank = held.value
            at = voc.find(np.frombuffer(row["hash"], np.uint64))
            r = np.concatenate([[-1], np.where(at >= 0, rank[at], -1) if len(rank) else at]).astype(np.int64)
            a, b, n = _bigrams(row)
            a, b = r[a], r[b]
            both = (a >= 0) & (b >= 0)
            return a[both] * seeds + b[both], n[both]

        found = _tallied(self.blocks, ["hash", "follow", "next", "times"], bigrams).toArrow()  # seeds**2 rows at most
        key, table = found.column("key").to_numpy(), np.zeros((m, m))
        table[key // seeds, key % seeds] = found.column("n").to_numpy()
        del found, key
        self.voc.cls[by_count[:m]] = FIRST + exchange(table, CLASSES - FIRST)
        held.destroy()
        textkit.release()

    def count(self, turn: int | None) -> tuple[np.ndarray, DataFrame]:
        """One pass over all blocks: class bigrams, and the neighbours' classes of the words whose ``turn`` it is, by bucket.

        A class that is still UNSET counts nowhere.
        """
        held, buckets = self.spark.sparkContext.broadcast(self.voc), self.buckets
        schema = pa.schema([("bucket", pa.int32()), ("payload", pa.binary()), ("cell", pa.list_(pa.int32())), ("n", pa.list_(pa.int64()))])

        def run(block: pa.Table, answers: pa.Table) -> pa.Table:
            voc, out = held.value, []
            for row in block.to_pylist():  # one
                h = np.frombuffer(row["hash"], np.uint64)
                at, cls, tail = voc.classes(h)
                cls = cls.astype(np.int64)
                cls[tail] = _answered(answers)[0]
                a, b, n = _bigrams(row)
                every = np.concatenate([[END], cls])
                ca, cb = every[a], every[b]
                both = (ca != UNSET) & (cb != UNSET)
                table = np.bincount(ca[both] * CLASSES + cb[both], n[both], CLASSES * CLASSES).astype(np.int64)
                cells = np.flatnonzero(table)
                out.append({"bucket": None, "payload": None, "cell": cells, "n": table[cells]})
                if turn is None:
                    continue
                mover = np.concatenate([[False], ((at >= 0) | (tail & (cls != RARE))) & _moves(h, cls, turn)])
                i = np.flatnonzero(mover[a] & (cb != UNSET))  # words by what follows
                j = np.flatnonzero(mover[b] & (ca != UNSET))  # and by what comes before
                keys, n = _summed(np.concatenate([a[i] * (2 * CLASSES) + CLASSES + cb[i], b[j] * (2 * CLASSES) + ca[j]]), np.concatenate([n[i], n[j]]))
                word, code = keys // (2 * CLASSES), (keys % (2 * CLASSES)).astype(np.uint8)
                first = np.flatnonzero(np.diff(word, prepend=0))  # places start at 1
                word, first = h[word[first] - 1], np.concatenate([first, [len(word)]])
                entries = np.diff(first).astype(np.uint8)  # of a word, 2 * CLASSES at most
                for bucket, x, y in _by_bucket(word, buckets):
                    s = slice(first[x], first[y])
                    out.append({"bucket": bucket, "payload": np.uint32(y - x).tobytes() + word[x:y].tobytes() + entries[x:y].tobytes() + code[s].tobytes() + _pack(n[s]), "cell": None, "n": None})
            textkit.release()
            return pa.Table.from_pylist(out, schema=schema)

        self.rounds += 1
        answers = _answers(self.asked, self.tail, buckets)
        blocks = self.blocks.select("block", "hash", "follow", "next", "times")
        got = self.scratch.table(blocks.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(run, PASS), f"pass-{self.rounds}")
        table = np.zeros((CLASSES, CLASSES))
        cells = got.where("bucket is null").select(F.explode(F.arrays_zip("cell", "n")).alias("x")).groupBy("x.cell").agg(F.sum("x.n").alias("n"))
        for r in cells.collect():  # CLASSES**2 rows at most
            table[r["cell"] // CLASSES, r["cell"] % CLASSES] = r["n"]
        held.destroy()
        return table, got.where("bucket is not null").select("bucket", "payload")

    def sweep(self, i: int) -> np.ndarray:
        """Moves words to the classes of the largest gain: in sweep 0 those without a class, then half of all words by turns.  Gives the class bigrams before."""
        table, blobs = self.count(i)
        gains = Gains(table)
        held, buckets = self.spark.sparkContext.broadcast(self.voc), self.buckets

        def move(blobs: pa.Table, tail: pa.Table) -> pa.Table:
            voc = held.value
            h, entries, code, n = [], [], [], []
            for x in blobs.column("payload"):
                raw = np.frombuffer(x.as_buffer(), np.uint8)
                k = int(raw[:4].view(np.uint32)[0])
                h.append(np.frombuffer(raw[4 : 4 + 8 * k].tobytes(), np.uint64))
                entries.append(raw[4 + 8 * k : 4 + 9 * k].astype(np.int64))
                m = int(entries[-1].sum())
                code.append(raw[4 + 9 * k : 4 + 9 * k + m])
                n.append(_unpack(raw[4 + 9 * k + m :]))
            words, at = np.unique(np.concatenate([np.zeros(0, np.uint64), *h]), return_inverse=True)
            at = np.repeat(at, np.concatenate([np.zeros(0, np.int64), *entries])).astype(np.int64)
            keys, n = _summed(at * (2 * CLASSES) + np.concatenate([np.zeros(0, np.uint8), *code]), np.concatenate([np.zeros(0, np.int64), *n]))
            t, t_n, t_cls = (tail.column(x).to_numpy() for x in ("key", "n", "cls"))
            t = t.astype(np.int64).view(np.uint64)
            order = np.argsort(t)
            t, t_n, t_cls = t[order], t_n[order], t_cls[order].astype(np.int64)
            place = voc.find(words)
            inside = place >= 0
            own = np.searchsorted(t, words[~inside])  # of every other word there is a row
            cls = np.full(len(words), UNSET, np.int64)
            cls[inside], cls[~inside] = voc.cls[place[inside]], t_cls[own]
            new = gains.best(keys // (2 * CLASSES), keys % (2 * CLASSES), n, cls) if len(words) else cls
            t_cls[own] = new[~inside]
            textkit.release()
            key, head = np.concatenate([words[inside], t]).view(np.int64), np.arange(inside.sum() + len(t)) < inside.sum()
            return pa.table({"key": key, "n": np.concatenate([voc.count[place[inside]], t_n]).astype(np.int64), "cls": np.concatenate([new[inside], t_cls]).astype(np.int32), "head": head})

        tail = self.tail.select(_bucket(F.col("key"), buckets), "key", "n", "cls")
        found = blobs.groupBy("bucket").cogroup(tail.groupBy("bucket")).applyInArrow(move, "key long, n long, cls int, head boolean")
        found = self.scratch.table(found, f"tail-{self.rounds}")
        top = found.where("head").select("key", "cls").toArrow()  # as many rows as are broadcast
        self.voc.cls[self.voc.find(top.column("key").to_numpy().astype(np.int64).view(np.uint64))] = top.column("cls").to_numpy()
        del top
        self.tail = found.where("not head").select("key", "n", "cls")
        held.destroy()
        for name in (f"pass-{self.rounds}", f"tail-{self.rounds - 1}"):
            self.scratch.drop(name)
        textkit.release()
        return table


@dataclass
class Model:
    """Class bigram model: transitions, what each class's emissions are divided by, and all words."""

    words: _Words
    transition: np.ndarray  # P(class | class before)
    whole: np.ndarray  # count + ADD of each class's words; of RARE with one unknown word
    history: list[float]  # mean log-likelihood of the bigrams of words with a class, before each sweep after the first, and at the end

    @property
    def tokens(self) -> int:
        return self.words.tokens

    @property
    def base_total(self) -> float:
        return self.words.tokens + ADD * (self.words.types + 1)

    @property
    def weights(self) -> np.ndarray:
        """log10 of a token's probability by (class before, its class), but for its factor count + ADD."""
        return np.log10(LAMBDA * self.transition / self.whole[None, :] + (1 - LAMBDA) / self.base_total)


def train(docs: DataFrame, scratch: Scratch, head: int = HEAD, seeds: int = SEEDS, sweeps: int = SWEEPS) -> Model:
    """The model of a table of texts."""
    words = _Words(docs, scratch, head)
    words.seed(seeds)
    history = [likelihood(t) / max(1.0, t.sum()) for t in (words.sweep(i) for i in range(sweeps))][1:]
    # a word all of whose neighbours never had a class: its class goes by its hash
    unset = words.voc.cls == UNSET
    words.voc.cls[unset] = FIRST + (words.voc.hash[unset].view(np.int64) % (CLASSES - FIRST)).astype(np.int8)
    words.tail = words.tail.withColumn("cls", F.when(F.col("cls") == UNSET, F.pmod("key", F.lit(CLASSES - FIRST)).cast("int") + FIRST).otherwise(F.col("cls")))
    table, _ = words.count(None)
    history.append(likelihood(table) / max(1.0, table.sum()))
    for name in (f"pass-{words.rounds}", "blocks", "asked"):
        scratch.drop(name)
    size = np.bincount(words.voc.cls, minlength=CLASSES).astype(float)
    whole = np.bincount(words.voc.cls, words.voc.count, CLASSES)
    for r in words.tail.groupBy("cls").agg(F.count("*").alias("types"), F.sum("n").alias("n")).collect():  # a row per class
        size[r["cls"]] += r["types"]
        whole[r["cls"]] += r["n"]
    once = words.types - (words.ends > 0) - size.sum()
    used = (size > 0) | (np.arange(CLASSES) < FIRST)
    unigram = (table.sum(0) + ADD) * used
    unigram /= unigram.sum()
    discount, out = 0.75, table.sum(1, keepdims=True)
    spare = np.where(out > 0, discount * (table > 0).sum(1, keepdims=True) / np.maximum(out, 1), 1.0)
    transition = np.maximum(table - discount, 0) / np.maximum(out, 1) + spare * unigram
    whole = whole + ADD * size
    whole[RARE] = once + ADD * (once + 1)
    whole[END] = words.ends + ADD
    return Model(words, transition, np.maximum(whole, ADD), history)


def _score(batches: Iterator[pa.RecordBatch], voc: Vocabulary, weights: np.ndarray, ends: int, keep: list[str], buckets: int) -> Iterator[pa.RecordBatch]:
    """Per text: token counts, sums over what is broadcast, places of all other words, and pairs that need a class asked for.

    Texts come in blocks, each followed by its questions: its other words, by bucket.  A pair's class
    to be asked for is -1 less the word's place.
    """
    names = ["_block", "bucket", "payload", *keep, "n_tokens", "_known", "_base", "_score", "_other", "_pairs"]
    number, held, tokens = TaskContext.get().partitionId() << 32, [], 0

    def binary(values: np.ndarray, bounds: np.ndarray) -> pa.Array:
        return pa.Array.from_buffers(pa.binary(), len(bounds) - 1, [None, pa.py_buffer((bounds * 4).astype(np.int32).tobytes()), pa.py_buffer(values.astype(np.int32).tobytes())])

    def given() -> Iterator[pa.RecordBatch]:
        asked = np.unique(np.concatenate([x[2] for x in held]))
        for own, sums, other, bounds, pairs, pair_hash, pair_open, pair_bounds in held:
            pairs[pair_open] = -1 - np.searchsorted(asked, pair_hash)
            k = len(bounds) - 1
            lists = [binary(np.searchsorted(asked, other), bounds), binary(pairs.reshape(-1), 2 * pair_bounds)]
            yield pa.RecordBatch.from_arrays([pa.array([number] * k, pa.int64()), pa.nulls(k, pa.int32()), pa.nulls(k, pa.binary()), *own, *sums, *lists], names)
        cut = [(b, asked[i:j].tobytes()) for b, i, j in _by_bucket(asked, buckets)]
        if cut:
            none = [pa.nulls(len(cut), x.type) for x in [*own, *sums, *lists]]
            yield pa.RecordBatch.from_arrays([pa.array([number] * len(cut), pa.int64()), pa.array([b for b, _ in cut], pa.int32()), pa.array([x for _, x in cut], pa.binary()), *none], names)

    for part, w in _each(batches):
        line = voc.read(w)
        n = np.diff(w.first)
        texts = np.repeat(np.arange(len(n)), n + 1)  # of each token, its end included, but for the first end
        open_ = line.tail[:-1] | line.tail[1:]
        step = np.where(open_, 0.0, weights[np.where(open_, 0, line.cls[:-1]), np.where(open_, 0, line.cls[1:])])
        own = line.at[line.place]
        known = own >= 0
        base = np.bincount(w.text[known], np.log10(voc.count[own[known]] + ADD), len(n)) if len(voc.cls) else np.zeros(len(n))
        base = base + np.log10(ends + ADD)
        scored = np.bincount(texts, step, len(n)) + base
        other = np.flatnonzero(~known)
        bounds = np.concatenate([[0], np.cumsum(np.bincount(w.text[other], minlength=len(n)))])
        pair = np.flatnonzero(open_)
        pair_bounds = np.concatenate([[0], np.cumsum(np.bincount(texts[pair], minlength=len(n)))])
        both = np.stack([pair, pair + 1], 1)
        sums = [pa.array(n + 1), pa.array(np.bincount(w.text[known], minlength=len(n)) + (ends > 0)), pa.array(base), pa.array(scored)]
        held.append(([part.column(c) for c in keep], sums, w.hash[other], bounds, line.cls[both], line.hash[both][line.tail[both]], line.tail[both], pair_bounds))
        tokens += len(w.hash) + len(n)
        if tokens > BLOCK_TOKENS:
            yield from given()
            number, held, tokens = number + 1, [], 0
    if held:
        yield from given()


def _numbers(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The 32-bit numbers that a binary column holds, and how many each row has."""
    column = column.combine_chunks().cast(pa.large_binary())
    if not len(column):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[at[0] : at[-1]] if data is not None and data.size else np.zeros(0, np.uint8)
    return np.frombuffer(raw.tobytes(), np.int32).astype(np.int64), np.diff(at) // 4


def score(docs: DataFrame, model: Model, scratch: Scratch, keep: list[str]) -> DataFrame:
    """``keep`` columns, n_tokens, n_known, base_score and score of every text."""
    spark, words, buckets = docs.sparkSession, model.words, model.words.buckets
    held = spark.sparkContext.broadcast((words.voc, model.weights, words.ends))
    kept = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    kept += ", " if keep else ""
    fields = f"_block long, bucket int, payload binary, {kept}n_tokens long, _known long, _base double, _score double, _other binary, _pairs binary"
    rows = docs.select(*dict.fromkeys([*keep, "text"])).mapInArrow(lambda it: _score(it, *held.value, keep, buckets), fields)
    rows = scratch.table(rows, "scored")
    weights, total = model.weights, float(model.base_total)

    def finish(rows: pa.Table, answers: pa.Table) -> pa.Table:
        cls, count = _answered(answers)
        other, n = _numbers(rows.column("_other"))
        row = np.repeat(np.arange(len(n)), n)
        known = np.bincount(row, count[other] > 0, len(n)).astype(np.int64)
        more = np.bincount(row, np.log10(count[other] + ADD), len(n))
        pairs, n = _numbers(rows.column("_pairs"))
        to_ask = pairs < 0
        pairs[to_ask] = cls[-1 - pairs[to_ask]]
        extra = np.bincount(np.repeat(np.arange(len(n)), n // 2), weights[pairs[::2], pairs[1::2]], len(n))
        tokens, own, base, scored = (rows.column(c).to_numpy() for c in ("n_tokens", "_known", "_base", "_score"))
        textkit.release()
        return pa.table([*(rows.column(c) for c in keep), pa.array(tokens), pa.array(own + known), pa.array(base + more - tokens * np.log10(total)), pa.array(scored + more + extra)], [*keep, "n_tokens", "n_known", "base_score", "score"])

    # all words that aren't broadcast
    lexicon = words.tail.select("key", "n", "cls").unionByName(words.counts.where("n = 1").withColumn("cls", F.lit(RARE)))
    asked = rows.where("bucket is not null").select(F.col("_block").alias("block"), "bucket", "payload")
    texts = rows.where("bucket is null").drop("bucket", "payload")
    answers = _answers(asked, lexicon, buckets)
    return texts.groupBy("_block").cogroup(answers.groupBy("block")).applyInArrow(finish, f"{kept}n_tokens long, n_known long, base_score double, score double")
