"""Benchmark decontamination: size-partitioned MinHash containment search of short items in long texts.

Items are partitioned by size: a partition holds sizes between two powers of two.  A min-wise
hash orders shingles.  Of an item with q shingles, a text that holds the share t of them
holds at least one of its (q - ceil(t*q) + 1) smallest, so these are the item's sketch; a
partition's index holds its items' sketches.  For each partition a text is sketched by its
shingles up to the partition's threshold, the largest hash in its index: large items need
the smaller part of a text's shingles, short ones nearly all.  A text meets only partitions
whose least need it can satisfy.  A candidate's containment is bounded by the two sketches
(each of the item's shingles below the threshold that the text's sketch lacks is a miss),
then decided on the words of all shingles.  The search is complete, not only likely: a
match has a shingle in both sketches.

The items are the stated query set: they are searched for in blocks of bounded bytes,
each with its own scan, so that no broadcast grows with the data.

Defined cases: null or empty texts and items hold nothing and match nothing; an item with
fewer than k words is one shingle of all its words and matches texts that are that very
sequence; repeated items and rows give their own rows; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit

BLOCK_BYTES = 16 << 20
SCHEMA = "doc_id long, item_id long, n_item long, n_shared long"
_FOLD = {c: c + 32 for c in range(65, 91)}
_SPACES = " \t\n\x0b\x0c\r"


def shingle_words(text: str, k: int) -> set[tuple[str, ...]]:
    """The shingles as words: the exact form that decides."""
    w = [x for x in text.translate(_FOLD).translate(dict.fromkeys(map(ord, _SPACES), " ")).split(" ") if x]
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


class Partition:
    """The sketches of items of similar size, sorted by hash."""

    def __init__(self, members: np.ndarray, sets: list[np.ndarray], need: np.ndarray):
        least = [sets[i][: len(sets[i]) - need[i] + 1] for i in members]  # sets are sorted by the min-wise hash
        self.need = int(need[members].min())
        self.hash, self.owner = np.concatenate(least), np.repeat(members, [len(x) for x in least])
        order = np.argsort(self.hash, kind="stable")
        self.hash, self.owner = self.hash[order], self.owner[order]
        self.threshold = self.hash[-1]
        #: shingles of each member up to the threshold
        self.low = {int(i): sets[i][: np.searchsorted(sets[i], self.threshold, "right")] for i in members}

    def candidates(self, sketch: np.ndarray, sets: list[np.ndarray], need: np.ndarray) -> set[int]:
        """Items that a text with this sketch may hold."""
        lo, hi = np.searchsorted(self.hash, sketch, "left"), np.searchsorted(self.hash, sketch, "right")
        met = {int(self.owner[x]) for h in np.flatnonzero(hi > lo) for x in range(lo[h], hi[h])}
        held = lambda i: int(np.isin(self.low[i], sketch, assume_unique=True).sum())
        return {i for i in met if held(i) + len(sets[i]) - len(self.low[i]) >= need[i]}


class Sketches:
    """A block of items by size partition."""

    def __init__(self, items: list[tuple[int, str, int]], k: int, percent: int):
        self.k, self.percent, self.items = k, percent, items
        data, offsets = textkit.text_bytes(pa.array([x[1] for x in items], pa.string()))
        value, bound = textkit.gram_sets(textkit.words(data, offsets, True), k)
        self.sets = [value[bound[i] : bound[i + 1]] for i in range(len(items))]
        size = np.diff(bound)
        self.need = -(-size * percent // 100)
        power = np.ceil(np.log2(np.maximum(size, 1)))
        self.partitions = [Partition(np.flatnonzero((power == x) & (size > 0)), self.sets, self.need) for x in np.unique(power[size > 0])]

    def search(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in textkit.slices(batch):
                yield pa.RecordBatch.from_pylist(list(self._found(part)), schema=pa.schema([(n, pa.int64()) for n in ("doc_id", "item_id", "n_item", "n_shared")]))

    def _found(self, part: pa.RecordBatch) -> Iterator[dict]:
        if not self.partitions:
            return
        value, bound = textkit.gram_sets(textkit.words(*textkit.text_bytes(part.column("text")), True), self.k)
        size = np.diff(bound)
        texts = np.repeat(np.arange(len(size)), size)
        pairs = set()
        for p in self.partitions:
            # all sketches of the slice at once: few of their shingles are in the index
            sketch = np.flatnonzero((value <= p.threshold) & (size[texts] >= p.need))
            at = np.minimum(np.searchsorted(p.hash, value[sketch]), len(p.hash) - 1)
            for t in np.unique(texts[sketch[p.hash[at] == value[sketch]]]):
                own = value[bound[t] : bound[t + 1]]
                pairs |= {(int(t), i) for i in p.candidates(own[: np.searchsorted(own, p.threshold, "right")], self.sets, self.need)}
        exact: dict[int, set] = {}
        for t, i in sorted(pairs):
            if t not in exact:
                exact = {t: shingle_words(part.column("text")[t].as_py(), self.k)}
            item, text, times = self.items[i]
            wanted = shingle_words(text, self.k)
            shared = len(wanted & exact[t])
            if 100 * shared >= self.percent * len(wanted):
                yield from [{"doc_id": part.column("doc_id")[t].as_py(), "item_id": item, "n_item": len(wanted), "n_shared": shared}] * times


def contained_items(docs: DataFrame, items: DataFrame, k: int = 5, percent: int = 80, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """All (doc_id, item_id) where the text holds ``percent`` of the item's k-word shingles."""
    items = items.select(F.col("item_id").cast("long"), "text").where("text is not null")
    items = items.groupBy("item_id", "text").agg(F.count("*").alias("times"))  # a repeated row is searched for once
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    blocks = max(1, -(-total // block_bytes))
    found = None
    for b in range(blocks):
        rows = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b).collect()  # block_bytes at most, by expectation
        held = docs.sparkSession.sparkContext.broadcast(Sketches([tuple(r) for r in rows], k, percent))
        one = docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(lambda it, held=held: held.value.search(it), SCHEMA)
        found = one if found is None else found.unionByName(one)
    return found
