"""Language identification by a bidirectional gated recurrent network over bytes.

The network is trained here in numpy by backpropagation through time on a bounded,
balanced sample of byte windows of labelled texts (``windows_per_label``, a documented
limit of the training set alone).  It labels every byte position of a whole text; the
text's probabilities are the means over its positions.

Long texts are run in segments of SEGMENT positions.  In each direction the states start
CONTEXT positions before the segment, as many as a training window has, or where the text
starts or ends; so each position sees at least the context that the network was trained
on, whatever its segment.  A text is never padded into: its result depends on no other text
of its batch (beyond the last bits of float32 sums, which scores are rounded to).

Defined cases: null text, or text without a letter, is ``und`` with score 0; rows with a
null label are never learned from; without any labelled row all texts are ``und``; equal
rows get equal results; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkit

HIDDEN = 8
TRAIN_BYTES = 48
SEGMENT = 256
CONTEXT = TRAIN_BYTES
UNDETERMINED = "und"


class ByteGru:
    """Weights by direction and part (z update gate, r reset gate, c candidate).

    Input tables are (256, H), recurrent weights (H, H), the output (2H, K).  All parts use the soft sign x / (1 + |x|), scaled to
    0..1 for the gates, which costs a fraction of an exponential.
    """

    def __init__(self, labels: list[str], hidden: int = HIDDEN, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.labels, self.h = labels, hidden
        self.p = {}
        for d in "fb":
            for part in "zrc":
                self.p["x" + part + d] = rng.normal(0, 0.3, (256, hidden)).astype(np.float32)
                self.p["u" + part + d] = (rng.normal(0, 1, (hidden, hidden)) / np.sqrt(hidden)).astype(np.float32)
        self.p["w"] = rng.normal(0, 0.3, (2 * hidden, len(labels))).astype(np.float32)
        self.p["o"] = np.zeros(len(labels), np.float32)

    def _states(self, d: str, byte: np.ndarray, keep: list | None = None, length: np.ndarray | None = None) -> np.ndarray:
        """States (T, B, H) after each position of direction ``d``; byte is (T, B).

        ``length``, falling: column j has that many positions; states past them are undefined.
        """
        t_all, b = byte.shape
        h = self.h
        xz, xr, xc, uz, ur, uc = (self.p[k + d] for k in ("xz", "xr", "xc", "uz", "ur", "uc"))
        buffers = [np.empty((b, h), np.float32) for _ in range(5)]
        active = np.full(t_all, b) if length is None else np.searchsorted(-length, -np.arange(t_all), "left")

        def soft(x: np.ndarray) -> None:
            """x / (1 + |x|), in place."""
            np.abs(x, out=tmp)
            np.add(tmp, 1, out=tmp)
            np.divide(x, tmp, out=x)

        out = np.empty((t_all, b, h), np.float32)
        s = np.zeros((b, h), np.float32)
        for t in range(t_all) if d == "f" else range(t_all - 1, -1, -1):
            n = active[t]
            if len(s) != n:  # columns that have ended, or, from the end, that begin here
                s = s[:n] if len(s) > n else np.concatenate([s, np.zeros((n - len(s), h), np.float32)])
            z, r, a, c, tmp = (x[:n] for x in buffers)
            at = byte[t, :n]
            np.take(xz, at, axis=0, out=z, mode="clip")
            z += np.matmul(s, uz, out=tmp)
            soft(z)
            np.take(xr, at, axis=0, out=r, mode="clip")
            r += np.matmul(s, ur, out=tmp)
            soft(r)
            # gates are (1 + soft) / 2
            np.matmul(s, uc, out=a)
            np.take(xc, at, axis=0, out=c, mode="clip")
            np.add(r, 1, out=r)
            np.multiply(r, 0.5, out=r)
            c += np.multiply(r, a, out=tmp)
            soft(c)
            new = out[t, :n]
            np.add(z, 1, out=z)
            np.multiply(z, 0.5, out=z)
            np.subtract(c, s, out=new)
            new *= z
            new += s
            if keep is not None:
                keep.append((t, s, z.copy(), r.copy(), c.copy(), a.copy()))
            s = new
        return out

    def positions(self, byte: np.ndarray, length: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(t, label probabilities (n, K)) for every position of the n columns that have it; lengths fall."""
        f, b = self._states("f", byte, None, length), self._states("b", byte, None, length)
        h = self.h
        for t in range(len(byte)):
            n = np.searchsorted(-length, -t, "left")
            z = f[t, :n] @ self.p["w"][:h]
            z += b[t, :n] @ self.p["w"][h:]
            z += self.p["o"]
            np.exp(z, out=z)  # the states are within -1..1, so this can't overflow
            z /= z.sum(1, keepdims=True)
            yield t, z

    def gradients(self, byte: np.ndarray, label: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean cross-entropy over all positions, and its gradients through time."""
        t_all, n = byte.shape
        h, kept = self.h, {"f": [], "b": []}
        state = {d: self._states(d, byte, kept[d]) for d in "fb"}
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        at = np.arange(n)
        both = np.concatenate([state["f"], state["b"]], axis=2)
        z = both @ self.p["w"] + self.p["o"]
        p = np.exp(z - z.max(2, keepdims=True))
        p /= p.sum(2, keepdims=True)
        loss = -float(np.log(np.maximum(p[:, at, label], 1e-9)).mean())
        p[:, at, label] -= 1
        p /= n * t_all
        g["w"] = np.einsum("tbi,tbk->ik", both, p, optimize=True)
        g["o"] = p.sum((0, 1))
        into = p @ self.p["w"].T
        for d, lo in (("f", 0), ("b", h)):
            ds = np.zeros((n, h), np.float32)
            uz, ur, uc = (self.p[k + d] for k in ("uz", "ur", "uc"))
            dx = {k: np.empty((t_all, n, h), np.float32) for k in "zrc"}
            for t, prev, z, r, c, a in reversed(kept[d]):
                ds = ds + into[t][:, lo : lo + h]
                dc = ds * z * (1 - np.abs(c)) ** 2
                dz = ds * (c - prev) * 0.5 * (1 - np.abs(2 * z - 1)) ** 2
                dr = dc * a * 0.5 * (1 - np.abs(2 * r - 1)) ** 2
                da = dc * r
                g["uz" + d] += prev.T @ dz
                g["ur" + d] += prev.T @ dr
                g["uc" + d] += prev.T @ da
                dx["z"][t], dx["r"][t], dx["c"][t] = dz, dr, dc
                ds = ds * (1 - z) + dz @ uz.T + dr @ ur.T + da @ uc.T
            flat = byte.reshape(-1)
            for part, x in dx.items():
                x = x.reshape(len(flat), -1)
                g["x" + part + d] = np.stack([np.bincount(flat, x[:, j], 256) for j in range(h)], axis=1).astype(np.float32)
        return loss, g

    def fit(self, byte: np.ndarray, label: np.ndarray, steps: int = 220, size: int = 256, rate: float = 0.02, seed: int = 11) -> ByteGru:
        """Adam on random minibatches; byte is (n, T)."""
        rng = np.random.default_rng(seed)
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v = {k: np.zeros_like(x) for k, x in self.p.items()}
        for step in range(1, steps + 1):
            at = rng.integers(0, len(byte), min(size, len(byte)))
            _, g = self.gradients(np.ascontiguousarray(byte[at].T), label[at])
            norm = np.sqrt(sum(float((x * x).sum()) for x in g.values()))
            slow = rate * min(1.0, 2.0 * (1 - step / (steps + 1)))
            for k in self.p:
                x = g[k] * min(1.0, 1.0 / max(norm, 1e-9))
                m[k] = 0.9 * m[k] + 0.1 * x
                v[k] = 0.99 * v[k] + 0.01 * x * x
                self.p[k] -= (slow * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
        return self

    def pooled(self, data: np.ndarray, offsets: np.ndarray, block: int = 1024) -> np.ndarray:
        """Mean position probabilities (n, K) of each whole text."""
        size = np.diff(offsets)
        parts = -(-size // SEGMENT)
        first = np.concatenate([[0], np.cumsum(parts)])
        owner = np.repeat(np.arange(len(size)), parts)
        at = SEGMENT * (np.arange(first[-1]) - first[owner])  # of the segment in its text
        before, end = np.minimum(at, CONTEXT), np.minimum(at + SEGMENT, size[owner])
        length = np.minimum(end + CONTEXT, size[owner]) - at + before
        start = offsets[:-1][owner] + at - before
        padded = np.concatenate([data, np.zeros(SEGMENT + 2 * CONTEXT, np.uint8)])
        total = np.zeros((len(owner), len(self.labels)), np.float64)
        order = np.argsort(-length, kind="stable")
        for i in range(0, len(owner), block):
            some = order[i : i + block]
            byte = padded[start[some][:, None] + np.arange(length[some].max())[None, :]]
            sums = np.zeros((len(some), len(self.labels)), np.float32)
            lo, hi = before[some], (end - at + before)[some]
            whole = lo.max(), hi.min()
            for t, p in self.positions(np.ascontiguousarray(byte.T).astype(np.intp), length[some]):
                if not whole[0] <= t < whole[1]:
                    p *= ((t >= lo[: len(p)]) & (t < hi[: len(p)]))[:, None]
                sums[: len(p)] += p
            total[some] = sums
        out = np.zeros((len(size), len(self.labels)))
        for k in range(len(self.labels)):
            out[:, k] = np.bincount(owner, total[:, k], len(size))
        return out / np.maximum(size, 1)[:, None]

    def predict(self, batches: Iterator[pa.RecordBatch], keep: list[str]) -> Iterator[pa.RecordBatch]:
        """Rows of ``keep`` columns with lang_pred and score."""
        for batch in batches:
            for part in textkit.slices(batch):
                p = self.pooled(*textkit.text_bytes(part.column("text"))) if self.labels else np.zeros((part.num_rows, 1))
                best = p.argmax(1)
                known = [self.labels != [] and x is not None and any(map(str.isalpha, x)) for x in part.column("text").to_pylist()]
                label = [self.labels[b] if ok else UNDETERMINED for b, ok in zip(best, known)]
                score = np.where(known, np.clip(np.round(p.max(1), 4), 0, 1), 0.0)
                yield pa.RecordBatch.from_arrays([part.column(c) for c in keep] + [pa.array(label, pa.string()), pa.array(score, pa.float64())], [*keep, "lang_pred", "score"])


def sample_windows(labelled: DataFrame, windows_per_label: int, spread: int = 16) -> pd.DataFrame:
    """At most about ``windows_per_label`` windows (text, lang) per label, chosen by hash.

    A label with many texts gives one window of some of them, one with few gives up to
    ``spread`` windows of each.
    """
    rows = labelled.where("lang is not null and length(text) > 0")
    have = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not have:
        return pd.DataFrame({"lang": [], "window": []})
    pick: Column | None = None
    for lang, n in sorted(have.items()):
        times = int(min(spread, max(1, windows_per_label // n)))
        share = min(1.0, windows_per_label / (n * times))
        one = F.when(F.col("lang") == lang, F.when(F.pmod(F.xxhash64("doc_id", "text", F.lit("pick")), F.lit(1 << 20)) < int(share * (1 << 20)), F.lit(times)))
        pick = one if pick is None else F.coalesce(pick, one)
    picked = rows.withColumn("times", pick).where("times > 0").withColumn("i", F.explode(F.sequence(F.lit(1), "times")))
    room = F.greatest(F.length("text") - F.lit(TRAIN_BYTES), F.lit(0)) + 1
    at = F.pmod(F.xxhash64("doc_id", "i"), room) + 1
    windows = picked.select("lang", "doc_id", "i", F.substring(F.col("text"), at.cast("int"), F.lit(TRAIN_BYTES)).alias("window"))
    got = windows.distinct().toPandas()  # a row that is repeated counts once, however often
    return got.sort_values(["lang", "doc_id", "i", "window"], kind="stable").reset_index(drop=True)


def train(labelled: DataFrame, windows_per_label: int = 1500, hidden: int = HIDDEN) -> ByteGru:
    """A network for the labels of ``labelled`` (doc_id, text, lang)."""
    sample = sample_windows(labelled, windows_per_label)
    labels = sorted(set(sample["lang"]))
    net = ByteGru(labels, hidden)
    if len(labels):
        raw = [x.encode("utf-8")[:TRAIN_BYTES].ljust(TRAIN_BYTES) for x in sample["window"]]
        byte = np.frombuffer(b"".join(raw), np.uint8).reshape(-1, TRAIN_BYTES)
        net.fit(byte.astype(np.intp), np.searchsorted(labels, sample["lang"].to_numpy(dtype=str)))
    return net


def identify(docs: DataFrame, net: ByteGru, keep: list[str]) -> DataFrame:
    """``keep`` columns of docs, lang_pred, score."""
    held = docs.sparkSession.sparkContext.broadcast(net)  # a few KB, whatever the data
    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    return docs.select(*dict.fromkeys([*keep, "text"])).mapInArrow(lambda it: held.value.predict(it, keep), f"{fields}, lang_pred string, score double")
