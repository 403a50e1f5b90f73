"""Personal data: exact patterns, and a skip-chain conditional random field beside them.

The patterns give the base spans (e-mail, IP, card and phone numbers).  The field labels
candidate spans - runs of digits with separators, written-out e-mails - with a kind or
none.  Neighbours in reading order share a chain potential; repeated or similar
candidates, however far apart, share a skip potential with the first of their like, so that
any two are within two links and a number that is certain in one place is labelled alike
elsewhere in its document.  Alike are the same digits, the same last or first eight digits,
and the same address however it is written.  Inference is loopy message passing over whole
documents until messages settle; spans of the patterns are observed labels.  The weights are
learned here, on a bounded sample of documents (``train_docs``), from the patterns' labels.

Defined cases: null text is empty and has no span; a text without digits and ``@`` has
none; very long texts are read in full, in time linear in their length; equal rows get equal results; an empty table
gives an empty result and trains nothing.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
LABELS = (*KINDS, "none")
NONE = len(KINDS)
#: Training texts are at most this long; prediction has no such limit.
TRAIN_CHARS = 20_000

# fixed values: the base patterns
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)*")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

_NUMBER = re.compile(r"\+?\(?[0-9](?:[\x20().-]{0,2}[0-9])*")
_SPELLED = re.compile(r"[A-Za-z0-9._%+-]{1,64}\s?[\[(]at[\])]\s?[A-Za-z0-9-]+(?:\s?(?:[\[(]dot[\])]|\.)\s?[A-Za-z0-9-]+)+", re.I)
_DIGIT = re.compile("[0-9]")
LEAST_DIGITS = 7


def luhn(digits: str) -> bool:
    """The check digit of card numbers."""
    total = 0
    for i, x in enumerate(reversed(digits)):
        d = int(x) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def _small(part: str) -> bool:
    part = part.lstrip("0")
    return len(part) < 4 and int(part or "0") <= 255


def _quads(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost runs of four numbers joined by dots: each maximal dotted run, four numbers at a time.

    The pattern [0-9]+(\\.[0-9]+){3} finds the same, in quadratic time on long runs of digits.
    """
    for m in _DOTTED.finditer(text):
        if m[0].count(".") < 3:
            continue
        at, parts = m.start(), m[0].split(".")
        for i in range(0, len(parts) - 3, 4):
            end = at + sum(map(len, parts[i : i + 4])) + 3
            if all(map(_small, parts[i : i + 4])):
                yield at, end
            at = end + 1


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) of the patterns, by kind, then start."""
    out, last, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((0, start, m.end()))
            last = m.end()
        at = text.find("@", max(at + 1, last))
    if not _DIGIT.search(text):
        return out
    if text.count(".") > 2:
        out += [(1, *x) for x in _quads(text)]
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 13:
            digits = m[0].replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append((2, *m.span()))
    if "+" in text:
        out += [(3, *m.span()) for m in _PHONE.finditer(text) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return out


@dataclass
class Candidate:
    start: int
    end: int
    shape: tuple[float, ...]
    keys: tuple[str, ...]
    observed: int  # a kind if a base span overlaps it, else NONE


FEATURES = ("one", "plus", "bracket", "dots", "hyphens", "spaces", "plain", "digits<9", "digits 9-11", "digits 12-15", "digits 13-19", "digits>19", "luhn at 13-19", "four parts", "parts<=255", "parts of 4", "email written out", "sign before", "letter before", "letter after")


def _shape(s: str, before: str, after: str) -> tuple[float, ...]:
    digits = re.sub("[^0-9]", "", s)
    parts = re.findall("[0-9]+", s)
    n = len(digits)
    spelled = any(c.isalpha() for c in s)
    return tuple(
        map(
            float,
            (
                1, s.startswith("+"), "(" in s, "." in s, "-" in s, " " in s, len(parts) == 1, n < 9, 9 <= n <= 11, 12 <= n <= 15, 13 <= n <= 19, n > 19,
                13 <= n <= 19 and luhn(digits), len(parts) == 4, all(map(_small, parts)), len(parts) > 2 and all(len(p) == 4 for p in parts[:-1]), spelled,
                before in "#$=:\"'/", before.isalpha(), after.isalpha(),
            ),
        )
    )


def _numbers(text: str) -> Iterator[tuple[int, int]]:
    """Runs of digits with separators; a long plain number beside others stands alone.

    The patterns take "4111111111111111 7536784127813050" as one failing number; here
    each of the two is a candidate.
    """
    for m in _NUMBER.finditer(text):
        if m.end() - m.start() < LEAST_DIGITS:
            continue
        parts = [(p.start() + m.start(), p.end() + m.start(), len(p[0]) >= 9 and p[0].isdigit()) for p in re.finditer(r"[^ ]+", m[0])]
        i = 0
        while i < len(parts):
            j = i + 1
            while j < len(parts) and not parts[i][2] and not parts[j][2]:
                j += 1
            start, end = parts[i][0], parts[j - 1][1]
            while not text[end - 1].isdigit():
                end -= 1
            if sum(c.isdigit() for c in text[start:end]) >= LEAST_DIGITS:
                yield start, end
            i = j


def candidates(text: str, base: list[tuple[int, int, int]]) -> list[Candidate]:
    """Candidate spans in reading order."""
    spans = [(s, e) for k, s, e in base]
    if _DIGIT.search(text):
        spans += _numbers(text)
    low = text.lower() if "(" in text or "[" in text else ""
    if "(at)" in low or "[at]" in low:
        spans += [m.span() for m in _SPELLED.finditer(text)]
    out: list[Candidate] = []
    kinds = {}
    for k, s, e in base:
        kinds.setdefault((s, e), k)
    covered = _merged([(s, e) for _, s, e in base])
    starts = [s for s, _ in covered]
    taken_until = 0
    for s, e in sorted(set(spans), key=lambda x: (x[0], (x not in kinds), -x[1])):
        if (s, e) not in kinds:
            near = bisect_left(starts, e) - 1  # the last covered stretch that starts before the end
            if s < taken_until or (near >= 0 and covered[near][1] > s):
                continue  # part of a base span, or of an earlier candidate
        taken_until = max(taken_until, e)
        body = text[s:e]
        digits = re.sub("[^0-9]", "", body)
        address = re.sub(r"\s", "", body.lower()).replace("(at)", "@").replace("[at]", "@").replace("(dot)", ".").replace("[dot]", ".")
        keys = (address,) if "@" in address or len(digits) < 8 else (digits, "~" + digits[-8:], digits[:8] + "~")
        out.append(Candidate(s, e, _shape(body, text[s - 1 : s] or " ", text[e : e + 1] or " "), keys, kinds.get((s, e), NONE)))
    return out


def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Disjoint stretches that cover the spans, in order."""
    out: list[tuple[int, int]] = []
    for s, e in sorted(spans):
        if out and s < out[-1][1]:
            out[-1] = (out[-1][0], max(e, out[-1][1]))
        else:
            out.append((s, e))
    return out


class Graph:
    """Disjoint union of the documents' graphs: unary features and typed edges."""

    def __init__(self, docs: list[list[Candidate]]):
        self.x = np.array([c.shape for d in docs for c in d], float).reshape(-1, len(FEATURES))
        self.observed = np.array([c.observed for d in docs for c in d], int)
        a, b, kind, base = [], [], [], 0
        for d in docs:
            seen: dict[str, int] = {}
            for i, c in enumerate(d):
                near = base + i - 1 if i and c.start - d[i - 1].end < 80 else None
                if near is not None:
                    a.append(near), b.append(base + i), kind.append(0)
                for j in dict.fromkeys(seen[key] for key in c.keys if key in seen):  # each to the first of its like: edges in proportion to candidates
                    a.append(j), b.append(base + i), kind.append(1)
                for key in c.keys:
                    seen.setdefault(key, base + i)
            base += len(d)
        self.a, self.b, self.kind = (np.array(v, int) for v in (a, b, kind))


@dataclass
class Field:
    """Weights: unary (features, labels), pair (chain and skip, labels, labels)."""

    unary: np.ndarray
    pair: np.ndarray

    @classmethod
    def start(cls) -> Field:
        u = np.zeros((len(FEATURES), len(LABELS)))
        u[0, NONE] = 3.0
        pair = np.zeros((2, len(LABELS), len(LABELS)))
        pair[1] = 2.0 * np.eye(len(LABELS))
        return cls(u, pair)

    def marginals(self, g: Graph, clamp: bool, rounds: int = 60) -> tuple[np.ndarray, np.ndarray]:
        """Node and edge marginals by loopy sum-product: until messages settle, ``rounds`` at most."""
        n, m, k = len(g.x), len(g.a), len(LABELS)
        local = g.x @ self.unary
        if clamp:
            fixed = g.observed != NONE
            local[fixed] = -30.0
            local[fixed, g.observed[fixed]] = 30.0
        to, src = np.concatenate([g.b, g.a]), np.concatenate([g.a, g.b])
        pot = np.concatenate([self.pair[g.kind], self.pair[g.kind].transpose(0, 2, 1)]) if m else np.zeros((0, k, k))
        msg = np.zeros((2 * m, k))
        back = np.concatenate([np.arange(m, 2 * m), np.arange(m)])

        def belief() -> np.ndarray:
            total = local.copy()
            for j in range(k):
                total[:, j] += np.bincount(to, msg[:, j], n)
            return total

        for _ in range(rounds if m else 0):
            cavity = belief()[src] - msg[back]
            z = cavity[:, :, None] + pot
            top = z.max(1)
            new = np.log(np.exp(z - top[:, None, :]).sum(1)) + top
            new -= new.max(1, keepdims=True)
            new = 0.3 * msg + 0.7 * new
            change, msg = np.abs(new - msg).max(), new
            if change < 1e-4:
                break
        b = belief()
        cavity = b[src] - msg[back]
        joint = cavity[:m, :, None] + pot[:m] + (b[g.b] - msg[:m])[:, None, :] if m else np.zeros((0, k, k))
        b = np.exp(b - b.max(1, keepdims=True))
        if m:
            joint = np.exp(joint - joint.max((1, 2), keepdims=True))
            joint /= joint.sum((1, 2), keepdims=True)
        return b / b.sum(1, keepdims=True), joint

    def fit(self, g: Graph, steps: int = 80, rate: float = 0.1, decay: float = 1e-3) -> Field:
        """Gradient ascent on the likelihood, with the marginals of message passing as expectations."""
        if not len(g.x):
            return self
        want = np.eye(len(LABELS))[g.observed]
        seen = np.zeros_like(self.pair)
        np.add.at(seen, (g.kind, g.observed[g.a], g.observed[g.b]), 1.0)
        m = [np.zeros_like(self.unary), np.zeros_like(self.pair)]
        v = [np.zeros_like(self.unary), np.zeros_like(self.pair)]
        for step in range(1, steps + 1):
            p, joint = self.marginals(g, False, rounds=3)
            expected = np.zeros_like(self.pair)
            np.add.at(expected, g.kind, joint)
            grads = [g.x.T @ (want - p) / len(p) - decay * self.unary, (seen - expected) / max(1, len(g.a)) - decay * self.pair]
            for i, (w, d) in enumerate(zip((self.unary, self.pair), grads)):
                m[i] = 0.9 * m[i] + 0.1 * d
                v[i] = 0.99 * v[i] + 0.01 * d * d
                w += rate * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.99**step)) + 1e-8)
        return self

    def label(self, docs: list[list[Candidate]]) -> list[list[tuple[int, int, int]]]:
        """Added spans (kind, start, end) per document: candidates that no pattern matched."""
        g = Graph(docs)
        if not len(g.x):
            return [[] for _ in docs]
        p, _ = self.marginals(g, True)
        out, i = [], 0
        for d in docs:
            own = []
            for c in d:
                if c.observed == NONE and p[i, NONE] < 0.5:
                    own.append((int(p[i, :NONE].argmax()), c.start, c.end))
                i += 1
            out.append(own)
        return out


def train(docs: DataFrame, train_docs: int = 4000) -> Field:
    """A field from about ``train_docs`` documents with digits, chosen by hash of their text; a repeated text counts once."""
    rows = docs.where(F.col("text").rlike("[0-9]{3}") & (F.length("text") <= TRAIN_CHARS))
    have = rows.count()
    share = int(min(1.0, train_docs / max(have, 1)) * (1 << 20))
    some = rows.where(F.pmod(F.xxhash64("text", F.lit("train")), F.lit(1 << 20)) < share).select("text").distinct().toPandas()["text"]
    texts = sorted(some)
    return Field.start().fit(Graph([candidates(t, base_spans(t)) for t in texts]))


def _joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in sorted(spans))


FIELDS = "n_email long, n_ip long, n_card long, n_phone long, base string, spans string, n_added long"


def find(docs: DataFrame, field: Field, keep: list[str]) -> DataFrame:
    """``keep`` columns, base span counts per kind, base spans, all spans, number added.

    Spans are kind:start:end in code points, end exclusive, by kind, then start.
    """
    held = docs.sparkSession.sparkContext.broadcast(field)  # a few hundred numbers
    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            texts = [t if isinstance(t, str) else "" for t in batch["text"]]
            base = [base_spans(t) for t in texts]
            added = held.value.label([candidates(t, b) for t, b in zip(texts, base)])
            out = batch[keep].copy()
            for k, kind in enumerate(KINDS):
                out[f"n_{kind}"] = [sum(s[0] == k for s in b) for b in base]
            out["base"] = [_joined(b) for b in base]
            out["spans"] = [_joined(b + a) for b, a in zip(base, added)]
            out["n_added"] = [len(a) for a in added]
            yield out

    return docs.select(*dict.fromkeys([*keep, "text"])).mapInPandas(run, f"{fields}, {FIELDS}")


def sha256(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()
