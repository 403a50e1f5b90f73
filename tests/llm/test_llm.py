"""The training-data operators against brute force, round trips and held-out accuracy, with edge cases."""

from __future__ import annotations

import hashlib
import itertools
import random
import re
import sys
import zlib
from collections import Counter, defaultdict
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tests.conftest import MEDIUM, SMALL, agree
from veiljoin.llm import class_ngrams, components, decontam, html_blocks, lang_gru, line_chunks, media_tar, mixing, near_dup, pii_crf, queries, textkit, window_index
from veiljoin.llm.storage import Scratch

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, extra string"
FOLD = {c: c + 32 for c in range(65, 91)}


def tokens(text, fold=True):
    text = text or ""
    return re.findall(r"[^\x20\x09-\x0D]+", text.translate(FOLD) if fold else text)


def documents(spark, rows):
    return spark.createDataFrame([(i, t, lang, s, None if t is None else len(t), "x") for i, t, lang, s in rows], SCHEMA)


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empties, ties, repeated rows, long words and an extra column."""
    long = " ".join(f"w{i}" for i in range(3000))
    return documents(
        spark,
        [
            (1, None, None, None), (2, "", "en", "a"), (3, "  \t\n ", "en", "a"), (4, "one", "en", "b"), (4, "one", "en", "b"), (5, long, "en", "b"), (6, long + " end", None, None),
            (None, "no id here at all but words", "fr", "a"), (7, "The Cat\nsat on\nthe mat\nand ate\nthe rat", "en", "c"), (8, "The Cat\nsat on\nthe mat\nand ate\nthe rat", "en", "c"), (9, "x" * 50000, "en", "d"), (10, "12345 67890 !!!", "en", "d"),
        ],
    )


@pytest.fixture(scope="module")
def empty(spark):
    return documents(spark, [(1, "a", "en", "a")]).where("doc_id < 0")


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_equals_sql(spark, duck, name):
    agree(queries.QUERIES[name](spark, SMALL), duck, queries.ORACLE_SQL[name])


def test_words_and_grams_match_python():
    rng = random.Random(4)
    texts = ["", None, " ", "A b\tC", "é x y"] + ["".join(rng.choice("aB \n\té") for _ in range(rng.randrange(80))) for _ in range(200)]
    w = textkit.words(*textkit.text_bytes(pa.array(texts)), True)
    name: dict = {}
    flat = [t for x in texts for t in tokens(x)]
    assert len(flat) == len(w.hash)
    for t, h in zip(flat, w.hash.tolist()):
        assert name.setdefault(t, h) == h
    assert len(set(name.values())) == len(name)
    for k in (2, 5):
        value, bound = textkit.gram_sets(w, k)
        for i, x in enumerate(texts):
            t = tokens(x)
            want = {tuple(t[j : j + k]) for j in range(len(t) - k + 1)} if len(t) >= k else ({tuple(t)} if t else set())
            assert bound[i + 1] - bound[i] == len(want)
    small, textkit.SLICE = textkit.SLICE, 16
    try:
        assert (textkit.words(*textkit.text_bytes(pa.array(texts)), True).hash == w.hash).all()
    finally:
        textkit.SLICE = small


# 1 -------------------------------------------------------------------------------------------


def test_class_ngrams(spark):
    got = {r["doc_id"]: r for r in queries.QUERIES["op1_class_ngrams"](spark, SMALL).collect()}
    rows = spark.read.parquet(f"{SMALL}/documents.parquet").collect()
    held = lambda r: zlib.crc32(str(r["doc_id"]).encode()) % 10 == 0
    count = Counter()
    for r in rows:
        if not held(r):
            count.update([*tokens(r["text"]), None])
    n, v = sum(count.values()), len(count)
    for r in rows:
        t = [*tokens(r["text"]), None]
        g = got[r["doc_id"]]
        assert (g["held_out"], g["n_tokens"], g["n_known"], g["train_tokens"]) == (held(r), len(t), sum(count[x] > 0 for x in t), n)
        assert g["base_score"] == pytest.approx(sum(np.log10((count[x] + 0.1) / (n + 0.1 * (v + 1))) for x in t), abs=1e-6)
    sums = defaultdict(lambda: [0.0, 0.0])
    for g in got.values():
        sums[g["held_out"]][0] += g["base_score"]
        sums[g["held_out"]][1] += g["score"]
    assert all(score > base for base, score in sums.values())


def hashes(words):
    return textkit.words(*textkit.text_bytes(pa.array([" ".join(words)])), True).hash


def model_parts(model):
    """Class and count of every word of the model, by hash."""
    found = {int(h): (int(c), int(n)) for h, c, n in zip(model.words.voc.hash, model.words.voc.cls, model.words.voc.count)}
    return found | {r["key"] % 2**64: (r["cls"], r["n"]) for r in model.words.tail.collect()}


@pytest.mark.parametrize("head", [1 << 20, 400])
def test_class_model_against_brute_force(spark, head):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text")
    scratch = Scratch(spark, "t")
    learnt = docs.where("doc_id % 3 > 0")
    model = class_ngrams.train(learnt.select("text"), scratch, head, seeds=150)
    got = {r["doc_id"]: r["score"] for r in class_ngrams.score(docs, model, scratch, ["doc_id"]).collect()}
    count, bigram = Counter(), np.zeros((64, 64))
    texts = {r["doc_id"]: tokens(r["text"]) for r in docs.collect()}
    vocabulary = sorted({w for t in texts.values() for w in t})
    known = model_parts(model)
    of = {w: known.get(int(h), (class_ngrams.RARE, None))[0] for w, h in zip(vocabulary, hashes(vocabulary))}
    for i, t in texts.items():
        if i % 3:
            count.update([*t, None])
            c = [0, *(of[w] for w in t), 0]
            np.add.at(bigram, (c[:-1], c[1:]), 1)
    assert all(of[w] >= class_ngrams.FIRST for w, n in count.items() if w and n > 1) and all(of[w] == class_ngrams.RARE for w, n in count.items() if w and n == 1)
    assert {w: n for w, n in count.items() if w and n > 1} == {w: known[int(h)][1] for w, h in zip(vocabulary, hashes(vocabulary)) if int(h) in known}
    assert model.history[-1] == pytest.approx(class_ngrams.likelihood(bigram) / bigram.sum())
    n, v = sum(count.values()), len(count)
    whole = defaultdict(float)
    for w, m in count.items():
        whole[of[w] if w else 0] += m + 0.1
    whole[class_ngrams.RARE] += 0.1
    p = lambda before, c, m: 0.9 * model.transition[before, c] * (m + 0.1) / whole[c] + 0.1 * (m + 0.1) / (n + 0.1 * (v + 1))
    for i, t in texts.items():
        c = [0, *(of[w] for w in t), 0]
        want = sum(np.log10(p(x, y, count[w])) for x, y, w in zip(c[:-1], c[1:], [*t, None]))
        assert got[i] == pytest.approx(want, abs=1e-6)
    for before in range(64):  # all words, the end, and one unknown word
        assert sum(p(before, of[w] if w else 0, m) for w, m in count.items()) + p(before, class_ngrams.RARE, 0) == pytest.approx(1, abs=1e-9)


def test_vocabulary_lookup():
    voc = class_ngrams.Vocabulary(np.array([1 << 60, 1 << 61, 1 << 62], np.uint64), np.array([5, 3, 2]), np.array([2, 2, 3], np.int8), np.zeros(1 << 23, np.uint8))
    assert voc.find(np.array([1 << 61, 7, 1 << 62], np.uint64)).tolist() == [1, -1, 2]


def test_gains_are_differences_of_likelihood():
    rng = np.random.default_rng(3)
    seq = rng.integers(0, 30, 4000)
    cls = class_ngrams.FIRST + rng.integers(0, 20, 30)
    seq = seq[np.concatenate([[True], cls[seq[1:]] != cls[seq[:-1]]])]
    of = lambda c: np.bincount(c[seq[:-1]] * 64 + c[seq[1:]], minlength=4096).reshape(64, 64).astype(float)
    for w in range(30):
        after, before = cls[seq[1:][seq[:-1] == w]], cls[seq[:-1][seq[1:] == w]]
        if (after == cls[w]).any() or (before == cls[w]).any():
            continue  # bigrams with its own class are left out of gains
        code, n = np.unique(np.concatenate([before, 64 + after]), return_counts=True)
        best = class_ngrams.Gains(of(cls)).best(np.zeros(len(code), int), code, n, cls[[w]])[0]
        values = []
        for c in range(class_ngrams.FIRST, 64):
            one = cls.copy()
            one[w] = c
            values.append(class_ngrams.likelihood(of(one)))
        assert values[best - class_ngrams.FIRST] == pytest.approx(max(values))


def test_exchange_finds_planted_classes():
    rng = np.random.default_rng(1)
    truth = np.arange(40) % 2
    seq = [rng.choice(np.flatnonzero(truth == i % 2)) for i in range(8000)]
    counts = np.zeros((40, 40))
    np.add.at(counts, (seq[:-1], seq[1:]), 1)
    cls = class_ngrams.exchange(counts, 2, 10)
    assert max((cls == truth).mean(), (cls != truth).mean()) == 1.0


def test_joins_give_what_a_broadcast_gives(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text")
    out, parts = [], []
    for head in (1 << 20, 500):
        scratch = Scratch(spark, "t")
        model = class_ngrams.train(docs.select("text"), scratch, head, seeds=200)
        parts.append(model_parts(model))
        out.append({r["doc_id"]: r for r in class_ngrams.score(docs, model, scratch, ["doc_id"]).collect()})
    assert parts[0] == parts[1]
    for i, r in out[0].items():
        assert r["n_known"] == out[1][i]["n_known"] and r["base_score"] == pytest.approx(out[1][i]["base_score"], abs=1e-6) and r["score"] == pytest.approx(out[1][i]["score"], abs=1e-6)


class Recorded(Scratch):
    """Keeps the number of rows of every table."""

    def table(self, df, name, tasks=None):
        out = super().table(df, name, tasks)
        self.__dict__.setdefault("rows", {})[name] = out.count()
        return out


def test_class_passes_give_rows_by_block_not_by_pair(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").coalesce(1)
    scratch = Recorded(spark, "t")
    model = class_ngrams.train(docs.select("text"), scratch, 400, seeds=150)
    n = class_ngrams.score(docs, model, scratch, ["doc_id"]).count()
    rows = {name: x for name, x in scratch.rows.items() if name != "counts" and not name.startswith("tail")}  # these have a row a word
    assert n < model.words.types and max(rows.values()) <= n + 10, rows


def test_class_blocks_and_buckets_change_nothing(spark, monkeypatch):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text")
    out = []
    batch = "spark.sql.execution.arrow.maxRecordsPerBatch"
    try:
        for parts, tokens, size, records in ((1, 1 << 20, 16 << 20, 10_000), (3, 5000, 20_000, 10)):
            monkeypatch.setattr(class_ngrams, "BLOCK_TOKENS", tokens)
            monkeypatch.setattr(class_ngrams, "BUCKET_BYTES", size)
            spark.conf.set(batch, records)
            scratch, texts = Recorded(spark, "t"), docs.repartition(parts, "doc_id")
            model = class_ngrams.train(texts.select("text"), scratch, 500, seeds=200)
            scores = {r["doc_id"]: r for r in class_ngrams.score(texts, model, scratch, ["doc_id"]).collect()}
            out.append((scratch.rows["blocks"], model.words.buckets, model_parts(model), model.history, scores))
    finally:
        spark.conf.unset(batch)
    assert out[0][:2] == (1, 1) and out[1][0] > 3 and out[1][1] > 4
    assert out[0][2:4] == out[1][2:4]
    for i, r in out[0][4].items():
        assert r["n_known"] == out[1][4][i]["n_known"] and r["base_score"] == pytest.approx(out[1][4][i]["base_score"], abs=1e-6) and r["score"] == pytest.approx(out[1][4][i]["score"], abs=1e-6)


def test_sums_of_keys():
    rng = np.random.default_rng(5)
    for high in (50, 1 << 40):  # packed into one number, and not
        keys, n = rng.integers(0, high, 300), rng.integers(1, 9, 300)
        got = class_ngrams._summed(keys, n)
        want = Counter()
        for k, x in zip(keys.tolist(), n.tolist()):
            want[k] += x
        assert list(zip(*(x.tolist() for x in got))) == sorted(want.items())


def test_class_ngrams_edges(spark, odd, empty):
    scratch = Scratch(spark, "t")
    model = class_ngrams.train(odd.select("text"), scratch)
    r = class_ngrams.score(odd, model, scratch, ["doc_id"]).collect()
    assert len(r) == 12 and sum(x["n_tokens"] == 1 for x in r) == 3
    model = class_ngrams.train(empty.select("text"), scratch)
    assert class_ngrams.score(odd, model, Scratch(spark, "t"), ["doc_id"]).where("score < 0").count() == 12
    assert class_ngrams.score(empty, model, Scratch(spark, "t"), ["doc_id"]).count() == 0


# 2 -------------------------------------------------------------------------------------------

PAGE = """<!DOCTYPE html><html><head><title>T &amp; more</title><script>var a = "</p><p>no</p>";</script><style>p{}</style></head><body>
<header class="site"><a href="/">Home</a></header><nav><ul><li><a href=x>One</a><li><a href=y>Two</a></ul></nav><div id="cookie-notice">We use cookies</div>
<article><header><h1>Title &lt;1&gt;</h1></header><p>First <b>bold</b>
 line &amp; more.</p><p>Be.</p><div class="ad">Buy now</div><aside>See also</aside><ul><li>item</li></ul><p>Last&nbsp;one<form><input>Mail</form>
<section class="comments"><p>A reader says a lot of things about this article that are no part of it.</p></section></article>
<div class="sidebar"><p>Much text in a sidebar that is long enough to look like an article to a counter of words.</p></div><footer>&copy; x</footer></body></html>"""


def test_main_text():
    tree = html_blocks.grow([])
    text = lambda html: html_blocks.main_text(html, tree)[0]
    assert text(PAGE) == "Title <1>\nFirst bold line & more.\nBe.\nitem\nLast one"
    for x in (None, "", "<", "<p", "<!-- open", "<script>x", "<p>" * 500, "&am <b"):
        text(x)
    plain = "<html><body><div><a href=1>Menu</a> <a href=2>More</a></div>" + "".join(f"<p>{'word ' * 60}</p>" for _ in range(3)) + "<div><a href=3>Imprint</a></div></body></html>"
    assert text(plain).count("\n") == 2
    rows = html_blocks.labelled_blocks(html_blocks.LABELLED_PAGES)
    assert (tree.predict(rows[:, :-1]) == rows[:, -1]).mean() > 0.98


@pytest.mark.parametrize("start,end", [('<div class="site has-sidebar">', "</div>"), ('<form id="aspnetForm">', "</form>"), ('<div class="page-header-fixed">', "</div>"), ('<div class="nav-open">', "</div>"), ('<div class="social-science">', "</div>")])
def test_wrappers_are_no_furniture(start, end):
    tree = html_blocks.grow([])
    body = "<h1>A title of some words</h1>" + "".join(f"<p>{'word ' * n}</p>" for n in (50, 3, 44))
    for article in (f"<article>{body}</article>", f"<div>{body}</div>", body.replace("h1", "h2")):
        page = f"<html><body>{start}<nav><a href=1>Home</a></nav>{article}<div class=sidebar>Side words that go</div><footer>(c) x</footer>{end}</body></html>"
        got = html_blocks.main_text(page, tree)[0].split("\n")
        assert got[0] == "A title of some words" and len(got[1].split()) == 50 and len(got[-1].split()) == 44 and not any("Side" in x or "(c)" in x or "Home" in x for x in got)


def test_title_after_a_menu_and_comments():
    tree = html_blocks.grow([])
    page = "<body><div><a href=1>Menu</a></div><h1>Title right after a link</h1>" + f"<p>{'word ' * 40}</p>" * 2 + f"<div id=comments><article class=comment><p>{'reader ' * 30}</p></article><article><p>{'answer ' * 30}</p></article></div></body>"
    got = html_blocks.main_text(page, tree)[0]
    assert got.startswith("Title right after a link\nword") and "reader" not in got and "answer" not in got and "Menu" not in got


def test_text_features_decide_most_splits(spark):
    tree = html_blocks.train(spark.read.parquet(f"{MEDIUM}/pages.parquet"))
    columns = []

    def walk(t):
        if t.column is not None:
            columns.append(t.column)
            walk(t.left), walk(t.right)

    walk(tree)
    assert sum(c < html_blocks.TEXT_FEATURES for c in columns) > len(columns) / 2
    # without any role, text features alone find nearly all words of the articles
    right = total = 0
    for r in spark.read.parquet(f"{SMALL}/pages.parquet").collect():
        found = html_blocks.blocks(r["html"])
        x = html_blocks.features(found)
        truth = (x[:, -1] == 1).astype(int)
        x[:, html_blocks.TEXT_FEATURES] = 0
        words = np.array([b.words for b in found])
        right, total = right + words[tree.predict(x) == truth].sum(), total + words.sum()
    assert right > 0.9 * total


def test_pages(spark):
    from html import unescape

    got = {r["page_id"]: r for r in queries.QUERIES["op2_main_text"](spark, MEDIUM).collect()}
    for r in spark.read.parquet(f"{MEDIUM}/pages.parquet").collect():
        body = re.search(r"<article>(.*?)(?:</article>|\Z)", r["html"], re.S)[1]
        parts = [re.sub(r"\s+", " ", unescape(re.sub("</?b>", "", p))).strip() for p in re.split(r"</?(?:p|h1|br|footer)[^>]*>", body)]
        assert got[r["page_id"]]["text"] == "\n".join(p for p in parts if p)
        assert got[r["page_id"]]["n_chars"] == len(got[r["page_id"]]["text"])
    odd = spark.createDataFrame([(1, None, None, "x"), (None, "u", "", "y"), (3, "u", "<article><p>a", "z")], "page_id long, url string, html string, text string")
    assert sorted(r["text"] for r in html_blocks.page_text(odd).collect()) == ["", "", "a"]


# 3 -------------------------------------------------------------------------------------------


def brute_components(rows, k, percent):
    sets = []
    for i, t in rows:
        w = tokens(t)
        sets.append((i, {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())))
    parent = list(range(len(sets)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(range(len(sets)), 2):
        x, y = sets[a][1], sets[b][1]
        if x and y and 100 * len(x & y) >= percent * len(x | y):
            parent[find(a)] = find(b)
    least = defaultdict(list)
    for i in range(len(sets)):
        least[find(i)].append(sets[i][0])
    return {sets[i][0]: (len(sets[i][1]), min(least[find(i)])) for i in range(len(sets))}


@pytest.mark.parametrize("k,seed", [(2, 1), (5, 2)])
def test_near_duplicates_find_every_link(spark, k, seed):
    """Groups of edited copies around the threshold, chains, exact copies, and clean texts."""
    rng = random.Random(seed)
    rows = []
    for _ in range(6):
        base = [f"w{rng.randrange(3000)}" for _ in range(120)]
        for _ in range(40):
            t = list(base)
            for _ in range(rng.choice([0, 1, 3, 6, 9, 12, 15, 20])):
                t[rng.randrange(len(t))] = f"e{rng.randrange(10**6)}"
            rows.append(" ".join(t))
    rows += [" ".join(f"c{rng.randrange(10**6)}" for _ in range(50)) for _ in range(40)] + ["same text"] * 20
    rng.shuffle(rows)
    rows = list(enumerate(rows))
    got = near_dup.near_duplicates(documents(spark, [(i, t, None, None) for i, t in rows]), Scratch(spark, "t"), k, 80).collect()
    want = brute_components(rows, k, 80)
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in got} == want
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)


def test_pairs_that_share_a_bucket_are_never_suppressed():
    """Also pairs whose signature bytes agree in a band before the first one they share."""
    rng = np.random.default_rng(5)
    hard = 0
    for _ in range(2500):
        v = rng.integers(0, 2**63, 106, dtype=np.uint64)
        low = [near_dup.minima(v[:100]), near_dup.minima(v[6:])]
        shared = np.flatnonzero((low[0].reshape(32, 4) == low[1].reshape(32, 4)).all(1))
        byte = np.flatnonzero((low[0].astype(np.uint8).reshape(32, 4) == low[1].astype(np.uint8).reshape(32, 4)).all(1))
        if not len(shared) or byte[0] == shared[0]:
            continue
        hard += 1
        keys = [[int(x.reshape(32, 4)[b].astype(np.uint64) @ np.array([1, 3, 5, 7], np.uint64)) * 32 + b for b in range(32)] for x in low]
        sig = [x.astype(np.uint8).tobytes() + near_dup.parity(y).tobytes() for x, y in zip(low, (v[:100], v[6:]))]
        found = []
        for pos in shared:
            at = [(0, False), (1, False), (1, True)]
            rows = pa.RecordBatch.from_pylist([{"pos": int(pos), "band": keys[0][pos], "i": 0, "j": 0, "node": x, "c": x, "minor": m, "sig": sig[x], "n": 100, "bands": keys[x]} for x, m in at])
            found += [p for b in near_dup._blocks(iter([rows]), 80) for p in b.to_pylist()]
        assert found == [{"u": 0, "v": 1}]
    assert hard


def test_near_duplicates_edges(spark, odd, empty):
    got = [tuple(r) for r in near_dup.near_duplicates(odd, Scratch(spark, "t"), 2).drop("text_key").collect()]
    by = {r[0]: r for r in got}
    assert len(got) == 12 and by[1][1:] == (0, 1, True) and by[None][2:] == (None, False)
    assert by[6][2] == 5 and by[8][2] == 7 and by[4][2] == 4
    assert near_dup.near_duplicates(empty, Scratch(spark, "t")).count() == 0


def test_two_texts_under_one_id(spark):
    a, b = "one quite different text that stands alone here", "the text that two documents have in common today"
    rows = documents(spark, [(3, b, "en", "a"), (5, a, "en", "a"), (5, b, "en", "a"), (9, None, None, None)])
    got = {(r["doc_id"], r["text_key"]): (r["component_id"], r["kept"]) for r in near_dup.near_duplicates(rows, Scratch(spark, "t")).collect()}
    assert sorted(v for k, v in got.items() if k[0] < 9) == [(3, False), (3, True), (5, True)]
    kept = corpus_pipeline.near_duplicates(spark, rows, SMALL).collect()
    assert sorted((r["doc_id"], r["text"]) for r in kept if r["text"]) == [(3, b), (5, a)] and len(kept) == 3


def test_star_components(spark):
    rng = random.Random(3)
    edges = [(i, i + 1) for i in range(60)] + [(100, 100 + i) for i in range(50)] + [(200 + rng.randrange(80), 200 + rng.randrange(80)) for _ in range(60)] + [(7, 7)]
    got = {r["node"]: r["component"] for r in components.star_components(spark.createDataFrame(edges, "u long, v long"), Scratch(spark, "t")).collect()}
    label = {x: x for e in edges for x in e}
    for _ in range(200):
        for u, v in edges:
            label[u] = label[v] = min(label[u], label[v])
    assert got == {x: c for x, c in label.items() if any(x in e and e[0] != e[1] for e in edges)}


# 4 -------------------------------------------------------------------------------------------


def test_mix_edges(spark, odd, empty):
    laid, pieces = mixing.mix(odd, Scratch(spark, "t"))
    out = mixing.taken(laid, pieces).collect()
    assert len(out) == 12 and all(0 <= r["taken"] <= 2 * r["size"] for r in out)
    total, targets = sum(r["size"] for r in out), {r["source"]: (r["target"], r["source_size"]) for r in out}
    assert sum(t for t, _ in targets.values()) == pytest.approx(1.5 * total)
    assert all(t <= 2 * s + 1e-9 for t, s in targets.values())
    for s, (t, _) in targets.items():
        assert abs(sum(r["taken"] for r in out if r["source"] == s) - t) <= 1
    assert pieces.agg(F.sum("n_words")).first()[0] == sum(r["taken"] for r in out)
    laid, pieces = mixing.mix(empty, Scratch(spark, "t"))
    assert mixing.taken(laid, pieces).count() == 0


def test_mix_is_even_along_the_schedule(spark):
    """Any stretch of the mix holds the sources near their shares: low discrepancy."""
    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet").select("doc_id", "source", "text")
    laid, pieces = mixing.mix(docs, Scratch(spark, "t"), block=64)
    p = pieces.groupBy("slot", "skey").agg(F.sum("n_words").alias("n")).toPandas()
    share = p.groupby("skey")["n"].sum() / p["n"].sum()
    half = p[p["slot"] < p["slot"].max() / 2]
    got = half.groupby("skey")["n"].sum() / half["n"].sum()
    assert (got - share).abs().max() < 0.02


# 5 -------------------------------------------------------------------------------------------


def test_partitions_hold_sketches_of_their_sizes():
    """Larger items need a smaller part of a text's shingles; no true match is ever missed."""
    rng = random.Random(4)
    word = lambda: f"w{rng.randrange(4000)}"
    items = [(i, " ".join(word() for _ in range(rng.choice([3, 5, 6, 9, 20, 60, 200]))), 1) for i in range(120)]
    found = decontam.Sketches(items, 5, 80)
    assert len(found.partitions) > 4 and len({len(x) for x in found.sets}) > 4
    share = [float(p.threshold) / 2**64 for p in found.partitions]
    assert share[-1] < 0.5 < share[0]
    texts = []
    for _, t, _ in items * 3:
        w = t.split()
        for _ in range(rng.randrange(3)):  # a few words differ
            w[rng.randrange(len(w))] = "other"
        texts.append(" ".join([word() for _ in range(rng.randrange(300))] + w + [word() for _ in range(rng.randrange(300))]))
    batch = pa.RecordBatch.from_pydict({"doc_id": list(range(len(texts))), "text": texts})
    got = {(r["doc_id"], r["item_id"], r["n_shared"]) for x in found.search([batch]) for r in x.to_pylist()}
    want = set()
    sets = [decontam.shingle_words(t, 5) for t in texts]
    for i, t, _ in items:
        q = decontam.shingle_words(t, 5)
        want |= {(d, i, len(q & x)) for d, x in enumerate(sets) if 100 * len(q & x) >= 80 * len(q)}
    assert got == want and len(want) > 150


def test_containment_against_brute_force(spark, odd, empty):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    items = spark.read.parquet(f"{SMALL}/benchmark.parquet")
    got = {(r["doc_id"], r["item_id"], r["n_item"], r["n_shared"]) for r in decontam.contained_items(docs, items).collect()}
    want = set()
    d = [(r["doc_id"], decontam.shingle_words(r["text"], 5)) for r in docs.collect()]
    for i in items.collect():
        s = decontam.shingle_words(i["text"], 5)
        want |= {(k, i["item_id"], len(s), len(s & x)) for k, x in d if 100 * len(s & x) >= 80 * len(s)}
    assert got == want and got
    assert {(r["doc_id"], r["item_id"]) for r in decontam.contained_items(docs, items, block_bytes=500).collect()} == {x[:2] for x in want}
    few = spark.createDataFrame([(1, "one"), (2, None), (3, ""), (4, "w5 w6 w7 w8 w9 w10")], "item_id long, text string")
    assert {(r["doc_id"], r["item_id"]) for r in decontam.contained_items(odd, few).collect()} == {(4, 1), (5, 4), (6, 4)}
    assert decontam.contained_items(empty, few).count() == decontam.contained_items(odd, few.where("1 = 0")).count() == 0


# 6 -------------------------------------------------------------------------------------------


def test_line_chunks(spark, odd, empty):
    passage = [f"passage line {i}" for i in range(60)]
    a, b = [f"a{i}" for i in range(9)], [f"b{i}" for i in range(7)]
    d = documents(spark, [(1, "\n".join(a + passage), None, None), (2, "\n".join(b[:3] + passage + b[3:]), None, None), (3, "\n".join(a[:4]), None, None)])
    out = {r["doc_id"]: r for r in line_chunks.dedup_lines(d, Scratch(spark, "t")).collect()}
    assert out[1]["n_removed"] == 0 and out[2]["n_removed"] >= 30 and set(b) <= set(out[2]["text_kept"].split("\n"))
    assert out[1]["text_kept"] == "\n".join(a + passage) and "extra" in line_chunks.dedup_lines(d, Scratch(spark, "t")).columns
    r = {x["doc_id"]: x for x in line_chunks.dedup_lines(odd, Scratch(spark, "t")).collect()}
    assert r[1]["text_kept"] is None and r[1]["n_lines"] == 0 and r[7]["n_removed"] == 0 and r[8]["n_removed"] >= 2
    assert line_chunks.dedup_lines(odd, Scratch(spark, "t")).count() == 12
    assert line_chunks.dedup_lines(empty, Scratch(spark, "t")).count() == 0


def test_short_passages_are_removed_in_any_surroundings(spark):
    rng = random.Random(4)
    rows, want = [], {}
    for n in range(2, 9):
        for _ in range(6):
            passage = [f"p{rng.randrange(10**9)}" for _ in range(n)]
            for first in (True, False):
                around = [[f"s{rng.randrange(10**9)}" for _ in range(rng.randrange(1, 5))] for _ in range(2)]
                rows.append((len(rows), "\n".join(around[0] + passage + around[1]), None, None))
                want[rows[-1][0]] = "\n".join(around[0] + (passage if first else []) + around[1])
    rows += [(1000, "a\na\na\na\na", None, None), (1001, "b\nc\nb\nc\nb", None, None)]
    want |= {1000: "a\na", 1001: "b\nc"}
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.lines(spark, documents(spark, rows), SMALL).collect()}
    assert got == want


def test_passages_that_occur_once_are_not_sent(spark):
    """With joins as on large tables each text is sent twice, and no pair of lines but those that repeat."""
    rng = random.Random(8)
    rows = [(i, "\n".join(rng.randbytes(300).hex() for _ in range(40)), None, None) for i in range(60)] + [(60, "a\nb", None, None), (61, "a\nb\nc", None, None)]
    docs = spark.createDataFrame(spark.sparkContext.parallelize(rows, 4), "doc_id long, text string, lang string, source string")
    sent = lambda: spark.sparkContext._jsc.sc().statusStore().executorList(True).apply(0).totalShuffleWrite()
    scratch, held = Scratch(spark, "t"), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        before = sent()
        got = {r["doc_id"]: r["n_removed"] for r in line_chunks.dedup_lines(docs, scratch).select("doc_id", "text_kept", "n_removed").collect()}
        size = sum(len(r[1]) for r in rows)
        assert {i: n for i, n in got.items() if n} == {61: 2} and sent() - before < 2.3 * size
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", held)
    assert [x.name for x in Path(scratch.root.removeprefix("file:")).iterdir()] == ["cuts"]  # later stages find no leftovers on disk


# 7 -------------------------------------------------------------------------------------------


def test_gradients_are_right():
    rng = np.random.default_rng(0)
    net = lang_gru.ByteGru(["a", "b", "c"], 4)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    byte, label = rng.integers(0, 256, (7, 5)), rng.integers(0, 3, 5)
    _, g = net.gradients(byte, label)
    for k, v in g.items():
        i = np.unravel_index(np.abs(v).argmax(), v.shape)
        e = 1e-2
        net.p[k][i] += e
        up = net.gradients(byte, label)[0]
        net.p[k][i] -= 2 * e
        down = net.gradients(byte, label)[0]
        net.p[k][i] += e
        assert v[i] == pytest.approx((up - down) / (2 * e), rel=0.05, abs=1e-4)


def test_language_held_out(spark):
    got = queries.QUERIES["op7_language"](spark, MEDIUM)
    true = spark.read.parquet(f"{MEDIUM}/documents.parquet").select("doc_id", "lang")
    r = got.join(true, "doc_id").where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double")), F.min("score"), F.max("score")).first()
    assert r[0] > 0.97 and 0 <= r[1] <= r[2] <= 1


def test_pooled_probabilities_against_brute_force():
    """Position by position, in plain recurrences; the batch's other texts don't matter."""
    net = lang_gru.ByteGru(["a", "b", "c"], 4, seed=5)
    soft = lambda x: x / (1 + np.abs(x))

    def run(d, x):
        s, out = np.zeros(4), []
        for b in x:
            z, r = ((1 + soft(net.p["x" + k + d][b] + s @ net.p["u" + k + d])) / 2 for k in "zr")
            s = s + z * (soft(net.p["xc" + d][b] + r * (s @ net.p["uc" + d])) - s)
            out.append(s)
        return out

    def pooled(raw):
        total = np.zeros(3)
        for at in range(0, len(raw), lang_gru.SEGMENT):
            lo, hi, end = max(0, at - lang_gru.CONTEXT), min(len(raw), at + lang_gru.SEGMENT + lang_gru.CONTEXT), min(len(raw), at + lang_gru.SEGMENT)
            x = list(raw[lo:hi])
            f, b = run("f", x), run("b", x[::-1])[::-1]
            for t in range(at - lo, end - lo):
                e = np.exp(np.concatenate([f[t], b[t]]) @ net.p["w"] + net.p["o"])
                total += e / e.sum()
        return total / max(1, len(raw))

    rng = random.Random(8)
    texts = ["".join(rng.choice("abc de é") for _ in range(n)) for n in (1, 3, 47, 255, 256, 257, 300, 700, 1100, 5, 40, 256)]
    for _ in range(3):
        rng.shuffle(texts)
        got = net.pooled(*textkit.text_bytes(pa.array(texts)), block=5)
        assert np.allclose(got, [pooled(t.encode()) for t in texts], atol=2e-5)


def test_a_repeated_row_is_sampled_once(spark):
    rows = documents(spark, [(1, "the same text over and over again, many times", "en", "a")] * 500 + [(i, f"autre texte numéro {i}", "fr", "a") for i in range(20)])
    assert len(lang_gru.sample_windows(rows, 1500)) <= 16 + 20 * 16


def test_language_edges(spark, odd, empty):
    net = lang_gru.train(odd)
    r = {x["doc_id"]: x for x in lang_gru.identify(odd, net, ["doc_id"]).collect()}
    assert [r[i]["lang_pred"] for i in (1, 2, 3, 10)] == ["und"] * 4 and r[1]["score"] == 0.0 and r[9]["lang_pred"] != "und"
    none = lang_gru.train(empty)
    assert {x["lang_pred"] for x in lang_gru.identify(odd, none, ["doc_id"]).collect()} == {"und"}
    assert lang_gru.identify(empty, net, ["doc_id"]).count() == 0


# 8 -------------------------------------------------------------------------------------------

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")


def brute_spans(t):
    out = [(0, *m.span()) for m in EMAIL.finditer(t)]
    out += [(1, *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m[0].split("."))]
    digits = lambda x: re.sub("[^0-9]", "", x)
    out += [(2, *m.span()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 13 <= len(digits(m[0])) <= 19 and pii_crf.luhn(digits(m[0]))]
    out += [(3, *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(digits(m[0])) <= 15]
    return out


def test_patterns_match_brute_force(spark):
    sys.set_int_max_str_digits(0)  # for the brute force alone
    rng = random.Random(2)
    texts = ["".join(rng.choice("ab.@-+ 0123456789()%é") for _ in range(rng.randrange(60))) for _ in range(4000)]
    texts += [r["text"] for r in spark.read.parquet(f"{MEDIUM}/documents.parquet").select("text").collect()]
    texts += ["a@b.c@d.e.f", "x@@y.z", "@a.b", "1.2.3.4.5.6.7.8", "4111 1111 1111 1111", "0" * 5000 + ".1.1.1", "a" * 20000]
    for t in texts:
        assert pii_crf.base_spans(t) == brute_spans(t)


def test_long_texts_take_linear_time():
    import time

    digits = "1234567890" * 100_000
    addresses = " ".join(f"a{i}@b{i}.example.org" for i in range(20_000))
    for t in (digits, digits + ".1.2.3", addresses, "1." * 100_000, "+1 " * 300_000, "a@" * 300_000):
        began = time.perf_counter()
        base = pii_crf.base_spans(t)
        pii_crf.candidates(t, base)
        assert time.perf_counter() - began < 3


def test_repeats_are_two_links_apart_at_most():
    """What is certain in the last place reaches the first, past many repeats."""
    train = [f"call +1 (555) 010-{1000 + i} or pay 4539578763621486 now, id {10**9 + i}" for i in range(300)]
    field = pii_crf.Field.start().fit(pii_crf.Graph([pii_crf.candidates(t, pii_crf.base_spans(t)) for t in train]))
    t = ("again 1 (555) 010-4477 " + "filler " * 20) * 30 + "from +1 (555) 010-4477"
    c = pii_crf.candidates(t, pii_crf.base_spans(t))
    g = pii_crf.Graph([c])
    assert set(g.a[g.kind == 1]) == {0} and len(field.label([c])[0]) == 30


def test_field_labels_repeats_alike():
    """A number that is certain in one place is labelled in another where its form says little."""
    train = [f"call +1 (555) 010-{1000 + i} or pay 4539578763621486 now, id {10**9 + i}" for i in range(300)]
    field = pii_crf.Field.start().fit(pii_crf.Graph([pii_crf.candidates(t, pii_crf.base_spans(t)) for t in train]))
    t = "from +1 (555) 010-4477 with love " + "filler " * 40 + "again 1 (555) 010-4477 and once more 1 (555) 010-4477 end"
    base = pii_crf.base_spans(t)
    added = field.label([pii_crf.candidates(t, base)])[0]
    assert {t[s:e] for k, s, e in added if k == 3} == {"1 (555) 010-4477"}
    t = "two cards 4539578763621486 4539578763621486 in a row"
    assert pii_crf.base_spans(t) == [] and len(field.label([pii_crf.candidates(t, [])])[0]) == 2
    assert field.label([pii_crf.candidates("order 123456789012 shipped", [])])[0] == []


def test_personal_data(spark, odd, empty):
    for r in queries.QUERIES["op8_personal_data"](spark, SMALL).collect():
        assert len(r["base_sha256"]) == 64 and r["n_email"] + r["n_ip"] + r["n_card"] + r["n_phone"] + r["n_added"] == len([x for x in r["spans"].split(",") if x])
    f = pii_crf.train(odd)
    assert pii_crf.find(odd, f, ["doc_id"]).where("base = ''").count() == 12
    assert pii_crf.find(empty, pii_crf.train(empty), ["doc_id"]).count() == 0


# 9 -------------------------------------------------------------------------------------------


def brute_windows(rows, k=13):
    first: dict = {}
    words = [(i, tokens(t, False)) for i, t in rows]
    for i, w in words:
        for j in range(len(w) - k + 1):
            g = tuple(w[j : j + k])
            first[g] = min(first.get(g, i), i)
    out = []
    for i, w in words:
        gone = {x for j in range(len(w) - k + 1) if first[tuple(w[j : j + k])] < i for x in range(j, j + k)}
        out.append((i, len(w), len(gone), " ".join(x for j, x in enumerate(w) if j not in gone)))
    return sorted(out)


@pytest.mark.parametrize("batches", [1, 4])
def test_windows_against_brute_force(spark, batches):
    rng = random.Random(5)
    passages = [[f"p{rng.randrange(500)}" for _ in range(rng.randrange(11, 40))] for _ in range(8)]
    rows = []
    for i in range(150):
        t = [f"u{rng.randrange(10**6)}" for _ in range(rng.randrange(30))]
        for _ in range(rng.randrange(3)):
            t += rng.choice(passages) + [f"u{rng.randrange(10**6)}" for _ in range(rng.randrange(5))]
        rows.append((i, " ".join(t)))
    rows += [(3, rows[9][1]), (140, rows[140][1])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(tuple(r) for r in window_index.dedup_windows(docs, Scratch(spark, "t"), batches=batches).collect())
    assert got == brute_windows(rows)


def test_windows_do_not_depend_on_splits(spark):
    """Lost or gained executors change how scans are split; hits are keyed by document."""
    text = " ".join(f"w{i}" for i in range(40))
    rows = [(i, f"{text} u{i % 7}" if i % 3 else " ".join(f"x{i}y{j}" for j in range(20))) for i in range(60)] + [(5, "another text of this id"), (5, text)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    index = window_index.WindowIndex(spark, Scratch(spark, "t"), buckets=4)
    hits = index.add(docs)
    got = [sorted(tuple(r) for r in window_index.without(docs.repartition(n), hits).collect()) for n in (1, 3, 11)]
    assert got[0] == got[1] == got[2] == brute_windows(rows)


def test_rows_of_a_bucket_do_not_grow_with_documents():
    """A bucket gives a row a share, whatever number of documents have hits; gathered, each document comes once."""
    text, buckets = " ".join(f"w{i}" for i in range(40)), 4
    for n in (20, 200):
        ids = [2**62 * (-1) ** i + 7 * i for i in range(n)]
        rows = pa.RecordBatch.from_pydict({"doc_id": pa.array([*ids, ids[0]], pa.int64()), "text": [text + f" u{i}" for i in range(n)] + [text]})
        sent = pa.Table.from_batches(window_index._send([rows], 13, buckets, 1 << 20))
        packed = [x for b in range(buckets) for x in window_index._merge(sent.filter(pa.array([v == b for v in sent.column("bucket").to_pylist()])).to_batches(), [], None, buckets)]
        assert all(x.num_rows <= buckets for x in packed)
        got = []
        for share in range(buckets):
            got += [r for x in window_index._gather([x.filter(pa.array([v == share for v in x.column("share").to_pylist()])) for x in packed]) for r in x.to_pylist()]
        low = min(ids)
        own = [(i, text + f" u{j}") for j, i in enumerate(ids)] + [(ids[0], text)]
        assert sorted((r["doc_id"], r["crc"], r["places"]) for r in got) == sorted((i, zlib.crc32(t.encode()), list(range(28))) for i, t in own if i != low)


def test_index_is_incremental_and_compacts(spark):
    t = " ".join(f"w{i}" for i in range(30))
    index = window_index.WindowIndex(spark, Scratch(spark, "t"), buckets=4, fanout=2)
    removed = []
    for i, text in enumerate([t, "new words only " * 3, t + " tail", "other " + t, "x " + t]):
        docs = spark.createDataFrame([(100 - i, text)], "doc_id long, text string")
        removed.append(window_index.without(docs, index.add(docs)).first()["n_removed"])
    assert removed[0] == removed[1] == 0 and removed[2:] == [30, 30, 30]
    assert len(index.runs) == 1 and index.compacted == 4


def test_window_edges(spark, odd, empty):
    got = window_index.dedup_windows(odd, Scratch(spark, "t"), batches=2).collect()
    by = {r["doc_id"]: r for r in got}
    assert len(got) == 12 and by[6]["n_removed"] == 3000 and by[6]["kept"] == "end" and by[1]["n_words"] == 0 and by[None]["kept"] == "no id here at all but words"
    assert window_index.dedup_windows(empty, Scratch(spark, "t")).count() == 0
    h = np.sort(np.random.default_rng(0).integers(0, 2**63, 1000, dtype=np.uint64))
    assert (window_index.unpack_sorted(window_index.pack_sorted(h)) == h).all()


# 10 ------------------------------------------------------------------------------------------


def test_media_round_trip(spark, odd, empty):
    scratch = Scratch(spark, "t")
    uri = scratch.path("shards")
    manifest = scratch.table(media_tar.store_texts(odd, uri, shard_bytes=4096), "m")
    texts = {r["text"] or "" for r in odd.select("text").collect()}
    rows = manifest.collect()
    assert len(rows) == len({media_tar.pad(t)[1] for t in texts})
    payloads = {media_tar.extract(uri, r["shard"], r["offset"], r["length"]) for r in rows}
    assert payloads == {media_tar.pad(t)[1] for t in texts}
    assert all(f"{r['digest']}.png" in media_tar.members(uri, r["shard"]) for r in rows)
    meta = {r["digest"]: r for r in media_tar.metadata(manifest, uri).collect()}
    for r in media_tar.read_back(manifest, uri).collect():
        assert r["payload_sha256"] == r["digest"] and r["payload_bytes"] == 192 * r["height"] and meta[r["digest"]]["height"] == r["height"]
    assert scratch.table(media_tar.store_texts(empty, scratch.path("none")), "e").count() == 0


def test_media_query(spark):
    got = {r["doc_id"]: r for r in queries.QUERIES["op10_media"](spark, SMALL).collect()}
    for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect():
        n, p = media_tar.pad(r["text"])
        g = got[r["doc_id"]]
        assert (g["n_bytes"], g["payload_bytes"], g["payload_sha256"], g["tail_crc32"]) == (n, len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-16:]))
        assert g["media_bytes"] == len(media_tar.encode(p)) and g["media_sha256"] == hashlib.sha256(media_tar.encode(p)).hexdigest()


# pipeline ------------------------------------------------------------------------------------


def test_pipeline_against_brute_force(spark):
    """Each stage on what the one before kept, checked on its own input."""
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    scratch = Scratch(spark, "t")
    for name, stage in corpus_pipeline.STAGES:
        before = docs.collect()
        docs = scratch.table(stage(spark, docs, SMALL), name)
        after = docs.collect()
        if name != "mixing":
            assert docs.columns == list(corpus_pipeline.COLUMNS)
        kept = {r["doc_id"] for r in after}
        if name == "language":
            net = lang_gru.train(spark.read.parquet(f"{SMALL}/documents.parquet"))
            best = {r["doc_id"]: net.pooled(*textkit.text_bytes(pa.array([r["text"]]))).max() if r["text"] and any(map(str.isalpha, r["text"])) else 0 for r in before}
            sure = {i for i, p in best.items() if abs(p - corpus_pipeline.LEAST_SCORE) > 1e-3}
            assert kept & sure == {i for i in sure if best[i] > corpus_pipeline.LEAST_SCORE} and len(kept) > 0.97 * len(before)
        if name == "near_duplicates":
            want = brute_components([(r["doc_id"], r["text"]) for r in before], 5, 80)
            assert kept == {i for i, (_, c) in want.items() if i == c}
        if name == "decontamination":
            items = [decontam.shingle_words(r["text"], 5) for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").collect()]
            own = {r["doc_id"]: decontam.shingle_words(r["text"], 5) for r in before}
            assert kept == {i for i, s in own.items() if not any(100 * len(s & x) >= 80 * len(x) for x in items)}
        if name == "mixing":
            assert kept == {r["doc_id"] for r in before}


def test_language_stage_uses_its_model(spark):
    rows = spark.read.parquet(f"{SMALL}/documents.parquet").select(*corpus_pipeline.COLUMNS)
    junk = spark.createDataFrame([(10**6, "zq 0101 zzqx%% qj 9f9f xx0 qqq zj", None, "x", 0), (10**6 + 1, "123 456", None, "x", 0)], rows.schema)
    kept = corpus_pipeline.language(spark, rows.unionByName(junk), SMALL)
    assert kept.count() < rows.count() + 2 and kept.where("doc_id = 1000001").count() == 0
    unlabelled = rows.withColumn("lang", F.lit(None).cast("string"))
    assert corpus_pipeline.language(spark, unlabelled, SMALL).count() == rows.count()


def test_pipeline_stages_take_odd_rows(spark, odd, empty):
    for rows in (odd, empty):
        docs = rows
        for name, stage in corpus_pipeline.STAGES:
            docs = Scratch(spark, "t").table(stage(spark, docs, SMALL), name)
            docs.count()
