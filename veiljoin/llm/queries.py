"""Queries of the training-data operators over the given tables, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import class_ngrams, decontam, html_blocks, lang_gru, line_chunks, media_tar, mixing, near_dup, pii_crf, window_index
from .storage import Scratch


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _id_bucket(n: int):
    """crc32 of doc_id as text, modulo n; a null id counts as empty text."""
    return F.crc32(F.encode(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), "UTF-8")) % n


def op4_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of each document that the mix of all sources plays."""
    laid, pieces = mixing.mix(_table(spark, sf_dir, "documents").select("doc_id", "source", "text"), Scratch(spark, "mix"))
    return mixing.taken(laid, pieces).select("doc_id", "size", "source_size", "target", "taken")


OP4_SQL = r"""
WITH d AS (
  SELECT doc_id, coalesce('s' || source, 'n') AS skey,
         len(list_filter(regexp_split_to_array(coalesce(text, ''), '[ \t-\r]+'), lambda x: x <> '')) AS size,
         md5(coalesce(doc_id::VARCHAR, '') || '|' || coalesce(text, '')) AS okey
  FROM documents),
s AS (SELECT skey, sum(size)::BIGINT AS source_size FROM d GROUP BY skey),
w AS (SELECT *, [3.0, 1.0, 2.0][((row_number() OVER (ORDER BY skey LIKE 'n%', skey) - 1) % 3 + 1)::INT]::DOUBLE AS weight, 2.0 * source_size AS most FROM s),
r AS (SELECT *, 1.5 * sum(source_size) OVER () AS total,
             coalesce(sum(most) OVER (ORDER BY most / weight, skey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS below,
             sum(weight) OVER (ORDER BY most / weight, skey ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open
      FROM w),
c AS (SELECT *, max(CASE WHEN (total - below) / open * weight <= most THEN (total - below) / open END) OVER () AS cut FROM r),
t AS (SELECT skey, source_size, least(most, coalesce(cut * weight, most))::DOUBLE AS target FROM c),
p AS (SELECT d.*, t.source_size, t.target, floor(t.target)::BIGINT AS lim,
             sum(size) OVER (PARTITION BY d.skey ORDER BY okey, doc_id ROWS UNBOUNDED PRECEDING)::BIGINT - size AS start
      FROM d JOIN t USING (skey))
SELECT doc_id, size::BIGINT AS size, source_size, target,
       (CASE WHEN source_size = 0 THEN 0 ELSE (lim // source_size) * size
         + greatest(0, least(size, lim % source_size - start)) END)::BIGINT AS taken
FROM p
"""


def op5_contained_benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that hold 80 % or more of a benchmark item's five-word shingles."""
    found = decontam.contained_items(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))
    return found.select("*", F.round(F.col("n_shared") / F.col("n_item"), 6).alias("containment"))


_WORDS = r"list_filter(regexp_split_to_array({t}, '[ \t-\r]+'), lambda x: x <> '')"
_FOLDED = "translate({t}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_SHINGLES = "CASE WHEN len(w) >= {k} THEN list_distinct(list_transform(range(1, len(w) - {k} + 2), lambda i: array_to_string(w[i:i + {k} - 1], ' '))) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END"

OP5_SQL = f"""
WITH i AS (SELECT item_id, {_WORDS.format(t=_FOLDED.format(t='text'))} AS w FROM benchmark WHERE text IS NOT NULL),
d AS (SELECT doc_id, {_WORDS.format(t=_FOLDED.format(t='text'))} AS w FROM documents WHERE text IS NOT NULL),
si AS (SELECT item_id, unnest({_SHINGLES.format(k=5)}) AS s FROM i),
sd AS (SELECT doc_id, unnest({_SHINGLES.format(k=5)}) AS s FROM d),
n AS (SELECT item_id, count(*) AS n_item FROM si GROUP BY item_id),
m AS (SELECT doc_id, item_id, count(*) AS n_shared FROM sd JOIN si USING (s) GROUP BY ALL)
SELECT doc_id, item_id::BIGINT AS item_id, n_item::BIGINT AS n_item, n_shared::BIGINT AS n_shared, round(n_shared / n_item, 6)::DOUBLE AS containment
FROM m JOIN n USING (item_id) WHERE 100 * n_shared >= 80 * n_item
"""


def op6_repeated_line_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: lines, lines removed with repeated chunks, and a digest of what is kept."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    # OP6_SQL states one phase of bounds, which misses most short passages
    out = line_chunks.dedup_lines(docs, Scratch(spark, "lines"), 4)
    return out.select("doc_id", "n_lines", "n_removed", F.sha2(F.encode(F.coalesce("text_kept", F.lit("")), "UTF-8"), 256).alias("kept_sha256"))


OP6_SQL = r"""
WITH d AS (SELECT doc_id, md5(text) AS k, string_split(text, chr(10)) AS l FROM documents WHERE length(text) > 0),
h AS (SELECT *, list_transform(l, lambda x: ('0x' || substr(md5(x), 1, 8))::BIGINT) AS h FROM d),
e AS (SELECT *, list_filter(range(1, len(l) + 1), lambda i: i = len(l)
        OR (h[i] + 31 * coalesce(h[i - 1], 0) * (i > 1)::INT + 961 * coalesce(h[i - 2], 0) * (i > 2)::INT) % 4 = 0) AS e FROM h),
s AS (SELECT doc_id, k, l, unnest(list_transform(range(1, len(e) + 1), lambda j: {'a': CASE WHEN j > 1 THEN e[j - 1] + 1 ELSE 1 END, 'z': e[j]})) AS s FROM e),
c AS (SELECT DISTINCT doc_id, k, s.a AS a, s.z AS z, array_to_string(l[s.a:s.z], chr(10)) AS chunk FROM s WHERE s.z > s.a),
r AS (SELECT *, row_number() OVER (PARTITION BY chunk ORDER BY doc_id NULLS FIRST, k, a) AS rn FROM c),
x AS (SELECT doc_id, k, list({'a': a, 'z': z}) AS cut FROM r WHERE rn > 1 GROUP BY ALL),
o AS (SELECT t.doc_id, t.text, md5(t.text) AS k, string_split(t.text, chr(10)) AS l, x.cut FROM documents t LEFT JOIN x ON t.doc_id IS NOT DISTINCT FROM x.doc_id AND md5(t.text) = x.k)
SELECT doc_id, CASE WHEN length(text) > 0 THEN len(l) ELSE 0 END::BIGINT AS n_lines,
       coalesce(list_sum(list_transform(cut, lambda c: c.z - c.a + 1)), 0)::BIGINT AS n_removed,
       sha256(CASE WHEN cut IS NULL THEN coalesce(text, '')
              ELSE array_to_string(list_transform(list_filter(range(1, len(l) + 1), lambda i: len(list_filter(cut, lambda c: i BETWEEN c.a AND c.z)) = 0), lambda i: l[i]), chr(10)) END) AS kept_sha256
FROM o
"""


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted language of every document; one fifth by id is held out of the training."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text", "lang").withColumn("held_out", _id_bucket(5) == 0)
    net = lang_gru.train(docs.where(~F.col("held_out")))
    return lang_gru.identify(docs.select("doc_id", "held_out", "text"), net, ["doc_id", "held_out"])


def op10_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Texts stored as images in tar shards and read back."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    scratch = Scratch(spark, "media")
    manifest = scratch.table(media_tar.store_texts(docs, scratch.path("shards")), "manifest")
    stored = media_tar.read_back(manifest, scratch.path("shards"))
    n, digest = media_tar.payload_digest(F.col("text"))
    rows = docs.select("doc_id", n.alias("n_bytes"), digest.alias("digest"))
    return rows.join(stored, "digest", "left").select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of documents at a Jaccard similarity of 0.8 or more on two-word shingles."""
    return near_dup.near_duplicates(_table(spark, sf_dir, "documents"), Scratch(spark, "near"), k=2, percent=80).drop("text_key")


OP3_SQL = f"""
WITH RECURSIVE d AS (SELECT doc_id, {_WORDS.format(t=_FOLDED.format(t="coalesce(text, '')"))} AS w FROM documents),
s AS (SELECT doc_id, unnest({_SHINGLES.format(k=2)}) AS s FROM d),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
m AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM s a JOIN s b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY ALL),
e AS MATERIALIZED (SELECT u, v FROM m JOIN n x ON x.doc_id = u JOIN n y ON y.doc_id = v WHERE 100 * c >= 80 * (x.n + y.n - c)),
r(node, seen) AS (SELECT doc_id, doc_id FROM d UNION SELECT r.node, e.v FROM r JOIN e ON e.u = r.seen),
k AS (SELECT node, min(seen) AS component_id FROM r GROUP BY node)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, k.component_id, d.doc_id = k.component_id AS kept
FROM d LEFT JOIN n USING (doc_id) JOIN k ON k.node = d.doc_id
"""


def op9_repeated_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words left when every word goes that a 13-word window shares with a smaller doc_id."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    out = window_index.dedup_windows(docs, Scratch(spark, "windows"), stable=True)
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.encode("kept", "UTF-8"), 256).alias("kept_sha256"))


OP9_SQL = f"""
WITH d AS (SELECT doc_id, {_WORDS.format(t="coalesce(text, '')")} AS w FROM documents),
p AS (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM d WHERE len(w) >= 13),
g AS (SELECT doc_id, i, array_to_string(w[i:i + 12], ' ') AS g FROM p),
f AS (SELECT doc_id, i, min(doc_id) OVER (PARTITION BY g) AS first FROM g),
x AS (SELECT DISTINCT doc_id, unnest(range(i, i + 13)) AS j FROM f WHERE first < doc_id),
c AS (SELECT doc_id, list(j) AS gone, count(*) AS n FROM x GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(c.n, 0)::BIGINT AS n_removed,
       sha256(CASE WHEN c.n IS NULL THEN array_to_string(w, ' ')
              ELSE array_to_string(list_transform(list_filter(range(1, len(w) + 1), lambda j: NOT list_contains(c.gone, j)), lambda j: w[j]), ' ') END) AS kept_sha256
FROM d LEFT JOIN c USING (doc_id)
"""


def op2_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of every page."""
    return html_blocks.page_text(_table(spark, sf_dir, "pages"))


def op8_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pattern spans of personal data, and those that the random field adds."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    out = pii_crf.find(docs, pii_crf.train(docs), ["doc_id"])
    return out.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2(F.encode("base", "UTF-8"), 256).alias("base_sha256"), "spans", "n_added", (F.col("n_email") + F.col("n_ip") + F.col("n_card") + F.col("n_phone") + F.col("n_added")).alias("n_spans"))


def op1_class_ngrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Log10 probabilities of all documents under the class model and the unigram base; a tenth is held out."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text").withColumn("held_out", _id_bucket(10) == 0)
    scratch = Scratch(spark, "classes")
    model = class_ngrams.train(docs.where(~F.col("held_out")).select("text"), scratch)
    out = class_ngrams.score(docs, model, scratch, ["doc_id", "held_out"])
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(model.tokens).cast("long").alias("train_tokens"), "base_score", "score")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_class_ngrams": op1_class_ngrams,
    "op2_main_text": op2_main_text,
    "op3_near_duplicates": op3_near_duplicates,
    "op4_mix_sources": op4_mix_sources,
    "op5_contained_benchmark": op5_contained_benchmark,
    "op6_repeated_line_chunks": op6_repeated_line_chunks,
    "op7_language": op7_language,
    "op8_personal_data": op8_personal_data,
    "op9_repeated_windows": op9_repeated_windows,
    "op10_media": op10_media,
}
ORACLE_SQL: dict[str, str] = {"op3_near_duplicates": OP3_SQL, "op9_repeated_windows": OP9_SQL, "op4_mix_sources": OP4_SQL, "op5_contained_benchmark": OP5_SQL, "op6_repeated_line_chunks": OP6_SQL}
