"""Line de-duplication by content-defined chunks of lines (DataFrame operators only).

A text is split at line feeds.  A rolling hash over the hashes of three lines ends a
chunk where it is divisible by ``divisor``, so that chunk bounds depend on nearby lines
alone and survive lines inserted elsewhere.  A chunk of two or more lines that occurs
more than once in the corpus stays where it comes first, in order of (doc_id, md5 of the
text, position), and is removed elsewhere; equality is decided on the bytes of the chunk.

One phase of such bounds misses most passages shorter than about twice 1 / divisor lines.
Without a divisor the bounds of all phases are taken: where a chunk starts before a line and
ends after a line by those lines' hashes alone, enough phases make a chunk of each two
neighbouring lines, so these pairs are the chunks.  Every passage of two or more lines is then
found, whatever surrounds it, and a line is removed only where an equal one comes before.
A pair that overlaps its own first occurrence stays.

Defined cases: null or empty text has no lines; a null doc_id comes before all others;
rows equal in doc_id and text are one document stated twice and get the same result; an
empty table gives an empty result; other columns are carried along untouched.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import Scratch

KEY = ["doc_id", "text_md5"]


def chunked(docs: DataFrame, divisor: int = 4) -> DataFrame:
    """doc_id, text_md5, lines, chunks: array of the chunks' texts (null text: none)."""
    body = docs.where(F.length("text") > 0).select("doc_id", "text", F.md5("text").alias("text_md5"), F.split("text", "\n").alias("lines"))
    body = body.withColumn("h", F.transform("lines", lambda x: F.conv(F.substring(F.md5(x), 1, 8), 16, 10).cast("long")))
    back = lambda i, j: F.when(i >= j, F.col("h")[i - F.lit(j)]).otherwise(F.lit(0))
    cut = lambda i: (i == F.size("h") - 1) | (F.pmod(F.col("h")[i] + F.lit(31) * back(i, 1) + F.lit(961) * back(i, 2), F.lit(divisor)) == 0)
    body = body.withColumn("ends", F.filter(F.sequence(F.lit(0), F.size("h") - 1), cut)).drop("h")
    start = lambda j: F.when(j > 0, F.col("ends")[j - 1] + 1).otherwise(F.lit(0))
    spans = F.transform(F.sequence(F.lit(0), F.size("ends") - 1), lambda j: F.struct(start(j).alias("at"), (F.col("ends")[j] - start(j) + 1).alias("n")))
    return body.withColumn("spans", spans).drop("ends")


def neighbours(docs: DataFrame) -> DataFrame:
    """One row per two neighbouring lines: doc_id, text_md5, idx, n, hash."""
    body = docs.where(F.length("text") > 0).select("doc_id", F.md5("text").alias("text_md5"), F.split("text", "\n").alias("lines")).where(F.size("lines") > 1)
    pair = lambda i: F.concat_ws("\n", F.col("lines")[i], F.col("lines")[i + 1])
    one = body.select(*KEY, F.posexplode(F.transform(F.sequence(F.lit(0), F.size("lines") - 2), pair)).alias("idx", "chunk"))
    return one.select(*KEY, "idx", F.lit(2).alias("n"), F.xxhash64("chunk").alias("hash"))


def occurrences(docs: DataFrame, divisor: int | None) -> DataFrame:
    """One row per chunk of two or more lines: doc_id, text_md5, idx, n, hash."""
    if divisor is None:
        return neighbours(docs)
    one = chunked(docs, divisor).select(*KEY, F.size("lines").alias("n_lines"), F.posexplode(F.filter(F.transform("spans", lambda s: F.struct(s["at"].alias("at"), s["n"].alias("n"), F.array_join(F.slice(F.col("lines"), s["at"] + 1, s["n"]), "\n").alias("chunk"))), lambda s: s["n"] > 1)).alias("pos", "s"))
    return one.select(*KEY, F.col("s.at").alias("idx"), F.col("s.n").alias("n"), F.xxhash64("s.chunk").alias("hash"))


def repeating(docs: DataFrame, scratch: Scratch, divisor: int | None = None) -> DataFrame:
    """The chunks whose hash occurs more than once, with their bytes: doc_id, text_md5, idx, n, hash, chunk."""
    found = occurrences(docs, divisor)
    common = scratch.table(found.groupBy("hash").agg(F.count("*").alias("c")).where("c > 1").select("hash"), "common")
    # hashes and places alone are sent to be matched; then each text is sent once and gives the bytes of what repeats
    at = found.join(common, "hash", "left_semi").groupBy(*KEY).agg(F.collect_set(F.struct("idx", "n", "hash")).alias("at"))
    at = at.select(F.col("doc_id").alias("_id"), F.col("text_md5").alias("_md5"), "at").hint("merge")
    body = docs.where(F.length("text") > 0).select("doc_id", "text", F.md5("text").alias("text_md5"))
    body = body.join(at, body["doc_id"].eqNullSafe(at["_id"]) & (body["text_md5"] == at["_md5"]))
    cut = lambda x: F.transform("at", lambda p: F.struct(p["idx"].alias("idx"), p["n"].alias("n"), p["hash"].alias("hash"), F.array_join(F.slice(x, p["idx"] + 1, p["n"]), "\n").alias("chunk")))
    one = body.select(*KEY, F.explode(F.flatten(F.transform(F.array(F.split("text", "\n")), cut))).alias("s"))  # the text is split once
    again = scratch.table(one.select(*KEY, "s.idx", "s.n", "s.hash", "s.chunk"), "again")
    scratch.drop("common")
    return again


def repeated_chunks(docs: DataFrame, scratch: Scratch, divisor: int | None = None) -> DataFrame:
    """Chunks to remove: doc_id, text_md5, cut - array of (first line, number of lines)."""
    again = repeating(docs, scratch, divisor)
    first = again.groupBy("hash", "chunk").agg(F.min(F.struct(*KEY, "idx")).alias("first"), F.count("*").alias("c")).where("c > 1").drop("c")
    first = scratch.table(first, "first")  # so that both sides of the join are plain exchanges, which are split where a chunk is hot
    own = F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("text_md5") == F.col("first.text_md5")) & (F.col("idx") - F.col("first.idx") < F.col("n"))
    later = again.join(first, ["hash", "chunk"]).where(~own)
    cuts = scratch.table(later.groupBy(*KEY).agg(F.sort_array(F.collect_set(F.struct("idx", "n"))).alias("cut")), "cuts")
    scratch.drop("again"), scratch.drop("first")
    return cuts


def dedup_lines(docs: DataFrame, scratch: Scratch, divisor: int | None = None) -> DataFrame:
    """``docs`` with text_kept (text without repeated chunks), n_lines and n_removed."""
    cuts = repeated_chunks(docs, scratch, divisor).select(F.col("doc_id").alias("_id"), F.col("text_md5").alias("_md5"), F.col("cut").alias("_cut")).hint("merge")
    d = docs.withColumn("_key", F.md5("text"))
    d = d.join(cuts, d["doc_id"].eqNullSafe(cuts["_id"]) & (d["_key"] == cuts["_md5"]), "left").drop("_id", "_md5", "_key")
    lines = F.split("text", "\n")
    kept = F.filter(lines, lambda x, i: ~F.exists("_cut", lambda c: (i >= c["idx"]) & (i < c["idx"] + c["n"])))
    removed = F.when(F.col("_cut").isNotNull(), F.size(lines) - F.size(kept))
    return d.withColumns(
        {
            "text_kept": F.when(F.col("_cut").isNull(), F.col("text")).otherwise(F.array_join(kept, "\n")),
            "n_lines": F.when(F.length("text") > 0, F.size(lines)).otherwise(0).cast("long"),
            "n_removed": F.coalesce(removed, F.lit(0)).cast("long"),
        }
    ).drop("_cut")
