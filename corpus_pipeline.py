"""A corpus pipeline of five stages over ``documents``; each stage's rows are the next one's input.

1. language: the byte network labels every document; those go that have no letter, or in
   which no language has half of the positions' probability (LEAST_SCORE).  Without any
   labelled document there is no network, and all stay.
2. lines: passages of two or more lines that an earlier place has are removed.
3. near_duplicates: one document of each group at 0.8 on five-word shingles stays.  Rows are
   judged by their texts: of two texts under one doc_id one may go alone.
4. decontamination: documents that hold 0.8 of a benchmark item's five-word shingles go.
5. mixing: each document with the words that the mix of all sources plays.

Stages 1 to 4 return the columns of ``documents``.  Rows with a null doc_id have no
identity to compare: they pass stages 3 and 4, unless their text is a benchmark match.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from veiljoin.llm import decontam, lang_gru, line_chunks, mixing, near_dup
from veiljoin.llm.storage import Scratch

#: A document whose best language has a smaller share goes.
LEAST_SCORE = 0.5
COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _columns(docs: DataFrame) -> list[str]:
    return [c for c in COLUMNS if c in docs.columns]


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents without a language: null, empty, without a letter, or of no certain language."""
    docs = docs.select(*_columns(docs))
    net = lang_gru.train(docs)
    if not net.labels:
        return docs
    return lang_gru.identify(docs, net, docs.columns).where((F.col("lang_pred") != lang_gru.UNDETERMINED) & (F.col("score") >= LEAST_SCORE)).select(*docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without repeated passages of lines; documents of which nothing is left go."""
    out = line_chunks.dedup_lines(docs.select(*_columns(docs)), Scratch(spark, "pipeline-lines"))
    out = out.where((F.col("n_removed") == 0) | (F.trim("text_kept") != "")).withColumn("text", F.col("text_kept"))
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*_columns(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document with the least id of each near-duplicate group; drops rows, not ids."""
    docs = docs.select(*_columns(docs))
    scratch = Scratch(spark, "pipeline-near")
    found = near_dup.near_duplicates(docs, scratch, k=5, percent=80)
    drop = scratch.table(found.where(F.col("doc_id").isNotNull() & ~F.col("kept")).select("doc_id", "text_key").distinct(), "drop")
    keyed = docs.withColumn("text_key", F.xxhash64("text"))
    return keyed.join(drop, ["doc_id", "text_key"], "left_anti").select(*docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark item."""
    docs = docs.select(*_columns(docs))
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    hit = Scratch(spark, "pipeline-items").table(decontam.contained_items(docs, items).select("doc_id").distinct(), "hit")
    return docs.join(hit, docs["doc_id"].eqNullSafe(hit["doc_id"]), "left_anti").select(*docs.columns)


def mixing_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document with its size, its source's target and the words that the mix plays."""
    laid, pieces = mixing.mix(docs.select("doc_id", "source", "text"), Scratch(spark, "pipeline-mix"))
    return mixing.taken(laid, pieces).select("doc_id", "source", "size", "source_size", "target", "taken")


STAGES = [("language", language), ("lines", lines), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("mixing", mixing_sources)]

#: The first stage is a trained network, which SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order; each one's result is written and read again."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.table(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
