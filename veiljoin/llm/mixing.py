"""Mixing sources to target weights with a low-discrepancy schedule (DataFrame operators only).

Every source's documents are shuffled by a content hash and laid end to end as one
stream of words, cut into blocks of equal length.  Slot ``i`` of the mix owns the
golden-ratio point ``i*phi mod 1``; the point falls into the interval of one source in
the cumulative weights, and the slot's rank among that source's slots names the block
that it plays.  A source that runs out starts again, as its target allows.

Prefix sums run over (source, hash prefix) groups in two levels, so that a source with
a third of all rows is never in one task.

Defined cases: null text has size 0 and is never taken; null sources form one source
that comes last; equal rows are separate rows; an empty table gives an empty mix.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .storage import Scratch

GRID_BITS = 30
#: Odd integer next to 2**30 divided by the golden ratio.
GOLDEN = 663608941
SPACES = " \t\n\x0b\x0c\r"


def word_count(text: Column) -> Column:
    """Number of maximal runs of bytes other than 0x20 and 0x09-0x0D; null counts 0."""
    bare = F.btrim(F.coalesce(text, F.lit("")), F.lit(SPACES))
    return F.when(bare == "", F.lit(0)).otherwise(F.size(F.split(bare, "[ \t-\r]+"))).cast("long")


def sized(docs: DataFrame) -> DataFrame:
    """One row per document: id, source key (null last), size and shuffle order."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(
        "doc_id",
        "source",
        F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n")).alias("skey"),
        word_count(F.col("text")).alias("size"),
        F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit("|"), text)).alias("okey"),
    )


def source_targets(sizes: DataFrame, weights: tuple[int, ...], share: float, cap: float) -> DataFrame:
    """Targets per source: weight's part of ``share`` times all words, never above ``cap`` times the source.

    The excess of capped sources is reshared by weight until none is above: the sources
    in order of (cap*size/weight) are filled up to one common level.
    """
    by_source = sizes.groupBy("skey").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("skey").startswith("n"), "skey")
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int"))
    s = by_source.withColumn("weight", w).withColumn("most", F.lit(cap) * F.col("source_size"))
    rank = Window.orderBy(F.col("most") / F.col("weight"), "skey")
    everything = Window.partitionBy()
    s = (
        s.withColumn("total", F.sum("source_size").over(everything) * F.lit(share))
        .withColumn("below", F.coalesce(F.sum("most").over(rank.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("open", F.sum("weight").over(rank.rowsBetween(0, Window.unboundedFollowing)))
        # the level if this source is the first that is not filled up; later ones come out lower
        .withColumn("level", (F.col("total") - F.col("below")) / F.col("open"))
    )
    fits = F.when(F.col("level") * F.col("weight") <= F.col("most"), F.col("level"))
    return s.withColumn("cut", F.max(fits).over(everything)).select(
        "skey", "source_size", "weight", F.least(F.col("most"), F.coalesce(F.col("cut") * F.col("weight"), F.col("most"))).alias("target")
    )


def mix(docs: DataFrame, scratch: Scratch, weights: tuple[int, ...] = (3, 1, 2), share: float = 1.5, cap: float = 2.0, block: int = 1024) -> tuple[DataFrame, DataFrame]:
    """The mix: (documents laid out, pieces in slot order).

    documents: doc_id, source, skey, size, source_size, target, leaf, rn, start, okey.
    pieces: slot, skey, leaf, rn, from_word, n_words - the words ``from_word`` to
    ``from_word + n_words`` of document (skey, leaf, rn) are played in ``slot``.
    """
    spark: SparkSession = docs.sparkSession
    rows = scratch.table(sized(docs).withColumns({"leaf": F.substring("okey", 1, 3), "grp": F.substring("okey", 1, 2)}), "sized")
    leaves = rows.groupBy("skey", "grp", "leaf").agg(F.sum("size").alias("words"))
    in_group = Window.partitionBy("skey", "grp").orderBy("leaf").rowsBetween(Window.unboundedPreceding, -1)
    in_source = Window.partitionBy("skey").orderBy("grp").rowsBetween(Window.unboundedPreceding, -1)
    groups = leaves.groupBy("skey", "grp").agg(F.sum("words").alias("words")).select("skey", "grp", F.coalesce(F.sum("words").over(in_source), F.lit(0)).alias("grp_base"))
    full = (F.col("limit") / F.col("source_size")).cast("long")
    sources = source_targets(rows, weights, share, cap).withColumn("limit", F.floor("target").cast("long"))
    sources = sources.withColumn("n_blocks", F.ceil(F.col("source_size") / F.lit(block)).cast("long")).withColumn(
        "slots", F.when(F.col("source_size") > 0, full * F.col("n_blocks") + F.ceil((F.col("limit") - full * F.col("source_size")) / F.lit(block))).otherwise(0).cast("long")
    )
    sources = scratch.table(sources, "sources")
    base = (
        leaves.join(groups, ["skey", "grp"])
        .withColumn("base", F.col("grp_base") + F.coalesce(F.sum("words").over(in_group), F.lit(0)))
        .select("skey", "leaf", "base")
        .join(sources.select("skey", "source_size", "target"), "skey")
    )
    in_leaf = Window.partitionBy("skey", "leaf").orderBy("okey", "doc_id")
    laid = rows.drop("grp").join(base, ["skey", "leaf"])
    laid = laid.withColumns({"rn": F.row_number().over(in_leaf), "start": F.col("base") + F.sum("size").over(in_leaf.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")}).drop("base")
    laid = scratch.table(laid, "laid")
    slots = schedule(spark, sources, block)
    first, last = (F.col("start") / F.lit(block)).cast("long"), ((F.col("start") + F.col("size") - 1) / F.lit(block)).cast("long")
    parts = laid.where(F.col("size") > 0).select("skey", "leaf", "rn", "start", "size", F.explode(F.sequence(first, last)).alias("block"))
    lo = F.greatest("start", F.col("block") * F.lit(block))
    hi = F.least(F.col("start") + F.col("size"), F.col("block") * F.lit(block) + F.col("take"))
    pieces = parts.join(slots, ["skey", "block"]).where(hi > lo).select("slot", "skey", "leaf", "rn", (lo - F.col("start")).alias("from_word"), (hi - lo).alias("n_words"))
    return laid, pieces


def schedule(spark: SparkSession, sources: DataFrame, block: int) -> DataFrame:
    """Slots of the mix: slot, skey, block, take (words played, the block's first ones)."""
    n = sources.agg(F.coalesce(F.sum("slots"), F.lit(0)).alias("n")).first()["n"]
    width = max(1024, int(n**0.5))
    run = Window.orderBy("skey")
    grid = F.lit(1 << GRID_BITS)
    below = F.sum("slots").over(run.rowsBetween(Window.unboundedPreceding, 0))
    edge = lambda c: F.floor(c.cast("double") / F.lit(max(n, 1)) * grid).cast("long")
    cells = 10
    spans = sources.withColumns({"lo": edge(below - F.col("slots")), "hi": edge(below)}).where("hi > lo")
    spans = spans.withColumn("cell", F.explode(F.sequence(F.shiftright("lo", GRID_BITS - cells), F.shiftright(F.col("hi") - 1, GRID_BITS - cells))))
    points = spark.range(n).select(F.col("id").alias("slot"), F.pmod(F.pmod("id", grid) * F.lit(GOLDEN), grid).alias("u"))
    points = points.withColumn("cell", F.shiftright("u", GRID_BITS - cells))
    hit = points.join(spans, "cell").where("u >= lo and u < hi").select("slot", "skey", (F.col("slot") / F.lit(width)).cast("long").alias("part"))
    counts = hit.groupBy("skey", "part").agg(F.count("*").alias("n"))
    prior = Window.partitionBy("skey").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.withColumn("prior", F.coalesce(F.sum("n").over(prior), F.lit(0)))
    rank = F.row_number().over(Window.partitionBy("skey", "part").orderBy("slot")) - 1
    ranked = hit.join(counts.drop("n"), ["skey", "part"]).select("slot", "skey", (F.col("prior") + rank).alias("k"))
    # sources whose points fell short of their need by the sequence's discrepancy play their rest at the end
    got = counts.groupBy("skey").agg(F.sum("n").alias("got"))
    short = sources.join(got, "skey", "left").withColumn("got", F.coalesce("got", F.lit(0))).where("slots > got")
    rest = short.select(F.lit(n).alias("slot"), "skey", F.explode(F.sequence("got", F.col("slots") - 1)).alias("k"))
    s = ranked.unionByName(rest).join(sources.select("skey", "source_size", "n_blocks", "slots", "limit"), "skey").where("k < slots")
    epoch = (F.col("k") / F.col("n_blocks")).cast("long")
    s = s.withColumns({"epoch": epoch, "block": F.col("k") - epoch * F.col("n_blocks")})
    played = F.col("epoch") * F.col("source_size") + F.col("block") * F.lit(block)
    take = F.least(F.lit(block), F.col("source_size") - F.col("block") * F.lit(block), F.col("limit") - played)
    return s.withColumn("take", take).where("take > 0").select("slot", "skey", "block", "take")


def taken(laid: DataFrame, pieces: DataFrame) -> DataFrame:
    """Per document: how many of its words the mix plays, repeats counted."""
    got = pieces.groupBy("skey", "leaf", "rn").agg(F.sum("n_words").alias("taken"))
    return laid.join(got, ["skey", "leaf", "rn"], "left").withColumn("taken", F.coalesce("taken", F.lit(0)).cast("long"))
