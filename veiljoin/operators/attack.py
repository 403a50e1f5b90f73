"""Intruders, to measure privacy on synthetic people."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import sizing
from . import filters


def membership(flt: DataFrame, known: DataFrame, n: float) -> DataFrame:
    """Share of known people, members and others, whose code is in the filter, and the measured ratio.

    ``known``: person, is_member, code.
    """
    hit = known.join(filters.bounded(flt.withColumn("_hit", F.lit(1)), n), "code", "left")
    share = lambda member: F.avg(F.when(F.col("is_member") == member, F.coalesce("_hit", F.lit(0))))
    return hit.agg(F.count_if("is_member").alias("members"), F.count_if(~F.col("is_member")).alias("others"), F.round(share(True), 6).alias("member_share"), F.round(share(False), 6).alias("other_share")).withColumn("lam", F.round(F.col("member_share") / F.col("other_share"), 6))


def require_l(flt: DataFrame, known: DataFrame, n: float, mode: str = "shared") -> DataFrame:
    """Per demanded number of codes l: share of outsiders that have at least l codes in the filter.

    ``known``: person, rule_id, code of outsiders.
    """
    by = [] if mode == "shared" else ["rule_id"]
    hit = known.join(filters.bounded(flt.withColumn("_hit", F.lit(1)), n), [*by, "code"], "left")
    per = hit.groupBy("person").agg(F.count("_hit").alias("hits"), F.count("*").alias("codes"))
    most = per.agg(F.max("codes").alias("k"))
    levels = most.select(F.explode(F.sequence(F.lit(1), F.col("k").cast("int"))).alias("l"))
    return per.join(F.broadcast(levels), F.lit(True)).groupBy("l").agg(F.count("*").alias("outsiders"), F.round(F.avg((F.col("hits") >= F.col("l")).cast("double")), 6).alias("share"))


def posterior_curve(priors: list[float], lams: list[float]) -> list[tuple[float, float, float]]:
    """(prior, lam, posterior): the same ratio adds little to a high prior."""
    return [(p, x, sizing.posterior(p, 1.0, 1 / x)) for p in priors for x in lams]


def dictionary(hashes: DataFrame, population: DataFrame) -> DataFrame:
    """Share of hashed people that a dictionary over the population re-identifies (columns: code)."""
    hit = hashes.join(population.select("code", F.lit(1).alias("_hit")).distinct(), "code", "left")
    return hit.agg(F.count("*").alias("hashed"), F.count("_hit").alias("identified"), F.round(F.count("_hit") / F.count("*"), 6).alias("share"))


def link_queries(a: DataFrame, b: DataFrame) -> DataFrame:
    """Share of one query's codes that occur in another's: 0 under fresh keys."""
    return dictionary(a, b)


def intersect_rounds(rounds: list[DataFrame], known: DataFrame) -> DataFrame:
    """Share of known outsiders left after each further filter of one query (columns: person, then c1..cr)."""
    out, left = None, known
    for i, flt in enumerate(rounds, 1):
        left = left.join(flt.select(F.col("code").alias(f"c{i}")), f"c{i}", "left_semi")
        one = left.agg(F.lit(i).alias("round"), F.count("*").alias("left"))
        out = one if out is None else out.unionByName(one)
    return out


def tuple_association(members: DataFrame, outsiders: DataFrame) -> DataFrame:
    """Outsiders whose whole tuple of codes is listed (columns: codes array)."""
    listed = members.select("codes").distinct()
    return outsiders.join(listed, "codes", "left_semi").agg(F.count("*").alias("listed"))


def fs_threshold_sweep(scored: DataFrame, thresholds: list[float]) -> DataFrame:
    """Per acceptance threshold: sensitivity, outsiders' share and their ratio (columns: is_match, weight, and pairs, the number of pairs that a row stands for)."""
    grid = scored.select("is_match", "pairs", F.explode(F.array(*[F.struct(F.lit(t).alias("t"), (F.col("weight") >= t).alias("ok")) for t in thresholds])).alias("x"))
    share = lambda m: F.sum(F.when(F.col("is_match") == m, F.col("x.ok").cast("long") * F.col("pairs"))) / F.sum(F.when(F.col("is_match") == m, F.col("pairs")))
    out = grid.groupBy(F.col("x.t").alias("threshold")).agg(F.round(share(True), 6).alias("sensitivity"), F.round(share(False), 6).alias("other_share"))
    return out.withColumn("ratio", F.round(F.col("sensitivity") / F.nullif("other_share", F.lit(0.0)), 6))
