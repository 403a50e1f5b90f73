"""What the shortened, keyed filters are compared with."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keyedhash import PREFIX_BITS, plain_hash, prefix
from . import filters


def clear_exchange(site: DataFrame, cohort: DataFrame, on: str) -> DataFrame:
    """Semi-join on clear identifiers."""
    return site.join(cohort.select(on).distinct(), on, "left_semi")


def unkeyed_exchange(site: DataFrame, cohort: DataFrame, text: Column) -> DataFrame:
    """Semi-join on unkeyed hashes."""
    c = cohort.select(plain_hash(text).alias("_h")).distinct()
    return site.withColumn("_h", plain_hash(text)).join(c, "_h", "left_semi").drop("_h")


def full_width(site: DataFrame, cohort: DataFrame) -> DataFrame:
    """Semi-join on unclipped codes (column token): no outsider returns, the ratio is unbounded."""
    return site.join(cohort.select("token").distinct(), "token", "left_semi")


def select_all(site: DataFrame, predicate: Column) -> DataFrame:
    """No filter: everything that matches the predicate is sent."""
    return site.where(predicate)


def centralised(rows: DataFrame, cohort: DataFrame, on: str) -> DataFrame:
    """All rows in one place, joined plainly."""
    return rows.join(cohort, on)


def bloom_positions(code: Column, n: int, h: int) -> Column:
    """h positions in 0..n-1 of one code by double hashing on its 60-bit prefix and its tail."""
    a = prefix(code)
    b = F.conv(F.substring(F.hex(code), -15, 15), 16, 10).cast("long").bitwiseOR(F.lit(1))
    m = (1 << (PREFIX_BITS - 10)) - 1
    return F.array(*[F.pmod(a.bitwiseAND(F.lit(m)) + F.lit(i) * b.bitwiseAND(F.lit(m)), F.lit(n)) for i in range(h)])


def bloom(codes: DataFrame, n: int, h: int) -> DataFrame:
    """Classical multi-hash filter as a bit field (column token)."""
    return filters.build_bitmap(codes.select(F.explode(bloom_positions(F.col("token"), n, h)).alias("code")))


def bloom_probe(site: DataFrame, flt: DataFrame, n: int, h: int, person: str) -> DataFrame:
    """People all of whose h positions are set."""
    rows = site.select(person, F.posexplode(bloom_positions(F.col("token"), n, h)).alias("i", "code"))
    hit = filters.probe_bitmap(rows, flt, n)
    return hit.groupBy(person).agg(F.count("*").alias("k")).where(F.col("k") == h).select(person)


def tuple_list(rule_codes: DataFrame, person: str) -> DataFrame:
    """One tuple of all a person's codes: shows which codes belong together."""
    return rule_codes.groupBy(person).agg(F.sort_array(F.collect_set(F.struct("rule_id", "code"))).alias("codes"))
