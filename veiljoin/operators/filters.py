"""Semi-join filters of short codes: code lists and bit fields, single and multi-rule."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A filter is broadcast only if its largest possible size is within this many bytes.
BROADCAST_BYTES = 64 << 20


def bounded(flt: DataFrame, n: float, repr_: str = "list") -> DataFrame:
    """Marks a filter for broadcast if ``n`` code values bound it; else the join shuffles on its key."""
    size = n / 8 if repr_ == "bitmap" else n * 8
    return F.broadcast(flt) if size <= BROADCAST_BYTES else flt


def build_list(codes: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Distinct codes (per ``by`` columns)."""
    return codes.where("code is not null").select(*by, "code").distinct()


def build_bitmap(codes: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Bit field as rows (bucket, bits).

    Codes are stored one up: the bitmap functions put value 0 in a bucket of its own.
    """
    c = F.col("code") + 1
    return codes.where("code is not null").groupBy(*by, F.bitmap_bucket_number(c).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(c)).alias("bits"))


def bit_is_set(bits: Column, position: Column) -> Column:
    byte = F.conv(F.hex(F.substring(bits, (F.floor(position / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    return F.getbit(byte, (position % 8).cast("int")) == 1


def probe_list(site: DataFrame, flt: DataFrame, n: float, by: tuple[str, ...] = ()) -> DataFrame:
    """Site rows whose ``code`` is listed; null codes never match."""
    return site.join(bounded(flt, n), [*by, "code"], "left_semi")


def probe_bitmap(site: DataFrame, flt: DataFrame, n: float, by: tuple[str, ...] = ()) -> DataFrame:
    """Site rows whose code's bit is set."""
    c = F.col("code") + 1
    rows = site.withColumns({"_vj_bucket": F.bitmap_bucket_number(c), "_vj_pos": F.bitmap_bit_position(c)})
    held = flt.withColumnsRenamed({"bucket": "_vj_bucket", "bits": "_vj_bits"})
    return rows.join(bounded(held, n, "bitmap"), [*by, "_vj_bucket"]).where(bit_is_set(F.col("_vj_bits"), F.col("_vj_pos"))).drop("_vj_bucket", "_vj_pos", "_vj_bits")


def merge(a: DataFrame, b: DataFrame, how: str = "or") -> DataFrame:
    """Union or intersection of two bit fields."""
    both = a.select("bucket", "bits").unionByName(b.select("bucket", "bits"))
    if how == "or":
        return both.groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits"))
    # a bucket that only one field has is empty in the intersection
    return both.groupBy("bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("k")).where("k = 2").drop("k")


def fold(codes: DataFrame, wide: int, narrow: int) -> DataFrame:
    """A narrower list from a wider one: leading bits nest."""
    return codes.select(F.shiftrightunsigned("code", wide - narrow).alias("code")).distinct()


def stats(flt: DataFrame, n: float) -> DataFrame:
    """One row: n, used, share, bytes as list and as bit field."""
    used = F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0))
    return flt.agg(used.alias("used")).select(F.lit(float(n)).alias("n"), "used", (F.col("used") / F.lit(float(n))).alias("share"), (F.col("used") * F.ceil(F.log2(F.lit(float(n)))) / 8).alias("bytes_list"), F.lit(n / 8.0).alias("bytes_bitmap"))


def build_multi(rule_codes: DataFrame, mode: str) -> DataFrame:
    """``shared``: one list of all rules' codes; ``per_rule``: a list per rule."""
    return build_list(rule_codes, () if mode == "shared" else ("rule_id",))


def probe_multi(site: DataFrame, flt: DataFrame, n: float, mode: str, person: str, at_least: int = 1) -> DataFrame:
    """People at least ``at_least`` of whose rule codes are in the filter."""
    hit = probe_list(site, flt, n, () if mode == "shared" else ("rule_id",))
    return hit.groupBy(person).agg(F.count_distinct("rule_id").alias("hits")).where(F.col("hits") >= at_least)


def dilute(cases: DataFrame, controls: DataFrame) -> DataFrame:
    """Cases and controls in one filter: a match then says at most one half."""
    return cases.select("code").unionByName(controls.select("code")).distinct()
