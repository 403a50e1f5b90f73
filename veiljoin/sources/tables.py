"""Explicit schemas and loaders of the given tables, and the event relation over them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS: dict[str, str] = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}

#: person, event class, event time, and the value by kind
EVENT_COLUMNS = ("person", "event_class", "event_time", "value_num", "value_txt")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table by its fixed schema: never inferred, so that a changed file fails at once."""
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def validate(df: DataFrame, name: str) -> DataFrame:
    """Raises unless ``df`` has the columns and types that ``name`` must have."""
    want = [tuple(x.strip().split(" ", 1)) for x in SCHEMAS[name].split(",")]
    have = [(n, "double" if t == "double" else t) for n, t in df.dtypes]
    if have != [(n, t) for n, t in want]:
        raise ValueError(f"{name}: {have} is not {want}")
    return df


def event_relation(spark: SparkSession, sf_dir: str, which: str = "events") -> DataFrame:
    """The single relation (person, class, time, value) over one of three carriers."""
    if which == "events":
        e = load(spark, sf_dir, "events")
        return e.select(F.col("user_id").alias("person"), F.col("event_type").alias("event_class"), F.col("ts").alias("event_time"), F.col("value").alias("value_num"), F.col("props").alias("value_txt"))
    if which == "orders":
        o = load(spark, sf_dir, "orders")
        return o.select(F.col("o_custkey").alias("person"), F.col("o_orderpriority").alias("event_class"), F.col("o_orderdate").alias("event_time"), F.col("o_totalprice").alias("value_num"), F.lit(None).cast("string").alias("value_txt"))
    if which != "lines":
        raise ValueError(which)
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag", "l_shipdate", "l_quantity")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    parts = load(spark, sf_dir, "part").select("p_partkey", "p_type")
    j = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).join(parts, lines["l_partkey"] == parts["p_partkey"])
    return j.select(F.col("o_custkey").alias("person"), F.concat("l_returnflag", "p_type").alias("event_class"), F.col("l_shipdate").alias("event_time"), F.col("l_quantity").alias("value_num"), F.lit(None).cast("string").alias("value_txt"))
