"""Events scattered over autonomous sites, with replicas; site policies."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .identity import h, h_sql


def scatter(df: DataFrame, key: str, sites: int, replica_percent: int = 15) -> DataFrame:
    """Each row at a site drawn by hash; some rows also at the next one."""
    k = F.col(key)
    first = (h("site", k) % sites).cast("int")
    both = F.when(h("rep", k) % 100 < replica_percent, F.array(first, (first + 1) % sites)).otherwise(F.array(first))
    return df.withColumn("site_id", F.explode(both))


def scatter_sql(table: str, key: str, sites: int, replica_percent: int = 15) -> str:
    first = f"({h_sql('site', key)} % {sites})"
    return f"SELECT *, unnest(CASE WHEN {h_sql('rep', key)} % 100 < {replica_percent} THEN [{first}, ({first} + 1) % {sites}] ELSE [{first}] END)::INT AS site_id FROM {table}"


#: site_id, trust, target likelihood ratio, whether a filter may be sent
POLICY_ROWS = [(s, t, lam, ok) for s, (t, lam, ok) in enumerate([("trusted", 10.0, True), ("trusted", 10.0, True), ("normal", 3.0, True), ("normal", 3.0, True), ("normal", 3.0, True), ("weak", 1.5, True), ("weak", 1.5, True), ("none", 1.0, False)])]


def policy(spark: SparkSession) -> DataFrame:
    """One row per site; of fixed size, so it may be broadcast."""
    return spark.createDataFrame(POLICY_ROWS, "site_id int, trust string, target_lam double, filter_allowed boolean")
