"""Streams, and the user-defined function surface beside the built-in forms."""

from __future__ import annotations

import hashlib
import hmac
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.keyedhash import PREFIX_BITS, TEST_KEY, message
from ..operators import filters
from ..plans import studies
from ..sources import identity
from ..sources.tables import load
from ..streaming import events
from . import query
from .methods import _CC, _CODES, _members

_BITS = 9


@query("SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY event_type")
def src_streaming_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = events.source(spark, sf_dir).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return events.run(s, "complete").select("event_type", "n", F.round("total", 4).alias("total"))


@query("SELECT event_id FROM events WHERE event_type = 'error' AND value > 100")
def sink_memory_foreachbatch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events.run(events.source(spark, sf_dir).where("event_type = 'error' and value > 100").select("event_id"))


@query(f"SELECT event_id FROM events WHERE user_id IN (SELECT c_custkey FROM ({_CODES}) WHERE (p >> {PREFIX_BITS - _BITS}) IN (SELECT p >> {PREFIX_BITS - _BITS} FROM ({_CODES}) WHERE c_custkey % 100 = 0))")
def stream_probe(spark: SparkSession, sf_dir: str) -> DataFrame:
    flt = filters.build_list(_members(spark, sf_dir).where("c_custkey % 100 = 0"))
    return events.run(events.probe(events.source(spark, sf_dir), flt, TEST_KEY, _BITS))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events.run(events.windows(events.source(spark, sf_dir)), "complete")


@query("SELECT strftime(s, '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR * i FOR i IN range(4)]) AS s FROM events) GROUP BY ALL")
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events.run(events.windows(events.source(spark, sf_dir), "1 day", "6 hours"), "complete")


@query("SELECT user_id, count(*) FILTER (WHERE gap) AS sessions FROM (SELECT user_id, coalesce(ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR, true) AS gap FROM events) GROUP BY user_id")
def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events.run(events.sessions(events.source(spark, sf_dir)), "complete").groupBy("user_id").agg(F.count("*").alias("sessions"))


@query()
def stream_late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts of closed days without the rows that came behind the watermark."""
    return events.run(events.late_counts(events.source(spark, sf_dir, late=True))).agg(F.count("*").alias("days"), F.sum("n").alias("counted"))


@query("SELECT event_id FROM events")
def stream_replicas(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events.run(events.replicas_once(events.source(spark, sf_dir)))


@query("SELECT user_id FROM events GROUP BY user_id HAVING max(ts) FILTER (WHERE event_type = 'purchase' AND value > 100) > min(ts) FILTER (WHERE event_type = 'error' AND value > 150)")
def stream_stateful_cohort(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events.run(events.exposure_then_outcome(events.source(spark, sf_dir)))


@query("SELECT a.event_id AS exposure, b.event_id AS outcome FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 7 DAY WHERE a.event_type = 'error' AND a.value > 100 AND b.event_type = 'purchase' AND b.value > 100")
def stream_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events.run(events.interval_join(events.source(spark, sf_dir), events.source(spark, sf_dir)))


@query(f"SELECT count(DISTINCT p >> {PREFIX_BITS - _BITS}) AS used FROM ({_CODES}) WHERE c_custkey IN (SELECT user_id FROM events)")
def stream_filter_upkeep(spark: SparkSession, sf_dir: str) -> DataFrame:
    flt = events.keep_filter(events.source(spark, sf_dir), TEST_KEY, _BITS)
    return filters.stats(flt, 1 << _BITS).select("used")


# user-defined functions: the same results as the built-in forms, never the default path ----


@query(f"SELECT c_custkey, hex AS code FROM ({_CODES})")
def udf_scalar_pandas(spark: SparkSession, sf_dir: str) -> DataFrame:
    secret = TEST_KEY._secret

    @F.pandas_udf("string")
    def code(text: pd.Series) -> pd.Series:
        return text.map(lambda t: hmac.new(secret, t.encode(), hashlib.sha256).hexdigest())

    return load(spark, sf_dir, "customer").select("c_custkey", code(message(F.lit("person"), F.col("c_custkey"))).alias("code"))


_STRATA = f"SELECT nation, segment, count(*) FILTER (WHERE is_case AND is_exposed) AS a, count(*) FILTER (WHERE is_case AND NOT is_exposed) AS b, count(*) FILTER (WHERE NOT is_case AND is_exposed) AS c, count(*) FILTER (WHERE NOT is_case AND NOT is_exposed) AS d FROM {_CC} GROUP BY nation, segment"


@query(f"SELECT segment, round(sum(a * d / (a + b + c + d)) / nullif(sum(b * c / (a + b + c + d)), 0), 6) AS pooled FROM ({_STRATA}) GROUP BY segment")
def udaf_grouped_pandas(spark: SparkSession, sf_dir: str) -> DataFrame:
    @F.pandas_udf("double")
    def pooled(a: pd.Series, b: pd.Series, c: pd.Series, d: pd.Series) -> float:
        n = a + b + c + d
        return float((a * d / n).sum() / (b * c / n).sum()) if (b * c).sum() else None

    cells = studies.two_by_two(studies.case_control(spark, sf_dir), ["nation", "segment"])
    return cells.groupBy("segment").agg(F.round(pooled("a", "b", "c", "d"), 6).alias("pooled"))


_MESSAGES = " UNION ALL ".join(f"SELECT truth_id, {r.rule_id} AS rule_id, {identity.rule_message_sql(r)} AS token FROM ({identity.clean_sql()})" for r in identity.RULES_OR4)


@query(f"SELECT truth_id, rule_id, token FROM ({_MESSAGES}) WHERE token IS NOT NULL")
def udtf_rule_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    @F.udtf(returnType="rule_id int, token string")
    class RuleTokens:
        def eval(self, tokens: list):
            for i, t in enumerate(tokens, 1):
                if t is not None:
                    yield i, t

    spark.udtf.register("vj_rule_tokens", RuleTokens)
    p = identity.clean(load(spark, sf_dir, "customer")).select("truth_id", F.array(*[identity.rule_message(r) for r in identity.RULES_OR4]).alias("tokens"))
    p.createOrReplaceTempView("_vj_tokens")
    return spark.sql("SELECT truth_id, rule_id, token FROM _vj_tokens, LATERAL vj_rule_tokens(tokens)")


@query("SELECT count(*) AS n_rows, sum(length(c_name))::BIGINT AS chars FROM customer")
def map_in_arrow_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    def sizes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_pydict({"n": [b.num_rows], "chars": [sum(len(x or "") for x in b.column(0).to_pylist())]})

    s = load(spark, sf_dir, "customer").select("c_name").mapInArrow(sizes, "n bigint, chars bigint")
    return s.agg(F.sum("n").alias("n_rows"), F.sum("chars").alias("chars"))
