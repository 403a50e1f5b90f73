"""Sources, sinks, projections, filters, joins, aggregates, windows, sorts and sets."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.keyedhash import TEST_KEY, hmac_code, message, prefix
from ..sources import identity, sites
from ..sources.scratch import scratch_dir
from ..sources.tables import SCHEMAS, event_relation, load
from . import query


def _day(c: str):
    return F.date_format(c, "yyyy-MM-dd")


@query(" UNION ALL ".join(f"SELECT '{t}' AS table_name, count(*) AS n_rows FROM {t}" for t in SCHEMAS))
def src_parquet_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for t in SCHEMAS:
        one = load(spark, sf_dir, t).agg(F.count("*").alias("n_rows")).select(F.lit(t).alias("table_name"), "n_rows")
        out = one if out is None else out.unionByName(one)
    return out


@query("""
WITH r AS (
  SELECT 'events' AS carrier, user_id AS person, event_type AS event_class, value AS v FROM events
  UNION ALL SELECT 'orders', o_custkey, o_orderpriority, o_totalprice FROM orders
  UNION ALL SELECT 'lines', o_custkey, l_returnflag || p_type, l_quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey)
SELECT carrier, event_class, count(*) AS n, count(DISTINCT person) AS persons, round(sum(v), 2) AS total FROM r GROUP BY ALL""")
def src_event_relation(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for which in ("events", "orders", "lines"):
        one = event_relation(spark, sf_dir, which).withColumn("carrier", F.lit(which))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("carrier", "event_class").agg(F.count("*").alias("n"), F.count_distinct("person").alias("persons"), F.round(F.sum("value_num"), 2).alias("total"))


@query("SELECT n_nationkey, n_name, n_regionkey, event_n FROM nation CROSS JOIN (SELECT count(*) AS event_n FROM events)")
def src_csv_json_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = scratch_dir(spark, "text")
    load(spark, sf_dir, "nation").write.option("header", True).csv(f"{d}/nation")
    load(spark, sf_dir, "events").select("event_id", "event_type").write.json(f"{d}/events")
    n = spark.read.schema(SCHEMAS["nation"]).option("header", True).csv(f"{d}/nation")
    e = spark.read.schema("event_id bigint, event_type string").json(f"{d}/events").agg(F.count("*").alias("event_n"))
    return n.crossJoin(F.broadcast(e))


@query("SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY event_type")
def src_orc_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = scratch_dir(spark, "orc")
    load(spark, sf_dir, "events").select("event_id", "event_type", "value").write.orc(d)
    return spark.read.schema("event_id bigint, event_type string, value double").orc(d).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


@query(f"SELECT event_type, count(*) AS n FROM ({sites.scatter_sql('events', 'event_id', 8)}) WHERE site_id = 3 GROUP BY event_type")
def sink_partitioned_by_site(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = scratch_dir(spark, "sites")
    sites.scatter(load(spark, sf_dir, "events").select("event_id", "event_type"), "event_id", 8).repartition("site_id").write.partitionBy("site_id").parquet(d)
    return spark.read.schema("event_id bigint, event_type string, site_id int").parquet(d).where("site_id = 3").groupBy("event_type").agg(F.count("*").alias("n"))


@query(f"SELECT substr({identity.hmac_sql(identity.message_sql(chr(39) + 'person' + chr(39), 'c_custkey'), TEST_KEY)}, 1, 1) AS head, count(*) AS n FROM customer GROUP BY 1")
def sink_sorted_bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    name = f"veiljoin_tokens_{uuid.uuid4().hex}"
    codes = load(spark, sf_dir, "customer").select(hmac_code(message(F.lit("person"), F.col("c_custkey")), TEST_KEY).alias("token"))
    codes = codes.withColumn("prefix60", prefix(F.col("token")))
    codes.write.bucketBy(8, "prefix60").sortBy("prefix60").option("path", scratch_dir(spark, "bucketed")).saveAsTable(name)
    return spark.table(name).groupBy(F.lower(F.substring(F.hex("token"), 1, 1)).alias("head")).agg(F.count("*").alias("n"))


@query(f"SELECT site_id, count(*) AS n, count(DISTINCT user_id) AS persons FROM ({sites.scatter_sql('events', 'event_id', 8, 0)}) GROUP BY site_id")
def scatter_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sites.scatter(load(spark, sf_dir, "events").select("event_id", "user_id"), "event_id", 8, 0).groupBy("site_id").agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("persons"))


@query(f"SELECT site_id, count(*) AS n, count(DISTINCT o_custkey) AS persons FROM ({sites.scatter_sql('orders', 'o_orderkey', 16)}) GROUP BY site_id")
def scatter_replicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sites.scatter(load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", 16).groupBy("site_id").agg(F.count("*").alias("n"), F.count_distinct("o_custkey").alias("persons"))


@query(f"SELECT truth_id, first_name, last_name, gender, strftime(birth_date, '%Y-%m-%d') AS birth_date, number FROM ({identity.clean_sql()})")
def prj_identity_vector(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = identity.clean(load(spark, sf_dir, "customer"))
    nested = p.select("truth_id", F.struct(*identity.FIELDS).alias("person"))
    return nested.select("truth_id", "person.first_name", "person.last_name", "person.gender", F.date_format("person.birth_date", "yyyy-MM-dd").alias("birth_date"), "person.number")


@query("SELECT event_id, user_id, round(value, 4) AS value FROM events WHERE event_type = 'error' AND value > 150")
def flt_event_class_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").where((F.col("event_type") == "error") & (F.col("value") > 150)).select("event_id", "user_id", F.round("value", 4).alias("value"))


@query("SELECT event_type, count(*) AS n FROM events WHERE (props::JSON ->> 'k')::INT >= 50 GROUP BY event_type")
def flt_variant_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = F.variant_get(F.parse_json("props"), "$.k", "int")
    return load(spark, sf_dir, "events").where(v >= 50).groupBy("event_type").agg(F.count("*").alias("n"))


@query(f"SELECT number IS NULL AS missing, count(*) AS people FROM ({identity.clean_sql()}) GROUP BY 1")
def flt_null_rule(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identity.clean(load(spark, sf_dir, "customer")).groupBy(F.col("number").isNull().alias("missing")).agg(F.count("*").alias("people"))


@query("SELECT p_partkey, p_size FROM part WHERE p_size BETWEEN 10 AND 20 AND p_type LIKE 'PROMO%' AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#13', 'Brand#21', 'Brand#22') AND regexp_matches(p_name, '[aeiou]')")
def flt_in_like_between(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = load(spark, sf_dir, "part")
    return p.where(p["p_size"].between(10, 20) & p["p_type"].like("PROMO%") & p["p_brand"].isin("Brand#11", "Brand#12", "Brand#13", "Brand#21", "Brand#22") & p["p_name"].rlike("[aeiou]")).select("p_partkey", "p_size")


# joins -------------------------------------------------------------------------------------

_COHORT = "SELECT DISTINCT user_id FROM events WHERE event_type = 'error' AND value > 150"
_JOIN_SQL = f"SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events JOIN ({_COHORT}) USING (user_id) GROUP BY event_type"


def _cohort(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").where("event_type = 'error' and value > 150").select("user_id").distinct()


def _joined(spark: SparkSession, sf_dir: str, hint: str) -> DataFrame:
    e = load(spark, sf_dir, "events").select("user_id", "event_type", "value")
    return e.join(_cohort(spark, sf_dir).hint(hint), "user_id").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


@query(_JOIN_SQL)
def join_broadcast_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _joined(spark, sf_dir, "broadcast")  # one id per person of a rare condition: a cohort of checked size


@query(_JOIN_SQL)
def join_shuffle_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _joined(spark, sf_dir, "shuffle_hash")


@query(_JOIN_SQL)
def join_sort_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _joined(spark, sf_dir, "merge")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM events WHERE user_id = c_custkey AND event_type = 'error' AND value > 100)")
def join_left_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").where("event_type = 'error' and value > 100").select(F.col("user_id").alias("c_custkey"))
    return load(spark, sf_dir, "customer").select("c_custkey").join(e, "c_custkey", "left_semi")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM events WHERE user_id = c_custkey)")
def join_left_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer").select("c_custkey").join(load(spark, sf_dir, "events").select(F.col("user_id").alias("c_custkey")), "c_custkey", "left_anti")


_SIDES = f"a AS (SELECT DISTINCT user_id AS p FROM ({sites.scatter_sql('events', 'event_id', 8)}) WHERE site_id = 0 AND event_type = 'error'), b AS (SELECT DISTINCT user_id AS p FROM ({sites.scatter_sql('events', 'event_id', 8)}) WHERE site_id = 1 AND event_type = 'purchase')"


@query(f"WITH {_SIDES} SELECT 'left' AS kind, count(*) AS n, count(b.p) AS matched FROM a LEFT JOIN b ON a.p = b.p UNION ALL SELECT 'right', count(*), count(a.p) FROM a RIGHT JOIN b ON a.p = b.p UNION ALL SELECT 'full', count(*), count(CASE WHEN a.p = b.p THEN 1 END) FROM a FULL JOIN b ON a.p = b.p")
def join_left_right_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = sites.scatter(load(spark, sf_dir, "events").select("event_id", "user_id", "event_type"), "event_id", 8)
    a = e.where("site_id = 0 and event_type = 'error'").select(F.col("user_id").alias("a")).distinct()
    b = e.where("site_id = 1 and event_type = 'purchase'").select(F.col("user_id").alias("b")).distinct()
    on = F.col("a") == F.col("b")
    return (
        a.join(b, on, "left").agg(F.lit("left").alias("kind"), F.count("*").alias("n"), F.count("b").alias("matched"))
        .unionByName(a.join(b, on, "right").agg(F.lit("right").alias("kind"), F.count("*").alias("n"), F.count("a").alias("matched")))
        .unionByName(a.join(b, on, "full").agg(F.lit("full").alias("kind"), F.count("*").alias("n"), F.count_if(on).alias("matched")))
    )


@query(f"WITH i AS ({identity.clean_sql()}), c AS ({identity.corrupt_sql()}) SELECT count(*) AS pairs FROM i JOIN c ON i.number IS NOT DISTINCT FROM c.number AND i.last_name = c.last_name AND i.birth_date = c.birth_date")
def join_null_safe(spark: SparkSession, sf_dir: str) -> DataFrame:
    cust = load(spark, sf_dir, "customer")
    i, c = identity.clean(cust), identity.corrupt(cust)
    return i.join(c, i["number"].eqNullSafe(c["number"]) & (i["last_name"] == c["last_name"]) & (i["birth_date"] == c["birth_date"])).agg(F.count("*").alias("pairs"))


@query("""SELECT i.event_id, count(*) AS n FROM (SELECT * FROM events WHERE event_type = 'error' AND value > 150) i
JOIN events e ON e.user_id = i.user_id AND e.ts > i.ts AND e.ts <= i.ts + INTERVAL 90 DAY GROUP BY i.event_id""")
def join_theta_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Range join through bands of the range's width: an equi-join on (person, band) with a residual."""
    e = load(spark, sf_dir, "events").select("user_id", "event_type", "ts", "value", "event_id")
    band = F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / F.lit(90 * 86400))
    i = e.where("event_type = 'error' and value > 150").select("user_id", "event_id", F.col("ts").alias("t0")).withColumn("band", F.explode(F.array(F.floor(F.unix_seconds(F.col("t0").cast("timestamp")) / F.lit(90 * 86400)), F.floor(F.unix_seconds(F.col("t0").cast("timestamp")) / F.lit(90 * 86400)) + 1)))
    later = e.select("user_id", "ts", band.alias("band"))
    return i.join(later, ["user_id", "band"]).where("ts > t0 and ts <= t0 + INTERVAL '90' DAY").groupBy("event_id").agg(F.count("*").alias("n"))


@query("""SELECT i.event_id, strftime(e.ts, '%Y-%m-%d %H:%M:%S') AS last_view FROM (SELECT * FROM events WHERE event_type = 'error' AND value > 150) i
ASOF LEFT JOIN (SELECT user_id, ts FROM events WHERE event_type <> 'error') e ON i.user_id = e.user_id AND i.ts > e.ts""")
def join_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Last other event before each index event: one window over the union, no join."""
    e = load(spark, sf_dir, "events").select("user_id", "event_type", "ts", "value", "event_id")
    index = F.col("event_type") == "error"
    w = Window.partitionBy("user_id").orderBy(F.col("ts"), F.col("is_index").desc(), F.col("event_id")).rowsBetween(Window.unboundedPreceding, -1)
    rows = e.withColumn("is_index", index.cast("int"))
    out = rows.withColumn("last_view", F.last(F.when(~index, F.col("ts")), ignorenulls=True).over(w))
    return out.where(index & (F.col("value") > 150)).select("event_id", F.date_format("last_view", "yyyy-MM-dd HH:mm:ss").alias("last_view"))


@query("""WITH x AS (SELECT user_id AS p, min(ts) AS s, max(ts) AS e FROM events WHERE event_type = 'error' GROUP BY 1), y AS (SELECT user_id AS p, min(ts) AS s, max(ts) AS e FROM events WHERE event_type = 'purchase' GROUP BY 1)
SELECT x.p AS person, round((epoch(least(x.e, y.e)) - epoch(greatest(x.s, y.s))) / 3600, 4) AS overlap_hours FROM x JOIN y ON x.p = y.p AND x.s <= y.e AND y.s <= x.e""")
def join_interval_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").select("user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    span = lambda kind, a, b: e.where(F.col("event_type") == kind).groupBy(F.col("user_id").alias("person")).agg(F.min("t").alias(a), F.max("t").alias(b))
    j = span("error", "s1", "e1").join(span("purchase", "s2", "e2"), "person").where("s1 <= e2 and s2 <= e1")
    return j.select("person", F.round((F.least("e1", "e2") - F.greatest("s1", "s2")) / 3.6e9, 4).alias("overlap_hours"))


@query("SELECT r_name, s.site_id, s.site_id * 2 AS bits FROM region CROSS JOIN (SELECT unnest(range(8)) AS site_id) s")
def join_nested_loop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Grid of five regions and eight sites: both of fixed size."""
    return load(spark, sf_dir, "region").select("r_name").crossJoin(F.broadcast(spark.range(8).select(F.col("id").alias("site_id")))).withColumn("bits", F.col("site_id") * 2)


@query("""SELECT r_name, p_brand, count(*) AS n, sum((l_extendedprice * 100)::BIGINT * (100 - (l_discount * 100)::BIGINT))::BIGINT AS revenue_e4
FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON p_partkey = l_partkey GROUP BY ALL""")
def join_natural_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = {n: load(spark, sf_dir, n) for n in ("region", "nation", "customer", "orders", "lineitem", "part")}
    j = t["lineitem"].join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey")).join(t["part"], F.col("l_partkey") == F.col("p_partkey")).join(t["customer"], F.col("o_custkey") == F.col("c_custkey"))
    j = j.join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey")).join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name", "p_brand").agg(F.count("*").alias("n"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long") * (100 - F.round(F.col("l_discount") * 100).cast("long"))).alias("revenue_e4"))


# aggregates --------------------------------------------------------------------------------


@query("SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean_value, round(max(value), 6) AS top FROM events GROUP BY event_type")
def agg_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean_value"), F.round(F.max("value"), 6).alias("top"))


@query("SELECT user_id, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS classes FROM events GROUP BY user_id")
def agg_sort_collect(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy("user_id").agg(F.array_join(F.sort_array(F.collect_set("event_type")), ",").alias("classes"))


@query("SELECT event_type, count(DISTINCT user_id) AS persons FROM events GROUP BY event_type")
def agg_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("persons"))


@query(f"SELECT site_id, count(DISTINCT user_id) AS persons, count(DISTINCT event_type) AS classes, count(DISTINCT event_id) AS events FROM ({sites.scatter_sql('events', 'event_id', 8)}) GROUP BY site_id")
def agg_multi_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sites.scatter(load(spark, sf_dir, "events").select("event_id", "user_id", "event_type"), "event_id", 8).groupBy("site_id").agg(F.count_distinct("user_id").alias("persons"), F.count_distinct("event_type").alias("classes"), F.count_distinct("event_id").alias("events"))


@query("SELECT user_id, count(*) FILTER (WHERE event_type = 'error') AS errors, round(coalesce(sum(value) FILTER (WHERE event_type = 'purchase'), 0), 4) AS bought FROM events GROUP BY user_id")
def agg_filter_clause(spark: SparkSession, sf_dir: str) -> DataFrame:
    load(spark, sf_dir, "events").select("user_id", "event_type", "value").createOrReplaceTempView("_vj_events")
    return spark.sql("SELECT user_id, count(*) FILTER (WHERE event_type = 'error') AS errors, round(coalesce(sum(value) FILTER (WHERE event_type = 'purchase'), 0), 4) AS bought FROM _vj_events GROUP BY user_id")


_CONDITION = "SELECT DISTINCT user_id AS p, true AS ill FROM events WHERE event_type = 'error' AND value > 100"


def _people(spark: SparkSession, sf_dir: str) -> DataFrame:
    ill = load(spark, sf_dir, "events").where("event_type = 'error' and value > 100").select(F.col("user_id").alias("c_custkey"), F.lit(1).alias("ill")).distinct()
    return load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment").join(ill, "c_custkey", "left")


for _name, _kind in (("agg_cube", "CUBE (c_nationkey, c_mktsegment)"), ("agg_rollup", "ROLLUP (c_nationkey, c_mktsegment)"), ("agg_grouping_sets", "GROUPING SETS ((c_nationkey), (c_mktsegment), ())")):

    def _grouped(spark: SparkSession, sf_dir: str, kind: str = _kind) -> DataFrame:
        _people(spark, sf_dir).createOrReplaceTempView("_vj_people")
        return spark.sql(f"SELECT c_nationkey, c_mktsegment, count(*) AS people, count(ill) AS ill FROM _vj_people GROUP BY {kind}")

    _grouped.__name__ = _name
    query(f"SELECT c_nationkey, c_mktsegment, count(*) AS people, count(ill) AS ill FROM customer LEFT JOIN ({_CONDITION}) ON p = c_custkey GROUP BY {_kind}")(_grouped)


@query("SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY event_type")
def agg_percentile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("median"), F.round(F.percentile("value", 0.9), 6).alias("p90"))


@query("SELECT l_returnflag, round(stddev_samp(l_quantity), 5) AS sd, round(corr(l_quantity, l_extendedprice), 5) AS r FROM lineitem GROUP BY l_returnflag")
def agg_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 5).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 5).alias("r"))


@query()
def agg_approx_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").agg(F.approx_count_distinct("o_custkey", 0.02).alias("about"), F.count_distinct("o_custkey").alias("exactly"))


@query()
def agg_hll(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = sites.scatter(load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", 16).groupBy("site_id").agg(F.hll_sketch_agg("o_custkey").alias("s"))
    return o.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("about"))


@query()
def agg_theta_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """People that two sites share, from theta sketches."""
    o = sites.scatter(load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", 16).where("site_id < 2").groupBy("site_id").agg(F.theta_sketch_agg("o_custkey").alias("s"))
    return o.agg(F.theta_sketch_estimate(F.theta_intersection_agg("s")).alias("shared"), F.theta_sketch_estimate(F.theta_union_agg("s")).alias("either"))


@query()
def agg_kll(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").agg(F.kll_sketch_agg_double("value").alias("s"), F.percentile("value", 0.5).alias("exactly")).select(F.kll_sketch_get_quantile_double("s", F.lit(0.5)).alias("about"), "exactly")


_CLASSES = ["click", "error", "purchase", "signup", "view"]


@query("SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{c}') AS {c}" for c in _CLASSES) + " FROM events GROUP BY user_id")
def agg_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", _CLASSES).count().na.fill(0)


@query("SELECT user_id, c.event_class, count(event_id) AS n FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN (SELECT unnest(['click', 'error', 'purchase', 'signup', 'view']) AS event_class) c LEFT JOIN events e USING (user_id) WHERE e.event_type = c.event_class GROUP BY ALL")
def agg_unpivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return agg_pivot(spark, sf_dir).unpivot(["user_id"], _CLASSES, "event_class", "n").where("n > 0")


# windows -----------------------------------------------------------------------------------

_BY = "(PARTITION BY user_id ORDER BY ts, event_id)"


def _w() -> Window:
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type", "value")


for _name, _fn, _sql in (
    ("win_rank", lambda: F.rank(), f"SELECT event_id, rank() OVER {_BY} AS x FROM events"),
    ("win_row_number", lambda: F.row_number(), f"SELECT event_id, row_number() OVER {_BY} AS x FROM events"),
    ("win_ntile", lambda: F.ntile(4), f"SELECT event_id, ntile(4) OVER {_BY} AS x FROM events"),
    ("win_percent_rank", lambda: F.percent_rank(), f"SELECT event_id, round(percent_rank() OVER {_BY}, 6) AS x FROM events"),
):

    def _ranked(spark: SparkSession, sf_dir: str, fn=_fn, name=_name) -> DataFrame:
        x = fn().over(_w())
        return _events(spark, sf_dir).select("event_id", (F.round(x, 6) if name == "win_percent_rank" else x.cast("long")).alias("x"))

    _ranked.__name__ = _name
    query(_sql)(_ranked)


@query("SELECT event_id, dense_rank() OVER (PARTITION BY user_id ORDER BY event_type) AS x FROM events")
def win_dense_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _events(spark, sf_dir).select("event_id", F.dense_rank().over(Window.partitionBy("user_id").orderBy("event_type")).cast("long").alias("x"))


@query(f"SELECT event_id, lag(event_type) OVER {_BY} AS before, lead(event_type) OVER {_BY} AS after FROM events")
def win_lag_lead(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _events(spark, sf_dir).select("event_id", F.lag("event_type").over(_w()).alias("before"), F.lead("event_type").over(_w()).alias("after"))


_ALL = "(PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"


@query(f"SELECT DISTINCT user_id, first_value(event_id) OVER {_ALL} AS first_id, last_value(event_id) OVER {_ALL} AS last_id, nth_value(event_id, 3) OVER {_ALL} AS third_id FROM events")
def win_first_last_nth(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = _w().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _events(spark, sf_dir).select("user_id", F.first("event_id").over(w).alias("first_id"), F.last("event_id").over(w).alias("last_id"), F.nth_value("event_id", 3).over(w).alias("third_id")).distinct()


@query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 5) AS trailing FROM events")
def win_rows_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _events(spark, sf_dir).select("event_id", F.round(F.avg("value").over(_w().rowsBetween(-4, 0)), 5).alias("trailing"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAY PRECEDING AND CURRENT ROW) AS week FROM events")
def win_range_interval_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    return _events(spark, sf_dir).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(micros).rangeBetween(-7 * 86_400_000_000, 0)).alias("week"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, sum(l_quantity) OVER (PARTITION BY o_custkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity ROWS UNBOUNDED PRECEDING) AS so_far FROM lineitem JOIN orders ON o_orderkey = l_orderkey WHERE l_returnflag = 'R'")
def win_cumulative_exposure(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_shipdate")
    j = lines.join(load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    w = Window.partitionBy("o_custkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity").rowsBetween(Window.unboundedPreceding, 0)
    return j.select("l_orderkey", "l_linenumber", "l_partkey", F.sum("l_quantity").over(w).alias("so_far"))


@query("SELECT user_id, count(*) FILTER (WHERE gap) AS sessions FROM (SELECT user_id, coalesce(ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR, true) AS gap FROM events) GROUP BY user_id")
def win_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    gap = F.coalesce(F.col("ts") >= F.lag("ts").over(_w()) + F.expr("INTERVAL '1' HOUR"), F.lit(True))
    return _events(spark, sf_dir).select("user_id", gap.alias("gap")).groupBy("user_id").agg(F.count_if("gap").alias("sessions"))


# sorts, top-k, sets ------------------------------------------------------------------------


@query(f"SELECT truth_id, row_number() OVER (ORDER BY number DESC NULLS LAST, truth_id) AS place FROM ({identity.clean_sql()}) QUALIFY place <= 100")
def sort_multi_nulls(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = identity.clean(load(spark, sf_dir, "customer")).select("truth_id", "number").orderBy(F.col("number").desc_nulls_last(), "truth_id").limit(100)
    return p.select("truth_id", F.row_number().over(Window.orderBy(F.col("number").desc_nulls_last(), "truth_id")).cast("long").alias("place"))


@query("SELECT user_id, count(*) AS n, sum(CASE WHEN ts < before THEN 1 ELSE 0 END)::BIGINT AS unordered FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events) GROUP BY user_id")
def sort_within_partitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir).repartition("user_id").sortWithinPartitions("user_id", "ts")
    return e.withColumn("before", F.lag("ts").over(Window.partitionBy("user_id").orderBy("ts"))).groupBy("user_id").agg(F.count("*").alias("n"), F.count_if(F.col("ts") < F.col("before")).alias("unordered"))


@query("SELECT o_orderkey, round(o_totalprice, 2) AS price FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk_global(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", F.round("o_totalprice", 2).alias("price"))


@query("SELECT c_nationkey, c_custkey, round(c_acctbal, 2) AS balance FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) <= 3")
def topk_per_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return load(spark, sf_dir, "customer").withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_nationkey", "c_custkey", F.round("c_acctbal", 2).alias("balance"))


@query("SELECT event_id FROM events ORDER BY value DESC, event_id LIMIT 10 OFFSET 5")
def limit_offset(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").orderBy(F.desc("value"), "event_id").offset(5).limit(10).select("event_id")


_A, _B = "SELECT user_id FROM events WHERE event_type = 'error' AND value > 100", "SELECT user_id FROM events WHERE event_type = 'purchase' AND value > 100"


def _ab(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    e = load(spark, sf_dir, "events")
    return tuple(e.where(f"event_type = '{t}' and value > 100").select("user_id") for t in ("error", "purchase"))


for _name, _op, _word in (
    ("set_union_all", lambda a, b: a.union(b), "UNION ALL"),
    ("set_union_distinct", lambda a, b: a.union(b).distinct(), "UNION"),
    ("set_intersect", lambda a, b: a.intersect(b), "INTERSECT"),
    ("set_intersect_all", lambda a, b: a.intersectAll(b), "INTERSECT ALL"),
    ("set_except", lambda a, b: a.subtract(b), "EXCEPT"),
    ("set_except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL"),
):

    def _set(spark: SparkSession, sf_dir: str, op=_op) -> DataFrame:
        return op(*_ab(spark, sf_dir))

    _set.__name__ = _name
    query(f"{_A} {_word} {_B}")(_set)


# SQL surface -------------------------------------------------------------------------------


@query("SELECT n_regionkey, count(*) AS n FROM nation WHERE n_nationkey > 3 GROUP BY n_regionkey")
def sql_pipe_syntax(spark: SparkSession, sf_dir: str) -> DataFrame:
    load(spark, sf_dir, "nation").createOrReplaceTempView("_vj_nation")
    return spark.sql("FROM _vj_nation |> WHERE n_nationkey > 3 |> AGGREGATE count(*) AS n GROUP BY n_regionkey")


@query("SELECT b AS bits, round(1 - exp(1000 * ln(1 - 1.0::DOUBLE / (1 << b))), 6) AS share FROM (SELECT unnest(range(4, 25)) AS b)")
def sql_function_sizing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A SQL function that the optimiser inlines."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION occupancy(n DOUBLE, m DOUBLE, k DOUBLE) RETURNS DOUBLE RETURN -expm1(k * m * log1p(-1 / n))")
    return spark.sql("SELECT id AS bits, round(occupancy(power(2D, id), 1000D, 1D), 6) AS share FROM range(4, 25)")


@query("SELECT user_id FROM (SELECT DISTINCT user_id FROM events) u WHERE EXISTS (SELECT 1 FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts WHERE a.user_id = u.user_id AND a.event_type = 'error' AND a.value > 150 AND b.event_type = 'purchase' AND b.value > 100)")
def sub_exists(spark: SparkSession, sf_dir: str) -> DataFrame:
    _events(spark, sf_dir).createOrReplaceTempView("_vj_ev")
    return spark.sql("""SELECT user_id FROM (SELECT user_id, min(ts) AS a FROM _vj_ev WHERE event_type = 'error' AND value > 150 GROUP BY user_id) x
        WHERE EXISTS (SELECT 1 FROM _vj_ev b WHERE b.user_id = x.user_id AND b.ts > x.a AND b.event_type = 'purchase' AND b.value > 100)""")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')")
def sub_not_in(spark: SparkSession, sf_dir: str) -> DataFrame:
    load(spark, sf_dir, "customer").createOrReplaceTempView("_vj_customer")
    load(spark, sf_dir, "orders").where("o_custkey is not null").createOrReplaceTempView("_vj_orders")
    # the subquery has no nulls, so the null-aware form is an anti join
    return spark.sql("SELECT c_custkey FROM _vj_customer c WHERE NOT EXISTS (SELECT 1 FROM _vj_orders o WHERE o.o_orderpriority = '1-URGENT' AND o.o_custkey = c.c_custkey)")


@query("SELECT o_orderkey FROM orders o WHERE o_totalprice > 1.5 * (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")
def sub_scalar_correlated(spark: SparkSession, sf_dir: str) -> DataFrame:
    load(spark, sf_dir, "orders").createOrReplaceTempView("_vj_orders2")
    return spark.sql("SELECT o_orderkey FROM _vj_orders2 o WHERE o_totalprice > 1.5 * (SELECT avg(o_totalprice) FROM _vj_orders2 i WHERE i.o_custkey = o.o_custkey)")


# scalar functions --------------------------------------------------------------------------


@query("SELECT c_custkey, upper(substr(c_name, 1, 3)) AS head, length(c_name) AS n, lpad(c_custkey::VARCHAR, 9, '0') AS padded, reverse(c_mktsegment) AS back FROM customer")
def fn_string(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer").select("c_custkey", F.upper(F.substring("c_name", 1, 3)).alias("head"), F.length("c_name").cast("long").alias("n"), F.lpad(F.col("c_custkey").cast("string"), 9, "0").alias("padded"), F.reverse("c_mktsegment").alias("back"))


@query("SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_replace(url, '[0-9]+', '#', 'g') AS masked FROM pages")
def fn_regexp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"), F.regexp_replace("url", "[0-9]+", "#").alias("masked"))


@query(f"SELECT first_name, {identity.nysiis_sql('first_name')} AS code FROM (SELECT unnest([{', '.join(repr(x) for x in identity.FIRST)}]) AS first_name)")
def fn_nysiis(spark: SparkSession, sf_dir: str) -> DataFrame:
    names = spark.range(1).select(F.explode(F.array(*[F.lit(x) for x in identity.FIRST])).alias("first_name"))
    return names.select("first_name", identity.nysiis(F.col("first_name")).alias("code"))


@query(f"WITH i AS ({identity.clean_sql()}), c AS ({identity.corrupt_sql()}) SELECT i.truth_id, levenshtein(i.first_name, c.first_name) AS d FROM i JOIN c USING (truth_id)")
def fn_levenshtein(spark: SparkSession, sf_dir: str) -> DataFrame:
    cust = load(spark, sf_dir, "customer")
    i, c = identity.clean(cust).select("truth_id", "first_name"), identity.corrupt(cust).select("truth_id", F.col("first_name").alias("other"))
    return i.join(c, "truth_id").select("truth_id", F.levenshtein("first_name", "other").cast("long").alias("d"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d, date_diff('day', o_orderdate::DATE, DATE '2000-01-01') AS days FROM orders")
def fn_date(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = F.col("o_orderdate")
    return load(spark, sf_dir, "orders").select("o_orderkey", F.year(d).cast("long").alias("y"), F.month(d).cast("long").alias("m"), F.dayofmonth(d).cast("long").alias("d"), F.date_diff(F.lit("2000-01-01").cast("date"), d.cast("date")).cast("long").alias("days"))


@query("SELECT o_orderkey, strftime(o_orderdate + INTERVAL 90 DAY, '%Y-%m-%d') AS plus90, strftime(o_orderdate + INTERVAL 2 MONTH, '%Y-%m-%d') AS plus2m FROM orders")
def fn_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders").selectExpr("o_orderkey", "o_orderdate + INTERVAL '90' DAY AS a", "o_orderdate + INTERVAL '2' MONTH AS b")
    return o.select("o_orderkey", _day("a").alias("plus90"), _day("b").alias("plus2m"))


@query(f"SELECT truth_id, year(birth_date) AS y, month(birth_date) AS m, day(birth_date) AS d FROM ({identity.clean_sql()})")
def fn_birth_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identity.clean(load(spark, sf_dir, "customer")).select("truth_id", F.year("birth_date").cast("long").alias("y"), F.month("birth_date").cast("long").alias("m"), F.dayofmonth("birth_date").cast("long").alias("d"))


@query("SELECT event_id, round(ln(value + 1), 6) AS a, round(log2(value + 1), 6) AS b, round(sqrt(value), 6) AS c, round(exp(value / 1000) - 1, 6) AS d FROM events WHERE value >= 0")
def fn_math(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = F.col("value")
    return load(spark, sf_dir, "events").where("value >= 0").select("event_id", F.round(F.ln(v + 1), 6).alias("a"), F.round(F.log2(v + 1), 6).alias("b"), F.round(F.sqrt(v), 6).alias("c"), F.round(F.expm1(v / 1000), 6).alias("d"))


@query("SELECT c_custkey, c_custkey >> 3 AS a, (c_custkey >> 2) & 1 AS b, bit_count(c_custkey)::BIGINT AS c FROM customer")
def fn_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.col("c_custkey")
    return load(spark, sf_dir, "customer").select("c_custkey", F.shiftrightunsigned(k, 3).alias("a"), F.getbit(k, F.lit(2)).cast("long").alias("b"), F.bit_count(k).cast("long").alias("c"))


def _tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = identity.clean(load(spark, sf_dir, "customer"))
    return p.select("truth_id", F.array(*[identity.rule_message(r) for r in identity.RULES_OR4]).alias("tokens"))


_TOKENS = f"SELECT truth_id, [{', '.join(identity.rule_message_sql(r) for r in identity.RULES_OR4)}] AS tokens FROM ({identity.clean_sql()})"


@query(f"SELECT truth_id, len(list_filter(tokens, lambda x: x IS NOT NULL)) AS n, list_filter(tokens, lambda x: x IS NOT NULL)[1] AS first_token FROM ({_TOKENS})")
def fn_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = F.array_compact("tokens")
    return _tokens(spark, sf_dir).select("truth_id", F.size(kept).cast("long").alias("n"), F.element_at(kept, 1).alias("first_token"))


@query(f"SELECT truth_id, list_sum(list_transform(list_filter(tokens, lambda x: x IS NOT NULL), lambda x: length(x)))::BIGINT AS total, len(list_filter(tokens, lambda x: x LIKE '%JAN%')) > 0 AS any_jan FROM ({_TOKENS})")
def fn_hof(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _tokens(spark, sf_dir)
    total = F.aggregate(F.filter("tokens", lambda x: x.isNotNull()), F.lit(0).cast("long"), lambda a, x: a + F.length(x))
    return t.select("truth_id", total.alias("total"), F.coalesce(F.exists(F.array_compact("tokens"), lambda x: x.contains("JAN")), F.lit(False)).alias("any_jan"))


@query(f"SELECT truth_id, i::BIGINT AS rule_id, tokens[i] AS token FROM ({_TOKENS}), (SELECT unnest([1, 2, 3, 4]) AS i) WHERE tokens[i] IS NOT NULL")
def fn_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = F.map_filter(F.map_from_arrays(F.array(*[F.lit(i).cast("long") for i in (1, 2, 3, 4)]), "tokens"), lambda k, v: v.isNotNull())
    return _tokens(spark, sf_dir).select("truth_id", F.explode(m).alias("rule_id", "token"))


@query("SELECT event_id, (props::JSON ->> 'k')::BIGINT AS a, (props::JSON ->> 'k')::BIGINT AS b, (props::JSON ->> 'k')::BIGINT AS c FROM events")
def fn_json_variant(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("a"), F.from_json("props", "k bigint")["k"].alias("b"), F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("c"))


@query("SELECT c_mktsegment, sum(round(c_acctbal, 2)::DECIMAL(18, 2))::DOUBLE AS balance FROM customer GROUP BY c_mktsegment")
def fn_decimal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer").groupBy("c_mktsegment").agg(F.sum(F.round("c_acctbal", 2).cast("decimal(18,2)")).cast("double").alias("balance"))


@query("SELECT b.vec_id, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 5) AS cosine FROM embeddings b CROSS JOIN (SELECT embedding FROM embeddings WHERE vec_id = 0) a")
def fn_vector_similarity(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    q = F.broadcast(e.where("vec_id = 0").select(F.col("v").alias("q")))  # one row
    return e.crossJoin(q).select("vec_id", F.round(dot("v", "q") / F.sqrt(dot("v", "v") * dot("q", "q")), 5).alias("cosine"))


@query(r"SELECT doc_id, regexp_replace(text, '[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+', '<email>', 'g') AS text FROM documents WHERE contains(text, '@')")
def txt_scrub_emails(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..operators.disclosure import scrub

    return scrub(load(spark, sf_dir, "documents").where(F.col("text").contains("@")).select("doc_id", "text"), text=("text",))


@query("SELECT copies, count(*) AS texts FROM (SELECT count(*) AS copies FROM documents GROUP BY md5(text)) GROUP BY copies")
def txt_exact_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").groupBy(F.md5("text").alias("h")).agg(F.count("*").alias("copies")).groupBy("copies").agg(F.count("*").alias("texts"))


@query("WITH c AS (SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1), t AS (SELECT sum(n) AS t FROM c) SELECT count(*) AS hosts, round(-sum(n / t * log2(n / t)), 6) AS entropy, round(max(n / t), 6) AS heaviest FROM c, t")
def web_host_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..operators.entropy import profile

    p = profile(load(spark, sf_dir, "pages").select(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host")), ["host"])
    return p.select(F.col("combinations").alias("hosts"), "entropy", F.round("heaviest", 6).alias("heaviest"))
