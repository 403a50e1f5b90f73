"""Studies over joined records: cohorts, case-control, prevalence, history, temporal patterns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.keyedhash import QueryKey
from ..sources import identity, sites
from ..sources.tables import load
from ..sources.scratch import cut
from .network import Network, Query


def outcomes(spark: SparkSession, sf_dir: str, least: float) -> DataFrame:
    """person, first_outcome: returned promotional lines of ``least`` or more."""
    lines = load(spark, sf_dir, "lineitem").where((F.col("l_returnflag") == "R") & (F.col("l_quantity") >= least)).select("l_orderkey", "l_partkey", "l_shipdate")
    parts = load(spark, sf_dir, "part").where(F.col("p_type").contains("PROMO")).select("p_partkey")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    j = lines.join(parts, lines["l_partkey"] == parts["p_partkey"], "left_semi").join(orders, lines["l_orderkey"] == orders["o_orderkey"])
    return j.groupBy(F.col("o_custkey").alias("person")).agg(F.min("l_shipdate").alias("first_outcome"), F.max("l_shipdate").alias("last_outcome"))


def exposed_early(spark: SparkSession, sf_dir: str, days: int = 90) -> DataFrame:
    """person, first_exposure: an urgent order within ``days`` of the person's first order."""
    o = load(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_orderpriority")
    start = F.min("o_orderdate").over(Window.partitionBy("o_custkey"))
    early = o.withColumn("start", start).where((F.col("o_orderpriority") == "1-URGENT") & (F.col("o_orderdate") < F.col("start") + F.expr(f"INTERVAL '{days}' DAY")))
    return early.groupBy(F.col("o_custkey").alias("person")).agg(F.min("o_orderdate").alias("first_exposure"))


def cohort(spark: SparkSession, sf_dir: str) -> DataFrame:
    """person, first_exposure, first_outcome, and whether an outcome came after the exposure."""
    e, o = exposed_early(spark, sf_dir), outcomes(spark, sf_dir, 45)
    return e.join(o, "person", "left").withColumn("diseased", F.coalesce(F.col("last_outcome") > F.col("first_exposure"), F.lit(False)))


def two_by_two(people: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Cells a (exposed cases), b (unexposed cases), c (exposed controls), d (unexposed controls)."""
    case, exposed = F.col("is_case"), F.col("is_exposed")
    return people.groupBy(*(by or [])).agg(F.count_if(case & exposed).alias("a"), F.count_if(case & ~exposed).alias("b"), F.count_if(~case & exposed).alias("c"), F.count_if(~case & ~exposed).alias("d"))


def ratios(cells: DataFrame) -> DataFrame:
    """Prevalence, relative risk and odds ratio of the cells."""
    a, b, c, d = (F.col(x).cast("double") for x in "abcd")
    return cells.withColumns({"prevalence": F.round((a + b) / (a + b + c + d), 6), "relative_risk": F.round((a / (a + c)) / F.nullif(b / (b + d), F.lit(0.0)), 6), "odds_ratio": F.round(a * d / F.nullif(b * c, F.lit(0.0)), 6)})


def pooled_odds(strata: DataFrame) -> DataFrame:
    """Odds ratio pooled over strata of cells."""
    a, b, c, d = (F.col(x).cast("double") for x in "abcd")
    n = a + b + c + d
    return strata.agg(F.count("*").alias("strata"), F.round(F.sum(a * d / n) / F.nullif(F.sum(b * c / n), F.lit(0.0)), 6).alias("pooled_odds_ratio"))


def case_control(spark: SparkSession, sf_dir: str) -> DataFrame:
    """person, nation, segment, is_case, is_exposed of every customer."""
    cases = outcomes(spark, sf_dir, 49).select("person", F.lit(True).alias("case"))
    o = load(spark, sf_dir, "orders").where((F.col("o_orderpriority") == "1-URGENT") & (F.col("o_totalprice") > 400000)).select(F.col("o_custkey").alias("person"), F.lit(True).alias("exp")).distinct()
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("person"), F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"))
    j = c.join(cases, "person", "left").join(o, "person", "left")
    return j.select("person", "nation", "segment", F.coalesce("case", F.lit(False)).alias("is_case"), F.coalesce("exp", F.lit(False)).alias("is_exposed"))


def temporal_pattern(events: DataFrame, first: Column, then: Column) -> DataFrame:
    """Persons with an event ``first`` and a later event ``then``: one aggregate, no self join."""
    seen = events.groupBy("person").agg(F.min(F.when(first, F.col("event_time"))).alias("a"), F.max(F.when(then, F.col("event_time"))).alias("b"))
    return seen.where("a is not null").select("person", F.coalesce(F.col("b") > F.col("a"), F.lit(False)).alias("followed"))


def history(events: DataFrame, index: Column) -> DataFrame:
    """Per index event: events before and after it, the last before and the first after.

    Windows are in order of time, with every event column as tie-break.
    """
    w = Window.partitionBy("person").orderBy("event_time", "event_id")
    n = F.count("*").over(Window.partitionBy("person"))
    rank = F.row_number().over(w)
    e = events.withColumns({"n_before": rank - 1, "n_after": n - rank, "last_before": F.lag("event_time").over(w), "first_after": F.lead("event_time").over(w)})
    return e.where(index)


# through tokens, site filters and the exact step -------------------------------------------


class Mediated:
    """The studies' sources as networks of sites that share one query key; the mediator sees tokens and facts.

    Orders, and the outcomes that a site finds among its own lines, lie scattered over eight
    sites with replicas; a registry at one site has demographics, with birth in decades.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, key: QueryKey):
        policy = sites.policy(spark)
        o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "o_totalprice")
        orders = sites.scatter(o, "o_orderkey", 8)
        lines = load(spark, sf_dir, "lineitem").where(F.col("l_returnflag") == "R").select("l_orderkey", "l_linenumber", "l_partkey", "l_shipdate", "l_quantity")
        parts = load(spark, sf_dir, "part").where(F.col("p_type").contains("PROMO")).select("p_partkey")
        own = lines.join(parts, lines["l_partkey"] == parts["p_partkey"], "left_semi").join(orders.select("o_orderkey", "o_custkey", "site_id"), F.col("l_orderkey") == F.col("o_orderkey"))
        people = identity.clean(load(spark, sf_dir, "customer")).select("truth_id", "gender", (F.floor(F.year("birth_date") / 10) * 10).cast("int").alias("born"))
        home = load(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"))
        registry = people.join(home, F.col("truth_id") == F.col("c_custkey")).drop("c_custkey").withColumn("site_id", F.lit(0))
        query = lambda rows, person: Network(spark, rows, person, policy).query("study", key)
        self.orders: Query = query(orders, "o_custkey")
        self.outcomes: Query = query(own.drop("l_partkey", "o_orderkey"), "o_custkey")
        self.registry: Query = query(registry, "truth_id")

    def cohort(self, days: int = 90, least: float = 45) -> DataFrame:
        """token, first_exposure, first_outcome (the earliest after the exposure), gender, born of everybody exposed early.

        Urgent orders are selected; their people's order dates come through a filter, since a
        person's first order may lie at any site; outcomes and demographics follow for the exposed.
        """
        urgent = self.orders.select(F.col("o_orderpriority") == "1-URGENT")
        dates = self.orders.semi_join(urgent)
        start = dates.groupBy("token").agg(F.min("o_orderdate").alias("start"))
        early = dates.where(F.col("o_orderpriority") == "1-URGENT").join(start, "token").where(F.col("o_orderdate") < F.col("start") + F.expr(f"INTERVAL '{days}' DAY"))
        exposed = cut(early.groupBy("token").agg(F.min("o_orderdate").alias("first_exposure")), "exposed")
        found = self.outcomes.semi_join(exposed.select("token"), F.col("l_quantity") >= least).join(exposed, "token")
        after = found.groupBy("token").agg(F.min(F.when(F.col("l_shipdate") > F.col("first_exposure"), F.col("l_shipdate"))).alias("first_outcome"), F.count("*").alias("outcomes"))
        who = self.registry.semi_join(exposed.select("token")).select("token", "gender", "born")
        return exposed.join(after, "token", "left").join(who, "token", "left")

    def case_control(self, least: float = 49, price: float = 400_000) -> DataFrame:
        """token, nation, segment, is_case, is_exposed: cases and exposures are selected at the sites, and everybody from the registry."""
        cases = self.outcomes.select(F.col("l_quantity") >= least).withColumn("case", F.lit(True))
        exposed = self.orders.select((F.col("o_orderpriority") == "1-URGENT") & (F.col("o_totalprice") > price)).withColumn("exp", F.lit(True))
        everybody = self.registry.sites.select("token", "nation", "segment")
        j = everybody.join(cases, "token", "left").join(exposed, "token", "left")
        return j.select("token", "nation", "segment", F.coalesce("case", F.lit(False)).alias("is_case"), F.coalesce("exp", F.lit(False)).alias("is_exposed"))
