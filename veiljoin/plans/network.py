"""The engine as one object: sites, their policies, and queries with a key of their own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.keyedhash import QueryKey
from ..operators import disclosure
from ..sources.scratch import cut
from . import mediator, planner


class Network:
    """``rows``: site_id, a person column and facts; ``policy``: site_id, trust, target_lam, filter_allowed."""

    def __init__(self, spark: SparkSession, rows: DataFrame, person: str, policy: DataFrame):
        self.spark, self.rows, self.person = spark, rows, person
        self.policy = [r.asDict() for r in policy.collect()]  # one row per site

    def query(self, query_id: str, key: QueryKey | None = None) -> Query:
        """A query with a fresh key; tests may pass a fixed one."""
        return Query(self, key or QueryKey.fresh(query_id))


class Query:
    """The rounds of one query.  Every result is a frame; nothing of a person reaches the driver.

    A site has one width per query: a later round reuses the width of the first, so that no
    site gets filters of different resolution to intersect.
    """

    def __init__(self, net: Network, key: QueryKey):
        self.net = net
        self.sites = mediator.tokenise(net.rows, net.person, key)
        self.plans: list[planner.SitePlan] = []
        self.asked = len(net.policy)
        self.width: dict[int, int] = {}
        self._people: dict[int, int] | None = None

    @property
    def people(self) -> dict[int, int]:
        """People per site, counted once: one row per site."""
        if self._people is None:
            self._people = {r["site_id"]: r["n"] for r in self.sites.groupBy("site_id").agg(F.count_distinct("token").alias("n")).collect()}
        return self._people

    def select(self, predicate: Column | str) -> DataFrame:
        """Tokens of everybody who meets a predicate at any site; written once, since every round reads them."""
        return cut(mediator.cohort(mediator.select_round(self.sites, predicate)), "cohort")

    def semi_join(self, cohort: DataFrame, predicate: Column | str | None = None, row_bytes: float = 100.0) -> DataFrame:
        """Facts of the cohort from all sites: a filter for each by size and trust, then the exact step.

        Driver round trip: the cohort's size and one count per site decide the widths.  An
        empty cohort asks no site.
        """
        m = cohort.count()
        pred = F.expr(predicate) if isinstance(predicate, str) else predicate
        plans = []
        for p in self.net.policy:
            plan = planner.policy(p["site_id"], self.people.get(p["site_id"], 0), p["trust"], m, row_bytes=row_bytes, target=p["target_lam"], filter_allowed=p["filter_allowed"])
            if plan.action == planner.FILTER:
                first = self.width.setdefault(p["site_id"], plan.bits)
                if first != plan.bits:
                    plan = planner.at_width(plan, first, m, self.people[p["site_id"]], row_bytes)
            plans.append(plan)
        self.plans += plans
        if m == 0:
            return self.sites.where(F.lit(False)).drop("site_id")
        widths = [(p.site_id, p.bits if p.action == planner.FILTER else None) for p in plans if p.action != planner.SKIP]
        policy = self.net.spark.createDataFrame(widths, "site_id int, bits int")
        return mediator.dedupe(mediator.exact_match(mediator.semi_join_round(self.sites, cohort, policy, pred), cohort))

    def release(self, facts: DataFrame, by: list[str], measures: dict[str, Column], min_cell: int = 5) -> DataFrame:
        """Aggregates, beside how many sites were asked and how many had anybody to answer for; no token leaves."""
        answered = len(self.people.keys() & {p["site_id"] for p in self.net.policy})
        return disclosure.release(facts, by, "token", measures, min_cell).withColumns({"sites_asked": F.lit(self.asked), "sites_answered": F.lit(answered)})

    def audit(self) -> DataFrame:
        """What every site was sent, and what that revealed."""
        return self.net.spark.createDataFrame(planner.audit(self.plans), "site_id int, action string, n double, bits int, lam_single double, lam_worst double, expected_rows double, bytes_out double")
