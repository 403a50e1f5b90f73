"""The mediator's rounds.  Its functions see tokens and facts, never a key or an identity.

Site rows have site_id, token (full code, 32 bytes) and facts.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keyedhash import PREFIX_BITS, QueryKey, hmac_code, message, prefix
from ..operators import filters
from ..sources.scratch import cut
from . import planner


def tokenise(rows: DataFrame, person: str, key: QueryKey) -> DataFrame:
    """At the sites: the person column becomes its token.  A hash in place costs less than a shuffle to hash each person once."""
    return rows.withColumn("token", hmac_code(message(F.lit("person"), F.col(person)), key)).drop(person)


def select_round(sites: DataFrame, predicate: Column, facts: list[str] | None = None) -> DataFrame:
    """All sites evaluate a predicate and send tokens with the requested facts."""
    return sites.where(predicate).select("site_id", "token", *(facts or []))


def cohort(selected: DataFrame) -> DataFrame:
    """Distinct tokens: replicas and repeats must not count twice, or the filter is mis-sized."""
    return selected.select("token").where("token is not null").distinct()


def semi_join_round(sites: DataFrame, members: DataFrame, policy: DataFrame, predicate: Column | None = None) -> DataFrame:
    """Every site probes a filter of its own width, applies the predicate, and sends what passes.

    ``policy``: site_id, bits - null bits mean no filter: all rows that match are sent.  One
    list holds the members' codes for each distinct width; leading bits nest.
    """
    own = policy.select("site_id", F.col("bits").alias("_vj_bits"))
    widths = [r[0] for r in own.select("_vj_bits").where("_vj_bits is not null").distinct().orderBy("_vj_bits").collect()]  # one row per width, at most 60
    rows = (sites if predicate is None else sites.where(predicate)).join(F.broadcast(own), "site_id")
    shipped = rows.where("_vj_bits is null").drop("_vj_bits")
    if not widths:
        return shipped
    p = F.array(*[F.struct(F.lit(b).alias("_vj_bits"), F.shiftrightunsigned(prefix(F.col("token")), PREFIX_BITS - b).alias("_vj_code")) for b in widths])
    flt = members.select(F.explode(p).alias("x")).select("x.*").distinct()
    code = F.coalesce(*[F.when(F.col("_vj_bits") == b, F.shiftrightunsigned(prefix(F.col("token")), PREFIX_BITS - b)) for b in widths])
    probed = rows.where("_vj_bits is not null").withColumn("_vj_code", code)
    passed = probed.join(filters.bounded(flt, sum(2.0**b for b in widths)), ["_vj_bits", "_vj_code"], "left_semi")
    return passed.drop("_vj_bits", "_vj_code").unionByName(shipped)


def exact_match(returned: DataFrame, members: DataFrame) -> DataFrame:
    """Discards false hits on full codes."""
    return returned.join(members.select("token"), "token", "left_semi")


def dedupe(rows: DataFrame) -> DataFrame:
    """One row per fact, however many sites hold it."""
    return rows.drop("site_id").distinct()


def fusion(conditions: dict[str, DataFrame], strategy: str, policy: list[dict], row_bytes: float = 1000.0) -> tuple[DataFrame, list[dict]]:
    """Tokens that meet every condition, each possibly at any site; and the rounds: condition, m, rows and bytes.

    ``filter``: every condition is selected everywhere, then intersected.  ``semijoin``: the
    rarest condition is selected, each further one is probed with the cohort so far, at
    every site that may have a filter.  ``adaptive``: the same order, but a site gets a filter
    only where its codes cost less than the rows that it would send.  A site for which no
    filter is allowed sends what it has, under every strategy, and never receives codes.
    A site has one width per query; later rounds reuse it.  An empty cohort ends the plan.
    All strategies give the same set, since the last step is on full codes.

    ``policy``: one dictionary per site (site_id, trust, target_lam, filter_allowed).
    Driver round trips: a count per condition and site, and the cohort's size per round.
    """
    spark = next(iter(conditions.values())).sparkSession
    every = reduce(DataFrame.unionByName, [c.select("site_id", "token", F.lit(n).alias("condition")) for n, c in conditions.items()])
    have = {(r["condition"], r["site_id"]): r for r in every.groupBy("condition", "site_id").agg(F.count("*").alias("n"), F.count_distinct("token").alias("people")).collect()}
    sizes = {r["condition"]: r["m"] for r in every.groupBy("condition").agg(F.count_distinct("token").alias("m")).collect()}
    order = planner.order_conditions({n: sizes.get(n, 0) for n in conditions})
    rows_at = lambda name, site: have[name, site]["n"] if (name, site) in have else 0
    shipped = sum(rows_at(order[0], p["site_id"]) for p in policy)
    members = cut(cohort(conditions[order[0]]), "cohort")
    log = [{"condition": order[0], "m": sizes.get(order[0], 0), "rows": shipped, "bytes": shipped * row_bytes}]
    width: dict[int, int | None] = {}
    for name in order[1:]:
        m = log[-1]["m"]
        if m == 0:
            break
        sent = 0.0
        for p in policy:
            site, at = p["site_id"], have.get((name, p["site_id"]))
            if strategy == "filter" or not p["filter_allowed"]:
                width[site] = None
            elif site not in width:
                # a predicate leaves ``people`` at the site; without a cost of rows, a filter always pays
                plan = planner.policy(site, at["people"] if at else 0, p["trust"], m, row_bytes=row_bytes * (at["n"] / at["people"] if at else 1) if strategy == "adaptive" else 1e12, target=p["target_lam"])
                if plan.action == planner.FILTER:
                    width[site] = plan.bits
            if width.get(site):
                sent += planner.sizing.transfer_cost(2.0 ** width[site], m, 1, 0.0, 1.0, row_bytes)["filter"]
        widths = spark.createDataFrame([(p["site_id"], width.get(p["site_id"])) for p in policy], "site_id int, bits int")
        back = cut(semi_join_round(conditions[name].select("site_id", "token"), members, widths), "round")
        rows = back.count()
        members = cut(cohort(exact_match(back, members)), "cohort")
        log.append({"condition": name, "m": members.count(), "rows": rows, "bytes": rows * row_bytes + sent})
    return members, log
