"""Invariants of codes, filters, rounds, linkage and studies."""

from __future__ import annotations

import hashlib
import hmac
import itertools

import pytest
from pyspark.sql import functions as F

from tests.conftest import MEDIUM, SMALL
from veiljoin import registry
from veiljoin.functions import sizing
from veiljoin.functions.keyedhash import TEST_KEY, QueryKey, hmac_code, message, short_code
from veiljoin.operators import attack, baselines, disclosure, filters, linkage
from veiljoin.plans import mediator
from veiljoin.queries import methods
from veiljoin.sources import identity, tables


def test_keyed_hash_known_answers(spark):
    for key in (b"query-key-42", b"k", b"x" * 100):
        for text in ("hello", "", "ä" * 70):
            got = spark.range(1).select(F.lower(F.hex(hmac_code(F.lit(text), QueryKey("t", key))))).first()[0]
            assert got == hmac.new(key, text.encode(), hashlib.sha256).hexdigest()
    assert "query" not in repr(TEST_KEY).replace("query_id", "")
    assert QueryKey.fresh("a") != QueryKey.fresh("a")


def test_messages_keep_parts_apart(spark):
    r = spark.sql("SELECT 'AB' a, 'C' b, 'A' c, 'BC' d, CAST(NULL AS STRING) e, '' f")
    x = r.select(message(F.col("a"), F.col("b")), message(F.col("c"), F.col("d")), message(F.col("a"), F.col("e")), message(F.col("a"), F.col("f"))).first()
    assert x[0] != x[1] and x[2] is None and x[3] is None


def test_codes_are_uniform(spark):
    n = {r["code"]: r["people"] for r in registry.queries()["code_uniformity"](spark, MEDIUM).collect()}
    want = sum(n.values()) / 16
    assert len(n) == 16 and sum((x - want) ** 2 / want for x in n.values()) < 37.7  # chi-square, 15 degrees, p = 0.001


@pytest.mark.parametrize("bits", [1, 9, 20, 60])
def test_no_false_negatives_and_forms_agree(spark, bits):
    p = methods.coded(spark, MEDIUM, bits)
    members = p.where("c_custkey % 10 = 0")
    a = filters.probe_list(p, filters.build_list(members), 2.0**bits).select("c_custkey")
    if bits <= 20:
        b = filters.probe_bitmap(p, filters.build_bitmap(members), 2.0**bits).select("c_custkey")
        assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0
    assert members.join(a, "c_custkey", "left_anti").count() == 0
    if bits == 9:
        passed, model = a.count(), sizing.expected_retrieval(1500, 512, 150, held=150)
        assert abs(passed - model) < 4 * (model * 0.75) ** 0.5
    if bits == 60:
        assert a.count() == members.count()


def test_simulations_agree_with_the_formulas(spark):
    r = registry.queries()["simulate_single_code"](spark, SMALL).first()
    assert abs(r["retrieved"] - r["expected"]) < 4 * (95163 * 0.905) ** 0.5 * 2
    got = {(x["layout"], x["l"]): x["share"] for x in registry.queries()["simulate_four_codes"](spark, SMALL).collect()}
    assert got["shared", 1] == pytest.approx(sizing.fp_any_of(1e6, 1e5, 4, "shared"), abs=0.005)
    assert got["per_rule", 1] == pytest.approx(sizing.fp_any_of(1e6, 1e5, 4, "per_rule"), abs=0.005)
    for j in (2, 3, 4):
        assert got["shared", j] == pytest.approx(sizing.fp_at_least(1e6, 1e5, 4, j), rel=0.05)
    assert 1 / got["shared", 4] == pytest.approx(84.65, rel=0.05)
    assert got["per_rule", 4] < 3e-4


@pytest.mark.parametrize("bits,replicas,predicate", list(itertools.product([1, 5, 12, None], [0, 50], ["o_totalprice > 300000"])))
def test_answer_never_depends_on_width_or_replicas(spark, bits, replicas, predicate):
    from veiljoin.sources import sites

    e = tables.load(spark, SMALL, "events").select("event_id", "user_id", "event_type", "value")
    o = tables.load(spark, SMALL, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    es = mediator.tokenise(sites.scatter(e, "event_id", 8, replicas), "user_id", TEST_KEY)
    os_ = mediator.tokenise(sites.scatter(o, "o_orderkey", 4, replicas), "o_custkey", TEST_KEY)
    members = mediator.cohort(mediator.select_round(es, F.expr("event_type = 'error' and value > 50")))
    policy = spark.createDataFrame([(s, bits if s else None) for s in range(4)], "site_id int, bits int")
    back = mediator.semi_join_round(os_, members, policy, F.expr(predicate))
    got = mediator.dedupe(mediator.exact_match(back, members)).count()
    truth = o.where(predicate).join(e.where("event_type = 'error' and value > 50").select(F.col("user_id").alias("o_custkey")).distinct(), "o_custkey", "left_semi").count()
    assert got == truth
    assert not {"user_id", "o_custkey"} & set(back.columns)


def test_empty_cohort(spark):
    p = methods.coded(spark, SMALL, 9)
    none = p.where("1 = 0")
    assert filters.probe_list(p, filters.build_list(none), 512).count() == 0
    assert filters.stats(filters.build_bitmap(none), 512).first()["used"] == 0


def test_linkage(spark):
    c = tables.load(spark, MEDIUM, "customer")
    clean = identity.rule_codes(identity.clean(c), identity.RULES_OR4, TEST_KEY).withColumnRenamed("truth_id", "id")
    true = c.select(F.col("c_custkey").alias("left_id"), F.col("c_custkey").alias("right_id"))
    same = linkage.accuracy(linkage.match_any(clean, clean), true).first()
    assert same["sensitivity"] == 1.0
    one = registry.queries()["link_rule_single"](spark, MEDIUM).first()
    every = registry.queries()["link_rules_or4"](spark, MEDIUM).first()
    per = registry.queries()["link_accuracy"](spark, MEDIUM).collect()
    assert one["sensitivity"] < 0.70 < every["sensitivity"]
    assert all(every["sensitivity"] >= r["sensitivity"] for r in per)
    assert every["fp"] <= 3
    coarse = registry.queries()["link_rule_coarse"](spark, MEDIUM).first()
    assert coarse["fp"] > 500  # too little entropy
    missed = registry.queries()["link_missed_share"](spark, MEDIUM).agg((F.sum("missed") / F.sum("people")).alias("s")).first()["s"]
    assert missed > 0.30
    total = registry.queries()["link_gamma16"](spark, MEDIUM).agg(F.sum("pairs").alias("n")).first()["n"]
    assert total == every["tp"] + every["fp"]


def test_rare_values_have_higher_ratios(spark):
    r = registry.queries()["attack_rare_values"](spark, MEDIUM).orderBy("c").collect()
    assert r[0]["lam"] > 10 * r[-1]["lam"]


def test_phonetic_classes(spark):
    got = {r["first_name"]: r["code"] for r in registry.queries()["fn_nysiis"](spark, SMALL).collect()}
    assert got["JOHN"] == got["JON"] == "JAN"


def test_dilution_bounds_the_match(spark):
    r = {x["is_case"]: x["people"] for x in registry.queries()["flt_dilute"](spark, MEDIUM).collect()}
    assert r[True] <= (r[True] + r[False]) / 2


def test_bloom_with_more_hashes_is_more_selective(spark):
    r = {x["hashes"]: x for x in registry.queries()["bloom_multi_hash"](spark, MEDIUM).collect()}
    assert all(x["members"] == 150 for x in r.values())
    assert r[1]["passed"] > r[2]["passed"] > r[4]["passed"] >= 150


def test_study_counts(spark):
    r = registry.queries()["study_cohort"](spark, MEDIUM).first()
    assert (r["exposed"], r["with_outcome"], r["diseased"]) == (367, 84, 78)
    r = registry.queries()["agg_two_by_two"](spark, MEDIUM).first()
    assert (r["a"], r["b"], r["c"], r["d"]) == (41, 77, 454, 928)
    r = {x["followed"]: x["persons"] for x in registry.queries()["study_temporal_pattern"](spark, MEDIUM).collect()}
    assert r == {True: 42, False: 33}


def test_fusion_strategies_agree(spark):
    assert len({registry.queries()[f"fusion_{s}"](spark, SMALL).first()[0] for s in ("filter", "semijoin", "adaptive")}) == 1


def test_release_has_no_code_and_no_small_cell(spark):
    r = registry.queries()["disclose_min_cell"](spark, MEDIUM)
    assert "token" not in r.columns and r.where("people < 5").count() == 0
    d = spark.createDataFrame([(1, "Ab1", "x@y.example")], "id int, code string, text string")
    assert disclosure.scrub(d, ("id",), ("code",), (), ("text",)).first() == ("Xxn", "<email>")


def test_fresh_keys_cannot_be_linked(spark):
    assert {r["keys"]: r["identified"] for r in registry.queries()["attack_key_reuse"](spark, SMALL).collect()}["fresh key"] == 0


def test_trust_sweep_follows_the_ratio(spark):
    rows = registry.queries()["trust_sweep"](spark, MEDIUM).orderBy("target").collect()
    outsiders = [r["rows_back"] - 150 for r in rows]
    assert outsiders == sorted(outsiders, reverse=True)
    for r, o in zip(rows, outsiders):
        assert o / 1350 == pytest.approx(1 / r["target"], abs=0.1)


def test_sketches_are_close(spark):
    q = registry.queries()
    r = q["agg_approx_distinct"](spark, MEDIUM).first()
    assert r["about"] == pytest.approx(r["exactly"], rel=0.1)
    assert q["agg_hll"](spark, MEDIUM).first()["about"] == pytest.approx(1500, rel=0.05)
    assert q["agg_kll"](spark, MEDIUM).first()["about"] == pytest.approx(q["agg_kll"](spark, MEDIUM).first()["exactly"], rel=0.1)


def test_late_rows_are_dropped(spark):
    r = registry.queries()["stream_late_rows"](spark, SMALL).first()
    total = tables.load(spark, SMALL, "events").count()
    assert 0 < r["counted"] < total


def test_plans(spark):
    def plan(df):
        return df._jdf.queryExecution().executedPlan().toString()

    semi = plan(registry.queries()["flt_probe_list"](spark, SMALL))
    assert "BroadcastHashJoin" in semi and "LeftSemi" in semi and "BatchEvalPython" not in semi
    seed = plan(registry.queries()["flt_event_class_value"](spark, SMALL))
    assert "EqualTo(event_type,error)" in seed and "GreaterThan(value,150.0)" in seed
    assert "props" not in seed.split("ReadSchema")[1]


def test_schema_is_checked(spark):
    tables.validate(tables.load(spark, SMALL, "nation"), "nation")
    with pytest.raises(ValueError):
        tables.validate(tables.load(spark, SMALL, "nation").drop("n_name"), "nation")


def test_short_code_limits():
    for bits in (0, 61):
        with pytest.raises(ValueError):
            short_code(F.lit(None) if False else None, bits)


def test_baseline_exchanges(spark):
    r = {x["exchange"]: x["passed"] for x in registry.queries()["baseline_exchanges"](spark, MEDIUM).collect()}
    assert r["clear"] == r["unkeyed"] == r["full_width"] == 150 < r["short_code"] < r["select_all"] == 1500


def test_tuple_lists_hardly_name_outsiders(spark):
    assert attack and baselines
    got = registry.queries()["attack_tuple_lists"](spark, SMALL).first()["listed"]
    any_rule = registry.queries()["flt_multi_shared"](spark, SMALL).count()
    assert got < any_rule


def test_network_audit_and_coverage(spark):
    from veiljoin.plans.network import Network
    from veiljoin.sources import sites

    e = sites.scatter(tables.load(spark, SMALL, "events").select("event_id", "user_id", "event_type", "value"), "event_id", 8)
    q = Network(spark, e, "user_id", sites.policy(spark)).query("q")
    cohort = q.select("event_type = 'error' and value > 50")
    facts = q.semi_join(cohort)
    assert facts.select("token").distinct().count() == cohort.count() == 15
    a = {r["site_id"]: r for r in q.audit().collect()}
    assert len(a) == 8 and a[7]["action"] == "ship_all"
    out = q.release(facts, ["event_type"], {"facts": F.count("*")}, 1)
    assert "token" not in out.columns and {r["sites_asked"] for r in out.collect()} == {8}


def test_sql_functions_match_python(spark):
    from veiljoin.functions.sql import register

    assert len(register(spark)) == 8
    r = spark.sql("SELECT vj_range_for(2D, 1e5D, 1D) a, vj_fp_min(1e9D, 1e6D, 1e5D) b, vj_fp_min(1e6D, 1e6D, 1e5D) c, vj_fp_all_of(1e6D, 1e5D, 4D, 4D) d").first()
    assert r["a"] == pytest.approx(sizing.range_for(2, 1e5)) and r["b"] == pytest.approx(sizing.fp_min(1e9, 1e6, 1e5)) and r["c"] is None
    assert r["d"] == pytest.approx(sizing.fp_all_of(1e6, 1e5, 4, 4))
    inner, outer = TEST_KEY.pads()
    got = spark.sql(f"SELECT lower(hex(vj_hmac('hello', X'{inner.hex()}', X'{outer.hex()}'))) h, vj_short_code(vj_hmac('hello', X'{inner.hex()}', X'{outer.hex()}'), 20) c").first()
    assert got["h"] == "e4b179bfd04e5aa4591828abbe291cdd0ffed6a08f4edc91f7c8172ac5b450dd" and got["c"] == 936727


def test_classes_cover_all_customers(spark):
    g = methods._registry(spark, MEDIUM).collect()
    parent = {r["id"]: r["id"] for r in g}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    first = {}
    for r in g:
        a, b = find(r["id"]), find(first.setdefault((r["rule_id"], bytes(r["code"])), r["id"]))
        parent[max(a, b)] = min(a, b)
    got = {r["id"]: r["class"] for r in registry.queries()["link_components"](spark, MEDIUM).collect()}
    people = {r["c_custkey"] for r in tables.load(spark, MEDIUM, "customer").collect()}
    assert {i // 10 for i in got} == people and got == {i: find(i) for i in parent}


def test_json_roundtrip_writes_all_events(spark, tmp_path, monkeypatch):
    from veiljoin.queries import basics

    monkeypatch.setattr(basics, "scratch_dir", lambda *_: str(tmp_path))
    events = tables.load(spark, SMALL, "events")
    got = registry.queries()["src_csv_json_roundtrip"](spark, SMALL).collect()
    assert {r["event_n"] for r in got} == {events.count()}
    assert spark.read.schema("event_id bigint").json(f"{tmp_path}/events").count() == events.count()


def test_trust_sweep_takes_its_cohort_from_the_table(spark):
    m = tables.load(spark, SMALL, "customer").where("c_custkey % 10 = 0").count()
    got = {r["target"]: r["n"] for r in registry.queries()["trust_sweep"](spark, SMALL).collect()}
    assert got == {x: int(round(sizing.range_for(x, m))) for x in got} and m != 150


def test_sites_without_a_filter_never_get_codes(spark):
    """Under every strategy a site that may not have a filter sends what it has, and no code goes out to it."""
    from veiljoin.plans import mediator

    rows = [(s, bytes([p]) * 32, c) for p in range(60) for s in range(3) for c in ("a", "b") if c == "b" or p < 20]
    d = spark.createDataFrame(rows, "site_id int, token binary, c string")
    conditions = {c: d.where(f"c = '{c}'") for c in "ab"}
    closed = [{"site_id": s, "trust": "none", "target_lam": 1.0, "filter_allowed": False} for s in range(3)]
    for strategy in ("filter", "semijoin", "adaptive"):
        members, log = mediator.fusion(conditions, strategy, closed, row_bytes=10.0)
        assert members.count() == 20 and [x["condition"] for x in log] == ["a", "b"]
        assert log[1]["rows"] == 180 and log[1]["bytes"] == 1800.0  # all rows, and not a byte of a filter
    opened = [p | {"trust": "trusted", "target_lam": 10.0, "filter_allowed": p["site_id"] > 0} for p in closed]
    _, log = mediator.fusion(conditions, "semijoin", opened, row_bytes=10.0)
    assert 60 + 2 * 20 <= log[1]["rows"] < 180


def test_rounds_take_any_names_of_facts(spark):
    """Facts called code, bits and bucket pass through rounds and probes unharmed."""
    from veiljoin.operators import filters
    from veiljoin.plans import mediator

    d = spark.createDataFrame([(s, bytes([p]) * 32, f"E{p}", 7, 9) for p in range(40) for s in (0, 1)], "site_id int, token binary, code string, bits int, bucket int")
    members = d.where("code in ('E3', 'E5')").select("token").distinct()
    policy = spark.createDataFrame([(0, 8), (1, None)], "site_id int, bits int")
    back = mediator.semi_join_round(d, members, policy)
    assert back.columns == d.columns and {(r["code"], r["bits"], r["bucket"]) for r in mediator.exact_match(back, members).collect()} == {("E3", 7, 9), ("E5", 7, 9)}
    site = spark.createDataFrame([(c, "x", "y") for c in range(50)], "code long, bucket string, bits string")
    hit = filters.probe_bitmap(site, filters.build_bitmap(site.where("code % 7 = 0").select("code")), 64)
    assert {r["code"] for r in hit.collect()} == set(range(0, 50, 7)) and sorted(hit.columns) == ["bits", "bucket", "code"]


def test_an_empty_cohort_ends_the_plan(spark):
    from veiljoin.plans import mediator, planner
    from veiljoin.plans.network import Network
    from veiljoin.sources import sites

    assert planner.policy(0, 1000, "trusted", 0).action == planner.SKIP
    d = spark.createDataFrame([(0, b"a" * 32)], "site_id int, token binary")
    members, log = mediator.fusion({"none": d.where("site_id > 5"), "all": d}, "adaptive", [{"site_id": 0, "trust": "trusted", "target_lam": 10.0, "filter_allowed": True}])
    assert members.count() == 0 and len(log) == 1
    rows = spark.createDataFrame([(s, p, p) for s in range(8) for p in range(50)], "site_id int, person int, v int")
    q = Network(spark, rows, "person", sites.policy(spark)).query("x")
    assert q.semi_join(q.select("v > 1000")).count() == 0 and {r["action"] for r in q.audit().collect()} == {planner.SKIP}


def test_a_site_keeps_one_width(spark):
    from veiljoin.plans.network import Network
    from veiljoin.sources import sites

    rows = spark.createDataFrame([(s, p, p) for s in range(8) for p in range(3000)], "site_id int, person int, v int")
    q = Network(spark, rows, "person", sites.policy(spark)).query("x")
    for most in (300, 20):
        assert q.semi_join(q.select(f"v < {most}"), row_bytes=1e6).count() == most
    widths = {}
    for r in q.audit().where("action = 'filter'").collect():
        widths.setdefault(r["site_id"], set()).add(r["bits"])
    assert widths and all(len(w) == 1 for w in widths.values())


def test_mediated_studies_hold_no_clear_key(spark):
    from tests.conftest import SMALL
    from veiljoin.functions.keyedhash import TEST_KEY
    from veiljoin.plans import studies

    m = studies.Mediated(spark, SMALL, TEST_KEY)
    clear = {"o_custkey", "c_custkey", "truth_id", "c_name", "first_name", "last_name", "number", "birth_date"}
    for q in (m.orders, m.outcomes, m.registry):
        assert "token" in q.sites.columns and not clear & set(q.sites.columns)
    assert not clear & set(m.cohort().columns) and not clear & set(m.case_control().columns)


def test_tokens_cost_no_exchange(spark):
    from veiljoin.functions.keyedhash import TEST_KEY
    from veiljoin.plans import mediator

    d = mediator.tokenise(spark.range(1000).withColumnRenamed("id", "p").withColumn("site_id", F.lit(0)), "p", TEST_KEY)
    assert "Exchange" not in d._jdf.queryExecution().executedPlan().toString()


def test_outcomes_are_counted_as_pairs_would_be(spark):
    """Against all pairs formed, with missing and repeated values in every field, on either side alone too."""
    rows = lambda seed, n: [tuple(None if (x := (i * 7919 + seed * 104729 + j * 31) ** 2 // 97 % m) == m - 1 else x for j, m in enumerate((41, 4, 3, 5, 37))) for i in range(n)]
    fields = ["id", "p", "q", "r", "num"]
    a, b = (spark.createDataFrame(rows(s, n), ", ".join(f"{f} int" for f in fields)) for s, n in ((1, 90), (2, 70)))
    blocks = [("p",), ("num",), ("q", "r")]
    j = a.alias("a").join(b.alias("b"), F.expr("a.p = b.p or a.num = b.num or (a.q = b.q and a.r = b.r)"))
    same = [(F.col(f"a.{f}") == F.col(f"b.{f}")).alias(f) for f in fields]
    want = j.select(*same, F.when(F.expr("a.p = b.p"), F.col("a.p")).alias("value")).groupBy(*fields, "value").agg(F.count("*").alias("pairs"))
    got = lambda by, rare: linkage.outcome_counts(a, b, fields, blocks, rare, by)
    plain = sorted(map(tuple, want.collect()), key=str)
    assert len(plain) > 60
    for rare in (["num", "id"], ["id"], []):
        assert sorted(map(tuple, got("p", rare).collect()), key=str) == plain
    bare = want.groupBy(*fields).agg(F.sum("pairs").alias("pairs"))
    assert sorted(map(tuple, got(None, ["num", "id"]).collect()), key=str) == sorted(map(tuple, bare.collect()), key=str)
    for x, y in ((a.limit(0), b), (a, b.limit(0))):
        assert linkage.outcome_counts(x, y, fields, blocks, ["num", "id"]).collect() == []


def _most_joined(spark, run) -> int:
    """The most rows that a join gave in what ``run`` executes."""
    store = spark._jsparkSession.sharedState().statusStore()
    ids = lambda: {e.apply(i).executionId() for e in [store.executionsList()] for i in range(e.size())}
    before, most = ids(), 0
    run()
    for e in ids() - before:
        values, nodes = store.executionMetrics(e), store.planGraph(e).allNodes()
        for node in (nodes.apply(i) for i in range(nodes.size())):
            for m in (node.metrics().apply(i) for i in range(node.metrics().size())):
                if "Join" in node.name() and m.name() == "number of output rows" and values.contains(m.accumulatorId()):
                    most = max(most, int(values.apply(m.accumulatorId()).replace(",", "")))
    return most


@pytest.mark.parametrize("name", ["attack_fs_threshold", "link_fs_estimate", "link_fs_fixed_weights", "link_fs_frequency"])
def test_common_values_make_no_pairs(spark, monkeypatch, name):
    """1,500 people alike in all but number are 2,250,000 pairs, all accepted; joins give rows in proportion to people."""
    alike = {"first_name": F.lit("JOHN"), "last_name": F.lit("SMITH"), "birth_date": F.lit("1970-05-06").cast("date")}
    for side in ("clean", "corrupt"):
        monkeypatch.setattr(identity, side, lambda c, make=getattr(identity, side): make(c).withColumns(alike))
    rows = []
    assert 1500 <= _most_joined(spark, lambda: rows.extend(registry.queries()[name](spark, MEDIUM).collect())) < 15_000
    if "tp" in rows[0]:
        assert tuple(rows[0]) == (1500, 1500 * 1499)
