"""Keyed codes, filters, sizing, linkage, mediated execution, attacks, studies and releases."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import sizing
from ..functions.keyedhash import PREFIX_BITS, TEST_KEY, QueryKey, hmac_code, message, plain_hash, prefix, ranged_code, short_code
from ..operators import attack, baselines, disclosure, entropy, filters, linkage
from ..functions.phonetic import chain
from ..functions.sql import register
from ..plans import mediator, planner, studies
from ..plans.network import Network
from ..sources import identity, sites
from ..sources.scratch import cut
from ..sources.tables import load
from . import query

OTHER_KEY = QueryKey("other", b"another-query-key")
_MSG = identity.message_sql("'person'", "c_custkey")
_HEX = identity.hmac_sql(_MSG, TEST_KEY)
_P60 = "('0x' || substr(hex, 1, 15))::BIGINT"
_CODES = f"SELECT c_custkey, hex, {_P60} AS p FROM (SELECT c_custkey, {_HEX} AS hex FROM customer)"


def people(spark: SparkSession, sf_dir: str) -> DataFrame:
    """c_custkey and full code of every customer."""
    return load(spark, sf_dir, "customer").select("c_custkey", hmac_code(message(F.lit("person"), F.col("c_custkey")), TEST_KEY).alias("token"))


def coded(spark: SparkSession, sf_dir: str, bits: int = 9) -> DataFrame:
    return people(spark, sf_dir).withColumn("code", short_code(F.col("token"), bits))


# codes -------------------------------------------------------------------------------------


@query(f"SELECT c_custkey, hex AS code FROM ({_CODES})")
def hmac_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return people(spark, sf_dir).select("c_custkey", F.lower(F.hex("token")).alias("code"))


@query(f"SELECT m AS text, {identity.hmac_sql('m', TEST_KEY)} AS code FROM (SELECT unnest(['hello', '', 'a', 'Grüße']) AS m)")
def hmac_known_answer(spark: SparkSession, sf_dir: str) -> DataFrame:
    texts = spark.range(1).select(F.explode(F.array(*[F.lit(x) for x in ("hello", "", "a", "Grüße")])).alias("text"))
    return texts.select("text", F.lower(F.hex(hmac_code(F.col("text"), TEST_KEY))).alias("code"))


_WIDTHS = (4, 9, 16, 20)


@query(f"SELECT c_custkey, {', '.join(f'p >> {PREFIX_BITS - b} AS b{b}' for b in _WIDTHS)} FROM ({_CODES})")
def code_leading(spark: SparkSession, sf_dir: str) -> DataFrame:
    return people(spark, sf_dir).select("c_custkey", *[short_code(F.col("token"), b).alias(f"b{b}") for b in _WIDTHS])


@query(f"SELECT c_custkey, {', '.join(f'(({chr(39)}0x{chr(39)} || right(hex, 15))::BIGINT & {(1 << b) - 1}) AS b{b}' for b in _WIDTHS)} FROM ({_CODES})")
def code_trailing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return people(spark, sf_dir).select("c_custkey", *[short_code(F.col("token"), b, "trailing").alias(f"b{b}") for b in _WIDTHS])


@query(f"SELECT c_custkey, p % 1000 AS n1000, p % 1000000 AS n1000000 FROM ({_CODES})")
def code_ranged(spark: SparkSession, sf_dir: str) -> DataFrame:
    return people(spark, sf_dir).select("c_custkey", ranged_code(F.col("token"), 1000).alias("n1000"), ranged_code(F.col("token"), 1_000_000).alias("n1000000"))


@query(f"SELECT code, count(*) AS people FROM (SELECT p >> {PREFIX_BITS - 4} AS code FROM ({_CODES})) GROUP BY code")
def code_uniformity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return coded(spark, sf_dir, 4).groupBy("code").agg(F.count("*").alias("people"))


# filters: 150 of 1,500 people are members, 9 bits ------------------------------------------

BITS = 9
N = 1 << BITS
_M = f"(SELECT DISTINCT p >> {PREFIX_BITS - BITS} AS code FROM ({_CODES}) WHERE c_custkey % 10 = 0)"
_M2 = f"(SELECT DISTINCT p >> {PREFIX_BITS - BITS} AS code FROM ({_CODES}) WHERE c_custkey % 10 = 1)"
_S = f"(SELECT c_custkey, p >> {PREFIX_BITS - BITS} AS code FROM ({_CODES}))"


def _members(spark: SparkSession, sf_dir: str, rest: int = 0) -> DataFrame:
    return coded(spark, sf_dir, BITS).where(F.col("c_custkey") % 10 == rest)


@query(f"SELECT code FROM {_M}")
def flt_list_build(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filters.build_list(_members(spark, sf_dir))


def _positions(spark: SparkSession, flt: DataFrame) -> DataFrame:
    """Set codes of a narrow bit field as rows."""
    codes = flt.select(F.explode(F.sequence(F.lit(0), F.lit(N - 1))).alias("code"), "bucket", "bits").where(F.bitmap_bucket_number(F.col("code") + 1) == F.col("bucket"))
    return codes.where(filters.bit_is_set(F.col("bits"), F.bitmap_bit_position(F.col("code") + 1))).select(F.col("code").cast("long").alias("code"))


@query(f"SELECT code FROM {_M}")
def flt_bitmap_build(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _positions(spark, filters.build_bitmap(_members(spark, sf_dir)))


@query(f"SELECT count(*) AS used, round(count(*) / {N}.0, 6) AS share, {N / 8}::DOUBLE AS bytes_bitmap FROM {_M}")
def flt_bitmap_popcount(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filters.stats(filters.build_bitmap(_members(spark, sf_dir)), N).select("used", F.round("share", 6).alias("share"), "bytes_bitmap")


@query(f"SELECT c_custkey FROM {_S} WHERE code IN (SELECT code FROM {_M})")
def flt_probe_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filters.probe_list(coded(spark, sf_dir, BITS), filters.build_list(_members(spark, sf_dir)), N).select("c_custkey")


@query(f"SELECT c_custkey FROM {_S} WHERE code IN (SELECT code FROM {_M})")
def flt_probe_bitmap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filters.probe_bitmap(coded(spark, sf_dir, BITS), filters.build_bitmap(_members(spark, sf_dir)), N).select("c_custkey")


@query(f"SELECT code FROM {_M} UNION SELECT code FROM {_M2}")
def flt_merge_or(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = (filters.build_bitmap(_members(spark, sf_dir, r)) for r in (0, 1))
    return _positions(spark, filters.merge(a, b, "or"))


@query(f"SELECT code FROM {_M} INTERSECT SELECT code FROM {_M2}")
def flt_merge_and(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = (filters.build_bitmap(_members(spark, sf_dir, r)) for r in (0, 1))
    return _positions(spark, filters.merge(a, b, "and"))


@query(f"SELECT DISTINCT p >> {PREFIX_BITS - 6} AS code FROM ({_CODES}) WHERE c_custkey % 10 = 0")
def flt_fold_narrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filters.fold(filters.build_list(_members(spark, sf_dir)), BITS, 6)


@query(f"SELECT c_custkey % 10 = 0 AS is_case, count(*) AS people FROM {_S} WHERE code IN (SELECT code FROM {_M} UNION SELECT code FROM {_M2}) AND c_custkey % 10 < 2 GROUP BY 1")
def flt_dilute(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cases and controls one to one: of those known to match, at most half are cases."""
    flt = filters.dilute(_members(spark, sf_dir, 0), _members(spark, sf_dir, 1))
    hit = filters.probe_list(coded(spark, sf_dir, BITS).where(F.col("c_custkey") % 10 < 2), flt, N)
    return hit.groupBy((F.col("c_custkey") % 10 == 0).alias("is_case")).agg(F.count("*").alias("people"))


_RC = f"(SELECT truth_id, rule_id, code, ('0x' || substr(code, 1, 15))::BIGINT >> {PREFIX_BITS - 11} AS c FROM ({identity.rule_codes_sql('(' + identity.clean_sql() + ')', identity.RULES_OR4, TEST_KEY)}))"


def _rule_codes(spark: SparkSession, sf_dir: str, rules=identity.RULES_OR4, bits: int = 11, people: DataFrame | None = None) -> DataFrame:
    p = identity.clean(load(spark, sf_dir, "customer")) if people is None else people
    codes = identity.rule_codes(p, rules, TEST_KEY).withColumnRenamed("code", "full")
    return codes.withColumn("code", short_code(F.col("full"), bits))


def _multi_sql(by: str) -> str:
    return f"SELECT truth_id, count(DISTINCT rule_id) AS hits FROM {_RC} s WHERE EXISTS (SELECT 1 FROM {_RC} f WHERE f.truth_id % 10 = 0 AND f.c = s.c{by}) GROUP BY truth_id"


@query(_multi_sql(""))
def flt_multi_shared(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = _rule_codes(spark, sf_dir)
    return filters.probe_multi(c, filters.build_multi(c.where("truth_id % 10 = 0"), "shared"), 1 << 11, "shared", "truth_id")


@query(_multi_sql(" AND f.rule_id = s.rule_id"))
def flt_multi_per_rule(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = _rule_codes(spark, sf_dir)
    return filters.probe_multi(c, filters.build_multi(c.where("truth_id % 10 = 0"), "per_rule"), 4 << 11, "per_rule", "truth_id")


_BLOOM = f"""WITH c AS (SELECT c_custkey, p & {(1 << 50) - 1} AS a, (('0x' || right(hex, 15))::BIGINT | 1) & {(1 << 50) - 1} AS b FROM ({_CODES})),
e AS (SELECT c_custkey, h, (a + i * b) % 2048 AS pos FROM c, (SELECT unnest([1, 2, 4]) AS h), (SELECT unnest(range(4)) AS i) WHERE i < h), f AS (SELECT DISTINCT h, pos FROM e WHERE c_custkey % 10 = 0),
k AS (SELECT h, c_custkey FROM e JOIN f USING (h, pos) GROUP BY ALL HAVING count(*) = h)
SELECT h AS hashes, count(*) AS passed, count(*) FILTER (WHERE c_custkey % 10 = 0) AS members FROM k GROUP BY h"""


@query(_BLOOM)
def bloom_multi_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classical filter with 1 to 4 hash functions: more of them buy selectivity and lose privacy."""
    p, out = people(spark, sf_dir), None
    members = p.where("c_custkey % 10 = 0")
    for h in (1, 2, 4):
        hit = baselines.bloom_probe(p, baselines.bloom(members, 2048, h), 2048, h, "c_custkey")
        one = hit.agg(F.lit(h).alias("hashes"), F.count("*").alias("passed"), F.count_if(F.col("c_custkey") % 10 == 0).alias("members"))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"SELECT 'clear' AS exchange, count(*) AS passed FROM customer WHERE c_custkey % 10 = 0 UNION ALL SELECT 'unkeyed', count(*) FROM customer WHERE c_custkey % 10 = 0 UNION ALL SELECT 'full_width', count(*) FROM customer WHERE c_custkey % 10 = 0 UNION ALL SELECT 'short_code', count(*) FROM {_S} WHERE code IN (SELECT code FROM {_M}) UNION ALL SELECT 'select_all', count(*) FROM customer")
def baseline_exchanges(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = coded(spark, sf_dir, BITS)
    c = p.where("c_custkey % 10 = 0")
    runs = {
        "clear": baselines.clear_exchange(p, c, "c_custkey"), "unkeyed": baselines.unkeyed_exchange(p, c, message(F.lit("person"), F.col("c_custkey"))),
        "full_width": baselines.full_width(p, c), "short_code": filters.probe_list(p, filters.build_list(c), N), "select_all": baselines.select_all(p, F.lit(True)),
    }
    return reduce(DataFrame.unionByName, [d.agg(F.lit(k).alias("exchange"), F.count("*").alias("passed")) for k, d in runs.items()])


# sizing ------------------------------------------------------------------------------------

_OCC = "(CASE WHEN n <= 1 THEN 1.0 ELSE 1 - exp({k} * m * ln(1 - 1.0::DOUBLE / n)) END)"
_GRID = "SELECT n::DOUBLE AS n, m::DOUBLE AS m FROM (SELECT unnest([16, 512, 4096, 65536, 1000000, 1048576, 16777216]) AS n), (SELECT unnest([1, 10, 150, 1000, 100000]) AS m)"


def _grid(spark: SparkSession) -> DataFrame:
    n = F.explode(F.array(*[F.lit(float(x)) for x in (16, 512, 4096, 65536, 1_000_000, 1 << 20, 1 << 24)]))
    m = F.explode(F.array(*[F.lit(float(x)) for x in (1, 10, 150, 1000, 100_000)]))
    return spark.range(1).select(n.alias("n")).select("n", m.alias("m"))


@query(f"SELECT n, m, round(occ, 6) AS occ, CASE WHEN occ > 1e-3 THEN round(1 / occ, 6) END AS lam, round(1e6 * occ, 3) AS retrieved, CASE WHEN 1e6 * occ >= m THEN round((1e6 * occ - m) / (1e6 - m), 6) END AS fp_min FROM (SELECT n, m, {_OCC.format(k=1)} AS occ FROM ({_GRID})) WHERE occ > 1e-4")
def sizing_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    occ = sizing.occupancy_col(F.col("n"), F.col("m"))
    g = _grid(spark).withColumn("o", occ).where("o > 1e-4")
    return g.select("n", "m", F.round("o", 6).alias("occ"), F.when(F.col("o") > 1e-3, F.round(1 / F.col("o"), 6)).alias("lam"), F.round(1e6 * F.col("o"), 3).alias("retrieved"), F.when(1e6 * F.col("o") >= F.col("m"), F.round((1e6 * F.col("o") - F.col("m")) / (1e6 - F.col("m")), 6)).alias("fp_min"))


@query(f"SELECT n, m, k, l, round(occ, 6) AS occ, round(pow(occ, l), 6) AS all_of, round(1 - pow(1 - occ, k), 6) AS any_shared FROM (SELECT n, m, k, l, {_OCC.format(k='k')} AS occ FROM ({_GRID}), (SELECT unnest([1, 2, 4]) AS k), (SELECT unnest([1, 2, 3, 4]) AS l) WHERE l <= k)")
def sizing_multi_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.explode(F.array(*[F.lit(x) for x in (1, 2, 4)]))
    g = _grid(spark).select("n", "m", k.alias("k")).select("n", "m", "k", F.explode(F.sequence(F.lit(1), F.col("k"))).alias("l"))
    g = g.withColumn("o", sizing.occupancy_col(F.col("n"), F.col("m"), F.col("k")))
    return g.select("n", "m", "k", "l", F.round("o", 6).alias("occ"), F.round(F.pow("o", "l"), 6).alias("all_of"), F.round(1 - F.pow(1 - F.col("o"), F.col("k")), 6).alias("any_shared"))


_PRIORS, _LAMS = [0.006, 0.03, 0.1, 0.5], [1.5, 2.0, 3.0, 10.0, 30.0, 85.0]


@query(f"SELECT prior, lam, round(lam * prior / (1 - prior), 6) AS odds, round(lam * prior / (1 - prior + lam * prior), 6) AS posterior FROM (SELECT unnest({_PRIORS})::DOUBLE AS prior), (SELECT unnest({_LAMS})::DOUBLE AS lam)")
def posterior_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(p, x, sizing.posterior_odds(x, p), q) for p, x, q in attack.posterior_curve(_PRIORS, _LAMS)]
    return spark.createDataFrame(rows, "prior double, lam double, odds double, posterior double").select("prior", "lam", F.round("odds", 6).alias("odds"), F.round("posterior", 6).alias("posterior"))


@query(f"SELECT n, m, round(least(n / 8, occ * n * ceil(log2(n)) / 8) + 1e6 * occ * 0.1 * 100, 2) AS semi_join, 1e6 * 0.1 * 100 AS select_all FROM (SELECT n, m, {_OCC.format(k=1)} AS occ FROM ({_GRID}))")
def transfer_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _grid(spark).withColumn("o", sizing.occupancy_col(F.col("n"), F.col("m")))
    n, o = F.col("n"), F.col("o")
    return g.select("n", "m", F.round(F.least(n / 8, o * n * F.ceil(F.log2(n)) / 8) + 1e6 * o * 0.1 * 100, 2).alias("semi_join"), F.lit(1e6 * 0.1 * 100).alias("select_all"))


_TARGETS = [1.05, 1.5, 2.0, 3.0, 10.0, 30.0, 85.0]
_RANGE = "1 / (1 - exp(ln(1 - 1 / lam) / (k * m)))"


@query(f"SELECT lam, k, round(log2({_RANGE}), 6) AS log2_n, floor(log2({_RANGE}))::BIGINT AS bits, round(1 / lam, 6) AS retrieval, round(1 / ln(lam / (lam - 1)), 6) AS bits_per_member FROM (SELECT unnest({_TARGETS})::DOUBLE AS lam), (SELECT unnest([1, 2, 4]) AS k), (SELECT 100000 AS m)")
def range_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(x, k, sizing.range_for(x, 1e5, k), sizing.bits_for(x, 1e5, k), sizing.retrieval_share(x), sizing.bits_per_member(x)) for x in _TARGETS for k in (1, 2, 4)]
    d = spark.createDataFrame(rows, "lam double, k int, n double, bits bigint, retrieval double, bits_per_member double")
    return d.select("lam", "k", F.round(F.log2("n"), 6).alias("log2_n"), "bits", F.round("retrieval", 6).alias("retrieval"), F.round("bits_per_member", 6).alias("bits_per_member"))


@query("SELECT lam, k, round(pow(lam, -1.0 / k), 6) AS load, round(1 - pow(1 - pow(lam, -1.0 / k), k), 6) AS any_share FROM (SELECT unnest([2, 5, 10, 30, 85])::DOUBLE AS lam), (SELECT unnest([1, 2, 4]) AS k)")
def attack_target_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Filter load that holds the all-k attack at a target, and the share it lets pass."""
    rows = [(float(x), k, float(x) ** (-1 / k), sizing.range_for_attack(x, 1e5, k)[1]) for x in (2, 5, 10, 30, 85) for k in (1, 2, 4)]
    return spark.createDataFrame(rows, "lam double, k int, load double, any_share double").select("lam", "k", F.round("load", 6).alias("load"), F.round("any_share", 6).alias("any_share"))


@query(f"SELECT n, m, round(occ, 6) AS fp_max, round(1 - pow(1 - occ, 4) - 4 * occ * pow(1 - occ, 3), 6) AS two_of_four, round(log2(1 / (1 - exp(ln(1 - (1 - pow(0.9, 0.25))) / (4 * m)))), 6) AS log2_range_for_tenth FROM (SELECT n, m, {_OCC.format(k=1)} AS occ FROM ({_GRID}))")
def sizing_limits_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest false-positive share, the chance of two of four codes, and the range for a tenth retrieved by any of four in a shared filter."""
    grid = [(float(n), float(m)) for n in (16, 512, 4096, 65536, 1_000_000, 1 << 20, 1 << 24) for m in (1, 10, 150, 1000, 100_000)]
    rows = [(n, m, sizing.fp_max(n, m), _two_of_four(n, m), sizing.range_for_retrieval(0.1, m, 4, "shared")) for n, m in grid]
    d = spark.createDataFrame(rows, "n double, m double, f double, t double, r double")
    return d.select("n", "m", F.round("f", 6).alias("fp_max"), F.round("t", 6).alias("two_of_four"), F.round(F.log2("r"), 6).alias("log2_range_for_tenth"))


def _two_of_four(n: float, m: float) -> float:
    """With one code per member in the filter and four per outsider."""
    p = sizing.occupancy(n, m)
    return 1 - (1 - p) ** 4 - 4 * p * (1 - p) ** 3


def _hashed(spark: SparkSession, rows: int, rules: int, n: int, tag: str) -> DataFrame:
    """Invented people: person, rule_id, code below n."""
    p = spark.range(rows).select(F.col("id").alias("person"), F.explode(F.sequence(F.lit(1), F.lit(rules))).alias("rule_id"))
    return p.withColumn("code", F.pmod(F.xxhash64(F.lit(tag), "person", "rule_id"), F.lit(n)))


@query()
def simulate_single_code(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The worked example of one code: 1e5 members, 1e6 people, 1e6 code values."""
    flt = filters.build_list(_hashed(spark, 100_000, 1, 1_000_000, "member"))
    hit = filters.probe_list(_hashed(spark, 1_000_000, 1, 1_000_000, "outsider"), flt, 1_000_000)
    want = sizing.occupancy(1e6, 1e5)
    return hit.agg(F.count("*").alias("retrieved")).select("retrieved", F.lit(want * 1e6).alias("expected"), F.round(1e6 / F.col("retrieved"), 4).alias("lam"), F.lit(1 / want).alias("lam_expected"))


@query()
def simulate_four_codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four codes, shared filter and one per rule: share of outsiders with at least l codes in it."""
    members, others = _hashed(spark, 100_000, 4, 1_000_000, "member"), _hashed(spark, 1_000_000, 4, 1_000_000, "outsider")
    out = None
    for mode in ("shared", "per_rule"):
        one = attack.require_l(filters.build_multi(members, mode), others, 1_000_000 if mode == "shared" else 4_000_000, mode).withColumn("layout", F.lit(mode))
        out = one if out is None else out.unionByName(one)
    return out


# linkage: clean registration against one with errors ---------------------------------------

_I, _C = f"({identity.clean_sql()})", f"({identity.corrupt_sql()})"


def _link_sql(rules) -> str:
    return f"""(SELECT DISTINCT a.truth_id AS left_id, b.truth_id AS right_id, a.rule_id FROM ({identity.rule_codes_sql(_I, rules, TEST_KEY)}) a
      JOIN ({identity.rule_codes_sql(_C, rules, TEST_KEY)}) b USING (rule_id, code))"""


def _sides(spark: SparkSession, sf_dir: str, rules) -> tuple[DataFrame, DataFrame]:
    c = load(spark, sf_dir, "customer")
    return tuple(identity.rule_codes(p, rules, TEST_KEY).withColumnRenamed("truth_id", "id") for p in (identity.clean(c), identity.corrupt(c)))


def _accuracy_sql(rules) -> str:
    return f"""SELECT tp, fp, fn, round(tp / (tp + fn), 6) AS sensitivity, round(tp / (tp + fp), 6) AS ppv, round(2 * tp / (2 * tp + fp + fn), 6) AS f1, round(1 - fp / (n::DOUBLE * n - n), 9) AS specificity FROM (
      SELECT count(*) FILTER (WHERE left_id = right_id) AS tp, count(*) FILTER (WHERE left_id <> right_id) AS fp, (SELECT count(*) FROM customer) - count(*) FILTER (WHERE left_id = right_id) AS fn, (SELECT count(*) FROM customer) AS n
      FROM (SELECT DISTINCT left_id, right_id FROM {_link_sql(rules)}))"""


def _true_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("left_id"), F.col("c_custkey").alias("right_id"))


def _records(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer").agg(F.count("*").alias("n_left"), F.count("*").alias("n_right"))


for _name, _rules in (("link_rule_single", [identity.RULE_NUMBER_YEAR]), ("link_rules_1_4", identity.RULES_1_4), ("link_rules_or4", identity.RULES_OR4), ("link_rule_coarse", [identity.RULE_COARSE])):

    def _linked(spark: SparkSession, sf_dir: str, rules=_rules) -> DataFrame:
        return linkage.accuracy(linkage.match_any(*_sides(spark, sf_dir, rules)), _true_pairs(spark, sf_dir), _records(spark, sf_dir))

    _linked.__name__ = _name
    query(_accuracy_sql(_rules))(_linked)


@query(" UNION ALL ".join(f"SELECT {r.rule_id} AS rule_id, * FROM ({_accuracy_sql([r])})" for r in identity.RULES_OR4))
def link_accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy of each rule on its own: the OR of them is at least as sensitive as any."""
    a, b = _sides(spark, sf_dir, identity.RULES_OR4)
    true = _true_pairs(spark, sf_dir)
    out = None
    for r in identity.RULES_OR4:
        pick = F.col("rule_id") == r.rule_id
        one = linkage.accuracy(linkage.match_any(a.where(pick), b.where(pick)), true, _records(spark, sf_dir)).withColumn("rule_id", F.lit(r.rule_id))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"SELECT gamma, count(*) AS pairs FROM (SELECT left_id, right_id, sum(1 << (rule_id - 1))::BIGINT AS gamma FROM {_link_sql(identity.RULES_OR4)} GROUP BY ALL) GROUP BY gamma")
def link_gamma16(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The comparison vector's outcomes: everything but 0000 is accepted."""
    g = linkage.gamma(linkage.edges(*_sides(spark, sf_dir, identity.RULES_OR4)), [1, 2, 3, 4])
    return g.groupBy(F.col("gamma").cast("long").alias("gamma")).agg(F.count("*").alias("pairs"))


_UBITS = 5
_SIDE = lambda x: f"(SELECT truth_id, rule_id, code, ('0x' || substr(code, 1, 15))::BIGINT >> {PREFIX_BITS - _UBITS} AS c FROM ({identity.rule_codes_sql(x, identity.RULES_OR4, TEST_KEY)}))"


@query(f"""WITH a AS MATERIALIZED {_SIDE(_I)}, b AS MATERIALIZED {_SIDE(_C)}, n AS (SELECT count(*)::DOUBLE AS n FROM customer),
f AS (SELECT rule_id, sum(x * y) AS pairs FROM (SELECT rule_id, code, count(*) AS x FROM a GROUP BY ALL) JOIN (SELECT rule_id, code, count(*) AS y FROM b GROUP BY ALL) USING (rule_id, code) GROUP BY rule_id),
g AS (SELECT rule_id, sum(x * y) AS pairs FROM (SELECT rule_id, c, count(*) AS x FROM a GROUP BY ALL) JOIN (SELECT rule_id, c, count(*) AS y FROM b GROUP BY ALL) USING (rule_id, c) GROUP BY rule_id),
t AS (SELECT rule_id, count(*) FILTER (WHERE a.code = b.code) AS tf, count(*) FILTER (WHERE a.c = b.c) AS tc, count(*) AS both FROM a JOIN b USING (rule_id, truth_id) GROUP BY rule_id),
x AS (SELECT rule_id, tc / n AS m, (f.pairs - tf) / (n * n - n) AS u, (g.pairs - tc) / (n * n - n) AS uc FROM t JOIN f USING (rule_id) JOIN g USING (rule_id), n)
SELECT rule_id, round(m, 6) AS m, round(u, 9) AS u, round(uc, 6) AS u_clipped, round(u + (1 - u) / {1 << _UBITS}, 6) AS u_predicted, round(m / uc, 6) AS ratio FROM x""")
def link_clipped_u(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clipping the codes raises chance agreement u and leaves true agreement m: the rules' acceptance ratio falls to the tens.

    Pairs are counted per code, never formed.  Codes that are missing make the measured u lie below the prediction.
    """
    sides = [s.withColumn("c", short_code(F.col("code"), _UBITS)) for s in _sides(spark, sf_dir, identity.RULES_OR4)]
    n = load(spark, sf_dir, "customer").agg(F.count("*").cast("double").alias("n"))

    def pairs(by: str, name: str) -> DataFrame:
        x, y = (s.groupBy("rule_id", by).agg(F.count("*").alias(k)) for s, k in zip(sides, "xy"))
        return x.join(y, ["rule_id", by]).groupBy("rule_id").agg(F.sum(F.col("x") * F.col("y")).alias(name))

    a, b = sides[0], sides[1].withColumnsRenamed({"code": "code_b", "c": "c_b"})
    true = a.join(b, ["rule_id", "id"]).groupBy("rule_id").agg(F.count_if(F.col("code") == F.col("code_b")).alias("tf"), F.count_if(F.col("c") == F.col("c_b")).alias("tc"))
    x = true.join(pairs("code", "pf"), "rule_id").join(pairs("c", "pc"), "rule_id").crossJoin(F.broadcast(n))
    untrue = F.col("n") * F.col("n") - F.col("n")
    x = x.withColumns({"m": F.col("tc") / F.col("n"), "u": (F.col("pf") - F.col("tf")) / untrue, "uc": (F.col("pc") - F.col("tc")) / untrue})
    return x.select("rule_id", F.round("m", 6).alias("m"), F.round("u", 9).alias("u"), F.round("uc", 6).alias("u_clipped"), F.round(linkage.fs_clipped_u(F.col("u"), 1 / (1 << _UBITS)), 6).alias("u_predicted"), F.round(F.col("m") / F.col("uc"), 6).alias("ratio"))


_FIELDS = ("first", "last", "year", "month", "day", "num")
_AGREE = {"first": ("nysiis", "first_name"), "last": ("last_name", "last_name")}
_PAIRS = f"""(SELECT a.truth_id AS l, b.truth_id AS r, a.truth_id = b.truth_id AS is_match, {identity.nysiis_sql('a.first_name')} = {identity.nysiis_sql('b.first_name')} AS first, a.last_name = b.last_name AS last,
  year(a.birth_date) = year(b.birth_date) AS year, month(a.birth_date) = month(b.birth_date) AS month, day(a.birth_date) = day(b.birth_date) AS day, a.number = b.number AS num, a.last_name AS surname
  FROM {_I} a JOIN {_C} b ON a.last_name = b.last_name OR a.number = b.number OR (year(a.birth_date) = year(b.birth_date) AND month(a.birth_date) = month(b.birth_date)))"""
_MU = {"first": (0.95, 0.05), "last": (0.95, 0.01), "year": (0.99, 0.02), "month": (0.98, 0.09), "day": (0.98, 0.04), "num": (0.95, 0.0001)}


def _registered(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """The compared fields of both registrations, written once: each is read several times."""
    c = load(spark, sf_dir, "customer").select("c_custkey").repartition(spark.sparkContext.defaultParallelism, "c_custkey")
    d = F.col("birth_date")
    fields = [F.col("truth_id").alias("is_match"), "first_name", F.col("last_name").alias("last"), F.year(d).alias("year"), F.month(d).alias("month"), F.dayofmonth(d).alias("day"), F.col("number").alias("num")]
    sides = [cut(p.select(*fields), "registered") for p in (identity.clean(c), identity.corrupt(c))]
    # the phonetic chain is long: once per name, not per record
    names = sides[0].select("first_name").unionByName(sides[1].select("first_name")).distinct().withColumn("_chain", chain(F.col("first_name")))
    codes = cut(names.select("first_name", F.nullif("_chain", F.lit("")).alias("first")), "names")
    return tuple(p.join(codes, "first_name", "left") for p in sides)


def _outcomes(a: DataFrame, b: DataFrame, by: str | None = None) -> DataFrame:
    """Numbers of candidate pairs, which agree on a blocking code, by agreement per field."""
    return linkage.outcome_counts(a, b, ["is_match", *_FIELDS], [("last",), ("num",), ("year", "month")], rare=["num", "is_match"], by=by)


def _accepted(outcomes: DataFrame) -> DataFrame:
    """tp, fp of accepted outcomes."""
    number = lambda ok: F.coalesce(F.sum(F.when(ok, F.col("pairs"))), F.lit(0)).cast("long")
    return outcomes.agg(number(F.col("is_match")).alias("tp"), number(~F.col("is_match")).alias("fp"))


def _weight_sql(last: str | None = None) -> str:
    import math

    parts = []
    for f in _FIELDS:
        m, u = _MU[f]
        up = last if f == "last" and last else repr(math.log2(m / u))
        parts.append(f"CASE WHEN {f} THEN {up} WHEN NOT {f} THEN {math.log2((1 - m) / (1 - u))!r} ELSE 0 END")
    return " + ".join(parts)


@query(f"SELECT count(*) FILTER (WHERE is_match) AS tp, count(*) FILTER (WHERE NOT is_match) AS fp FROM (SELECT is_match, {_weight_sql()} AS w FROM {_PAIRS}) WHERE w >= 8")
def link_fs_fixed_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = linkage.fs_weight([F.col(f) for f in _FIELDS], *[[_MU[f][i] for f in _FIELDS] for i in (0, 1)])
    return _accepted(_outcomes(*_registered(spark, sf_dir)).where(w >= 8))


@query(f"""WITH s AS (SELECT last_name AS surname, count(*) AS c FROM {_I} GROUP BY 1), t AS (SELECT sum(c) AS n FROM s)
SELECT count(*) FILTER (WHERE is_match) AS tp, count(*) FILTER (WHERE NOT is_match) AS fp FROM (SELECT is_match, {_weight_sql("log2(0.95 / (c / n))")} AS w FROM {_PAIRS} JOIN s USING (surname), t) WHERE w >= 8""")
def link_fs_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Agreement on a rare last name weighs more than on a common one."""
    a, b = _registered(spark, sf_dir)
    names = a.groupBy(F.col("last").alias("value")).agg(F.count("*").alias("c"))
    n = names.agg(F.sum("c").alias("n"))
    others = [f for f in _FIELDS if f != "last"]
    w = linkage.fs_weight([F.col(f) for f in others], *[[_MU[f][i] for f in others] for i in (0, 1)])
    w = w + F.when(F.col("last"), F.log2(F.lit(0.95) / (F.col("c") / F.col("n")))).when(~F.col("last"), sizing.math.log2((1 - _MU["last"][0]) / (1 - _MU["last"][1]))).otherwise(0.0)
    outcomes = _outcomes(a.where(F.col("last").isNotNull()), b, by="last")
    return _accepted(outcomes.join(names, "value", "left").crossJoin(F.broadcast(n)).where(w >= 8))


@query(" UNION ALL ".join(f"SELECT '{f}' AS field, round(avg({f}::INT) FILTER (WHERE is_match), 6) AS m, round(avg({f}::INT) FILTER (WHERE NOT is_match), 6) AS u FROM {_PAIRS}" for f in _FIELDS))
def link_fs_estimate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linkage.estimate_weights(_outcomes(*_registered(spark, sf_dir)), list(_FIELDS))


@query(f"SELECT CASE WHEN n < 10 THEN 'few' ELSE 'many' END AS visits, count(*) AS people, count(*) FILTER (WHERE number IS NULL) AS missed, round(count(*) FILTER (WHERE number IS NULL) / count(*), 6) AS share FROM {_I} JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON o_custkey = truth_id GROUP BY 1")
def link_missed_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    visits = load(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("truth_id")).agg(F.count("*").alias("n"))
    p = identity.clean(load(spark, sf_dir, "customer")).join(visits, "truth_id")
    return linkage.missed_share(p, F.col("number"), [F.when(F.col("n") < 10, "few").otherwise("many").alias("visits")])


def _registry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Records of three registrations: id, rule_id, code."""
    c = load(spark, sf_dir, "customer")
    out = None
    for i, p in enumerate((identity.clean(c), identity.corrupt(c, "err1"), identity.corrupt(c, "err2"))):
        one = identity.rule_codes(p, identity.RULES_OR4, TEST_KEY).withColumn("id", F.col("truth_id") * 10 + i)
        out = one if out is None else out.unionByName(one)
    return out.select("id", "rule_id", "code")


_REG = " UNION ALL ".join(f"SELECT truth_id * 10 + {i} AS id, rule_id, code FROM ({identity.rule_codes_sql('(' + s + ')', identity.RULES_OR4, TEST_KEY)})" for i, s in enumerate((identity.clean_sql(), identity.corrupt_sql("err1"), identity.corrupt_sql("err2"))))
_CLASSES = f"""WITH RECURSIVE g AS MATERIALIZED ({_REG}), e AS MATERIALIZED (SELECT DISTINCT a.id AS u, b.id AS v FROM g a JOIN g b USING (rule_id, code)),
r(id, seen) AS (SELECT id, id FROM g UNION SELECT r.id, e.v FROM r JOIN e ON e.u = r.seen), c AS (SELECT id, min(seen) AS class FROM r GROUP BY id)"""


@query(f"{_CLASSES} SELECT id, class FROM c")
def link_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Equivalence classes of records that the rules tie together."""
    g = cut(_registry(spark, sf_dir), "registry")
    return linkage.components(linkage.star_edges(g), g.select("id").distinct())


@query(f"{_CLASSES} SELECT n AS size, count(*) AS classes FROM (SELECT class, count(*) AS n FROM c GROUP BY class) GROUP BY n")
def link_class_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = link_components(spark, sf_dir)
    return c.groupBy("class").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("classes"))


@query("WITH RECURSIVE e(u, v) AS (SELECT n_nationkey, n_nationkey - 5 FROM nation WHERE n_nationkey >= 5), r(node, seen) AS (SELECT n_nationkey, n_nationkey FROM nation UNION ALL SELECT r.node, e.v FROM r JOIN e ON e.u = r.seen) SELECT node, min(seen) AS class FROM r GROUP BY node")
def cte_recursive(spark: SparkSession, sf_dir: str) -> DataFrame:
    load(spark, sf_dir, "nation").createOrReplaceTempView("_vj_nations")
    return spark.sql("WITH RECURSIVE e AS (SELECT n_nationkey AS u, n_nationkey - 5 AS v FROM _vj_nations WHERE n_nationkey >= 5), r(node, seen) AS (SELECT n_nationkey, n_nationkey FROM _vj_nations UNION ALL SELECT r.node, e.v FROM r JOIN e ON e.u = r.seen) SELECT node, min(seen) AS class FROM r GROUP BY node")


# entropy -----------------------------------------------------------------------------------

_PROFILE = "WITH c AS (SELECT {cols}, count(*) AS c FROM {t} GROUP BY ALL), t AS (SELECT sum(c) AS n FROM c) SELECT sum(c)::BIGINT AS people, count(*) AS combinations, round(log2(count(*)), 6) AS bits, round(-sum(c / n * log2(c / n)), 6) AS entropy, round(max(c / n), 9) AS heaviest, round(min(c / n), 9) AS lightest FROM c, t"


@query(" UNION ALL ".join(f"SELECT '{n}' AS fields, * FROM ({_PROFILE.format(cols=c, t=t)})" for n, c, t in (("nation+segment", "c_nationkey, c_mktsegment", "customer"), ("name+brand", "p_name, p_brand", "part"), ("phonetic+gender+year", f"{identity.nysiis_sql('first_name')}, gender, year(birth_date)", _I))))
def agg_entropy_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = identity.clean(load(spark, sf_dir, "customer")).select(identity.nysiis(F.col("first_name")).alias("p"), "gender", F.year("birth_date").alias("y"))
    runs = {"nation+segment": (load(spark, sf_dir, "customer"), ["c_nationkey", "c_mktsegment"]), "name+brand": (load(spark, sf_dir, "part"), ["p_name", "p_brand"]), "phonetic+gender+year": (i, ["p", "gender", "y"])}
    return reduce(DataFrame.unionByName, [entropy.profile(d, c).withColumn("fields", F.lit(k)) for k, (d, c) in runs.items()])


@query(f"WITH c AS (SELECT first_name, count(*) AS c FROM {_I} GROUP BY 1), t AS (SELECT sum(c) AS n FROM c) SELECT first_name, c, round(c / n, 9) AS p, round(1 / (1 - exp(20 * ln(1 - c / n))), 6) AS lam FROM c, t")
def attack_rare_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    """People with rare names have a much higher ratio than those with common ones."""
    return entropy.per_value_ratio(identity.clean(load(spark, sf_dir, "customer")), ["first_name"], 20)


_SUBSETS = [["phonetic"], ["phonetic", "year"], ["phonetic", "gender", "year"], ["last_name", "year"], ["last_name", "phonetic", "birth_date"]]


@query(" UNION ALL ".join(f"SELECT '{'+'.join(s)}' AS fields, combinations, entropy, heaviest FROM ({_PROFILE.format(cols=', '.join(identity.part_sql(x) for x in s), t=_I)})" for s in _SUBSETS))
def entropy_combination_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = identity.clean(load(spark, sf_dir, "customer"))
    p = p.select("last_name", "gender", "birth_date", *[identity.part(x).alias(x) for x in ("phonetic", "year")])
    return entropy.rank_combinations(p, _SUBSETS)


# mediated execution: events and orders scattered over sites --------------------------------

SEED = "event_type = 'error' and value > 100"
_SEED = "SELECT DISTINCT user_id AS p FROM events WHERE event_type = 'error' AND value > 100"


def _event_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value")
    return mediator.tokenise(sites.scatter(e, "event_id", 8), "user_id", TEST_KEY)


def _order_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice", "o_orderpriority")
    return mediator.tokenise(sites.scatter(o, "o_orderkey", 16), "o_custkey", TEST_KEY)


def _site_rules() -> list[dict]:
    """Trust, target and permission of 16 sites."""
    return [{"site_id": s, "trust": t, "target_lam": lam, "filter_allowed": ok} for s in range(16) for _, t, lam, ok in [sites.POLICY_ROWS[s % 8]]]


def _order_policy(spark: SparkSession, orders: DataFrame, m: int) -> DataFrame:
    """Widths of 16 sites: by their people and trust, and none for some."""
    people = {r["site_id"]: r["n"] for r in orders.groupBy("site_id").agg(F.count_distinct("token").alias("n")).collect()}  # one row per site
    plans = [planner.policy(r["site_id"], people.get(r["site_id"], 0), r["trust"], m, target=r["target_lam"], filter_allowed=r["filter_allowed"], row_bytes=1000.0) for r in _site_rules()]
    return spark.createDataFrame([(p.site_id, p.bits if p.action == planner.FILTER else None) for p in plans], "site_id int, bits int")


@query(f"SELECT site_id, count(*) AS n, count(DISTINCT user_id) AS persons FROM ({sites.scatter_sql('events', 'event_id', 8)}) WHERE event_type = 'error' AND value > 100 GROUP BY site_id")
def mediate_select(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = mediator.select_round(_event_sites(spark, sf_dir), SEED, ["event_id"])
    return got.groupBy("site_id").agg(F.count("*").alias("n"), F.count_distinct("token").alias("persons"))


def _round(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    members = cut(mediator.cohort(mediator.select_round(_event_sites(spark, sf_dir), SEED)), "cohort")
    orders = _order_sites(spark, sf_dir)
    policy = _order_policy(spark, orders, members.count())
    return members, mediator.semi_join_round(orders, members, policy, F.col("o_totalprice") > 300000), policy


_TRUTH = f"SELECT count(DISTINCT o_custkey) AS persons, count(*) AS facts FROM orders WHERE o_totalprice > 300000 AND o_custkey IN ({_SEED})"


@query(_TRUTH)
def mediate_exact_equals_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """After the exact step no width, trust or replica changes the answer."""
    members, back, _ = _round(spark, sf_dir)
    return mediator.dedupe(mediator.exact_match(back, members)).agg(F.count_distinct("token").alias("persons"), F.count("*").alias("facts"))


_BACK = f"SELECT site_id, count(*) AS true_rows, count(DISTINCT o_custkey) AS true_persons, true AS all_true_are_back FROM ({sites.scatter_sql('orders', 'o_orderkey', 16)}) WHERE o_totalprice > 300000 AND o_custkey IN ({_SEED}) GROUP BY site_id"


@query(_BACK)
def mediate_semijoin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Members' rows back per site: whatever its width, a filter loses none."""
    members, back, policy = _round(spark, sf_dir)
    true = mediator.exact_match(back, members).groupBy("site_id").agg(F.count("*").alias("true_rows"), F.count_distinct("token").alias("true_persons"))
    rows = back.groupBy("site_id").agg(F.count("*").alias("rows_back")).join(policy, "site_id")
    return true.join(rows, "site_id").select("site_id", "true_rows", "true_persons", (F.col("rows_back") >= F.col("true_rows")).alias("all_true_are_back"))


_COARSE_BITS = 12
_P5 = f"(SELECT truth_id, ('0x' || substr(code, 1, 15))::BIGINT >> {PREFIX_BITS - _COARSE_BITS} AS c FROM ({{0}}))"
_CLEAN5 = _P5.format(identity.rule_codes_sql("(" + identity.clean_sql() + ")", [identity.RULE_COARSE], TEST_KEY))
_SITE5 = _P5.format(identity.rule_codes_sql("(" + identity.corrupt_sql() + ")", [identity.RULE_COARSE], TEST_KEY))


@query(f"""WITH f AS (SELECT DISTINCT c FROM {_CLEAN5} WHERE truth_id % 20 = 0), p AS (SELECT DISTINCT truth_id FROM {_SITE5} WHERE c IN (SELECT c FROM f)),
l AS (SELECT DISTINCT left_id, right_id FROM {_link_sql(identity.RULES_OR4)} WHERE left_id % 20 = 0)
SELECT (SELECT count(*) FROM l) AS links, (SELECT count(*) FROM l WHERE right_id IN (SELECT truth_id FROM p)) AS found,
  round((SELECT count(*) FROM l WHERE right_id IN (SELECT truth_id FROM p)) / (SELECT count(*) FROM l), 6) AS recall,
  round((SELECT count(*) FROM p) / (SELECT count(*) FROM customer), 6) AS retrieved""")
def mediate_coarse_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Only the coarse fifth combination goes into the filter; the mediator links what comes back on rules 1 to 4.

    An error in the coarse combination keeps a member out of the filter: ``recall`` is the
    share of links left, ``retrieved`` the share of the site's people that came back.
    """
    c = load(spark, sf_dir, "customer")
    site, cohort = identity.corrupt(c), identity.clean(c).where("truth_id % 20 = 0")
    code = short_code(F.col("code"), _COARSE_BITS)
    flt = filters.build_list(identity.rule_codes(cohort, [identity.RULE_COARSE], TEST_KEY).select(code.alias("code")))
    passed = cut(filters.probe_list(identity.rule_codes(site, [identity.RULE_COARSE], TEST_KEY).withColumn("code", code), flt, 1 << _COARSE_BITS).select("truth_id").distinct(), "passed")
    links = lambda s: linkage.match_any(*[identity.rule_codes(x, identity.RULES_OR4, TEST_KEY).withColumnRenamed("truth_id", "id") for x in (cohort, s)])
    found = links(site.join(passed, "truth_id", "left_semi")).agg(F.count("*").alias("found"))
    every = links(site).agg(F.count("*").alias("links")).crossJoin(F.broadcast(found))
    share = passed.agg(F.count("*").alias("p")).crossJoin(F.broadcast(c.agg(F.count("*").alias("n"))))
    return every.crossJoin(F.broadcast(share)).select("links", "found", F.round(F.col("found") / F.col("links"), 6).alias("recall"), F.round(F.col("p") / F.col("n"), 6).alias("retrieved"))


def _conditions(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    e = _event_sites(spark, sf_dir)
    o = _order_sites(spark, sf_dir)
    return {"error": e.where(SEED), "urgent order": o.where("o_orderpriority = '1-URGENT' and o_totalprice > 200000"), "purchase": e.where("event_type = 'purchase' and value > 100")}


_FUSION = f"SELECT count(*) AS persons FROM ({_SEED}) WHERE p IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT' AND o_totalprice > 200000) AND p IN (SELECT user_id FROM events WHERE event_type = 'purchase' AND value > 100)"

for _name, _strategy in (("fusion_filter", "filter"), ("fusion_semijoin", "semijoin"), ("fusion_adaptive", "adaptive")):

    def _fused(spark: SparkSession, sf_dir: str, strategy: str = _strategy) -> DataFrame:
        return mediator.fusion(_conditions(spark, sf_dir), strategy, _site_rules())[0].agg(F.count("*").alias("persons"))

    _fused.__name__ = _name
    query(_FUSION)(_fused)


@query()
def fusion_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rounds, rows and bytes of each strategy for the same answer."""
    rows = []
    for strategy in ("filter", "semijoin", "adaptive"):
        members, log = mediator.fusion(_conditions(spark, sf_dir), strategy, _site_rules())
        rows.append((strategy, members.count(), len(log), sum(x["rows"] for x in log), float(sum(x["bytes"] for x in log))))
    return spark.createDataFrame(rows, "strategy string, persons long, rounds int, rows long, bytes double")


@query()
def plan_site_policies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The audit table: what each site gets for a cohort of 1e5, by size and trust."""
    plans = [planner.policy(s, people, trust, 100_000, k, target=lam, filter_allowed=ok) for k in (1, 4) for s, (people, (_, trust, lam, ok)) in enumerate(zip((5_000_000, 1_000_000, 200_000, 50_000, 10_000, 5_000, 800, 100), sites.POLICY_ROWS))]
    return spark.createDataFrame(planner.audit(plans), "site_id int, action string, n double, bits int, lam_single double, lam_worst double, expected_rows double, bytes_out double")


@query(f"""WITH c AS (SELECT c_custkey, p FROM ({_CODES})), t AS (SELECT unnest([1.2, 1.5, 2.0, 3.0, 5.0, 10.0])::DOUBLE AS target), m AS (SELECT count(*) AS m FROM c WHERE c_custkey % 10 = 0),
n AS (SELECT target, round(1 / (1 - exp(ln(1 - 1 / target) / m)))::BIGINT AS n FROM t, m), f AS (SELECT DISTINCT target, p % n AS code FROM c, n WHERE c_custkey % 10 = 0)
SELECT target, n, count(*) AS rows_back FROM c, n WHERE EXISTS (SELECT 1 FROM f WHERE f.target = n.target AND f.code = c.p % n.n) GROUP BY ALL""")
def trust_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that a site of all customers returns as its target ratio grows: close to 1/ratio of outsiders."""
    p = people(spark, sf_dir)
    out = None
    m = p.where("c_custkey % 10 = 0").count()
    for lam in (1.2, 1.5, 2.0, 3.0, 5.0, 10.0):
        n = int(round(sizing.range_for(lam, m)))
        c = p.withColumn("code", ranged_code(F.col("token"), n))
        members = c.where("c_custkey % 10 = 0")
        hit = filters.probe_list(c, filters.build_list(members), n)
        one = hit.agg(F.lit(lam).alias("target"), F.lit(n).cast("long").alias("n"), F.count("*").alias("rows_back"))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"SELECT r AS sites, count(DISTINCT p) AS found, round(count(DISTINCT p) / any_value(t), 6) AS share FROM (SELECT unnest(range(1, 9)) AS r) JOIN (SELECT user_id AS p, site_id FROM ({sites.scatter_sql('events', 'event_id', 8)}) WHERE event_type = 'error' AND value > 100) ON site_id < r, (SELECT count(*) AS t FROM ({_SEED})) GROUP BY r")
def coverage_by_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of the true cohort that the first r sites find: one pass, by each person's first site."""
    first = _event_sites(spark, sf_dir).where(SEED).groupBy("token").agg(F.min("site_id").alias("s"))
    per = first.groupBy("s").agg(F.count("*").alias("n"))
    ranks = spark.range(1, 9).select(F.col("id").alias("sites"))
    total = first.agg(F.count("*").alias("t"))
    return ranks.join(F.broadcast(per), F.col("s") < F.col("sites")).groupBy("sites").agg(F.sum("n").alias("found")).crossJoin(F.broadcast(total)).select("sites", "found", F.round(F.col("found") / F.col("t"), 6).alias("share"))


# attacks -----------------------------------------------------------------------------------


@query(f"SELECT members, others, round(ms, 6) AS member_share, round(os, 6) AS other_share, round(round(ms, 6) / round(os, 6), 6) AS lam FROM (SELECT count(*) FILTER (WHERE c_custkey % 10 = 0) AS members, count(*) FILTER (WHERE c_custkey % 10 <> 0) AS others, avg((code IN (SELECT code FROM {_M}))::INT) FILTER (WHERE c_custkey % 10 = 0) AS ms, avg((code IN (SELECT code FROM {_M}))::INT) FILTER (WHERE c_custkey % 10 <> 0) AS os FROM {_S})")
def attack_membership(spark: SparkSession, sf_dir: str) -> DataFrame:
    known = coded(spark, sf_dir, BITS).withColumn("is_member", F.col("c_custkey") % 10 == 0)
    return attack.membership(filters.build_list(_members(spark, sf_dir)), known, N)


@query(f"SELECT l, count(*) AS outsiders, round(avg((hits >= l)::INT), 6) AS share FROM (SELECT truth_id, count(*) FILTER (WHERE c IN (SELECT c FROM {_RC} WHERE truth_id % 10 = 0)) AS hits FROM {_RC} WHERE truth_id % 10 <> 0 GROUP BY truth_id), (SELECT unnest([1, 2, 3, 4]) AS l) GROUP BY l")
def attack_require_l(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = _rule_codes(spark, sf_dir)
    return attack.require_l(filters.build_multi(c.where("truth_id % 10 = 0"), "shared"), c.where("truth_id % 10 <> 0").withColumnRenamed("truth_id", "person"), 1 << 11)


@query("SELECT 'unkeyed' AS exchange, count(*) AS hashed, count(*) AS identified, 1.0::DOUBLE AS share FROM customer WHERE c_custkey % 10 = 0 UNION ALL SELECT 'leaked key', count(*), count(*), 1.0 FROM customer WHERE c_custkey % 10 = 0 UNION ALL SELECT 'fresh key', count(*), 0, 0.0 FROM customer WHERE c_custkey % 10 = 0")
def attack_dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A dictionary over the population against unkeyed, leaked-key and fresh-key hashes."""
    c = load(spark, sf_dir, "customer")
    text = message(F.lit("person"), F.col("c_custkey"))
    forms = {"unkeyed": (plain_hash(text), plain_hash(text)), "leaked key": (hmac_code(text, TEST_KEY), hmac_code(text, TEST_KEY)), "fresh key": (hmac_code(text, TEST_KEY), hmac_code(text, OTHER_KEY))}
    return reduce(DataFrame.unionByName, [attack.dictionary(c.where("c_custkey % 10 = 0").select(a.alias("code")), c.select(b.alias("code"))).withColumn("exchange", F.lit(k)) for k, (a, b) in forms.items()])


@query("SELECT 'same key' AS keys, count(*) AS hashed, count(*) FILTER (WHERE c_custkey % 4 = 0) AS identified, round(count(*) FILTER (WHERE c_custkey % 4 = 0) / count(*), 6) AS share FROM customer WHERE c_custkey % 10 = 0 UNION ALL SELECT 'fresh key', count(*), 0, 0.0 FROM customer WHERE c_custkey % 10 = 0")
def attack_key_reuse(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "customer")
    text = message(F.lit("person"), F.col("c_custkey"))
    a = c.where("c_custkey % 10 = 0").select(hmac_code(text, TEST_KEY).alias("code"))
    runs = {k: attack.link_queries(a, c.where("c_custkey % 4 = 0").select(hmac_code(text, key).alias("code"))) for k, key in (("same key", TEST_KEY), ("fresh key", OTHER_KEY))}
    return reduce(DataFrame.unionByName, [d.withColumn("keys", F.lit(k)) for k, d in runs.items()])


_RB = [(9, 0), (8, 9), (10, 17)]  # width and offset of the bits that three rounds use


@query("WITH s AS (" + f"SELECT c_custkey, {', '.join(f'(p >> {PREFIX_BITS - o - b}) & {(1 << b) - 1} AS c{i}' for i, (b, o) in enumerate(_RB, 1))} FROM ({_CODES}))" + " UNION ALL ".join(f" SELECT {r} AS round, count(*) AS \"left\" FROM s WHERE c_custkey % 10 <> 0" + "".join(f" AND c{i} IN (SELECT c{i} FROM s WHERE c_custkey % 10 = 0)" for i in range(1, r + 1)) for r in (1, 2, 3)))
def attack_intersect_rounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Filters from different bits of one code, sent to one site: each sharpens the last."""
    p = people(spark, sf_dir)
    s = p.select("c_custkey", *[F.shiftrightunsigned(prefix(F.col("token")), PREFIX_BITS - o - b).bitwiseAND(F.lit((1 << b) - 1)).alias(f"c{i}") for i, (b, o) in enumerate(_RB, 1)])
    rounds = [s.where("c_custkey % 10 = 0").select(F.col(f"c{i}").alias("code")).distinct() for i in (1, 2, 3)]
    return attack.intersect_rounds(rounds, s.where("c_custkey % 10 <> 0"))


@query()
def attack_tuple_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A list of code tuples hardly ever names an outsider: membership is all but certain."""
    c = _rule_codes(spark, sf_dir, bits=6).select("truth_id", "rule_id", "code")
    t = baselines.tuple_list(c, "truth_id")
    return attack.tuple_association(t.where("truth_id % 10 = 0"), t.where("truth_id % 10 <> 0"))


_SWEEP = [-5.0, 0.0, 5.0, 10.0, 15.0, 20.0]


@query(f"SELECT t::DOUBLE AS threshold, round(avg((w >= t)::INT) FILTER (WHERE is_match), 6) AS sensitivity, round(avg((w >= t)::INT) FILTER (WHERE NOT is_match), 6) AS other_share, round(round(avg((w >= t)::INT) FILTER (WHERE is_match), 6) / nullif(round(avg((w >= t)::INT) FILTER (WHERE NOT is_match), 6), 0), 6) AS ratio FROM (SELECT is_match, {_weight_sql()} AS w FROM {_PAIRS}), (SELECT unnest({_SWEEP}) AS t) GROUP BY t")
def attack_fs_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = linkage.fs_weight([F.col(f) for f in _FIELDS], *[[_MU[f][i] for f in _FIELDS] for i in (0, 1)])
    return attack.fs_threshold_sweep(_outcomes(*_registered(spark, sf_dir)).select("is_match", "pairs", w.alias("weight")), _SWEEP)


# studies -----------------------------------------------------------------------------------

_OUT = "(SELECT o_custkey AS person, min(l_shipdate) AS first_outcome, max(l_shipdate) AS last_outcome FROM lineitem JOIN part ON p_partkey = l_partkey JOIN orders ON o_orderkey = l_orderkey WHERE l_returnflag = 'R' AND contains(p_type, 'PROMO') AND l_quantity >= {q} GROUP BY 1)"
_EXP = "(SELECT o_custkey AS person, min(o_orderdate) AS first_exposure FROM (SELECT *, min(o_orderdate) OVER (PARTITION BY o_custkey) AS start FROM orders) WHERE o_orderpriority = '1-URGENT' AND o_orderdate < start + INTERVAL 90 DAY GROUP BY 1)"


@query(f"SELECT count(*) AS exposed, count(last_outcome) AS with_outcome, count(*) FILTER (WHERE last_outcome > first_exposure) AS diseased, round(count(*) FILTER (WHERE last_outcome > first_exposure) / count(*), 6) AS incidence FROM {_EXP} LEFT JOIN {_OUT.format(q=45)} USING (person)")
def study_cohort(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = studies.cohort(spark, sf_dir)
    return c.agg(F.count("*").alias("exposed"), F.count("last_outcome").alias("with_outcome"), F.count_if("diseased").alias("diseased")).withColumn("incidence", F.round(F.col("diseased") / F.col("exposed"), 6))


_CC = f"(SELECT c_nationkey AS nation, c_mktsegment AS segment, o.person IS NOT NULL AS is_case, e.o_custkey IS NOT NULL AS is_exposed FROM customer LEFT JOIN {_OUT.format(q=49)} o ON o.person = c_custkey LEFT JOIN (SELECT DISTINCT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT' AND o_totalprice > 400000) e ON e.o_custkey = c_custkey)"
_CELLS = "count(*) FILTER (WHERE is_case AND is_exposed) AS a, count(*) FILTER (WHERE is_case AND NOT is_exposed) AS b, count(*) FILTER (WHERE NOT is_case AND is_exposed) AS c, count(*) FILTER (WHERE NOT is_case AND NOT is_exposed) AS d"


@query(f"SELECT {_CELLS} FROM {_CC}")
def agg_two_by_two(spark: SparkSession, sf_dir: str) -> DataFrame:
    return studies.two_by_two(studies.case_control(spark, sf_dir))


@query(f"WITH x AS (SELECT {_CELLS} FROM {_CC}) SELECT a, b, c, d, round((a + b) / (a + b + c + d), 6) AS prevalence, round((a / (a + c)) / nullif(b / (b + d), 0), 6) AS relative_risk, round(a * d / nullif(b * c, 0), 6) AS odds_ratio FROM x")
def study_case_control(spark: SparkSession, sf_dir: str) -> DataFrame:
    return studies.ratios(studies.two_by_two(studies.case_control(spark, sf_dir)))


@query(f"WITH x AS (SELECT nation, segment, {_CELLS} FROM {_CC} GROUP BY nation, segment) SELECT count(*) AS strata, round(sum(a * d / (a + b + c + d)) / nullif(sum(b * c / (a + b + c + d)), 0), 6) AS pooled_odds_ratio FROM x")
def study_pooled_odds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matched on nation and segment."""
    return studies.pooled_odds(studies.two_by_two(studies.case_control(spark, sf_dir), ["nation", "segment"]))


@query(f"SELECT nation, segment, count(*) AS people, round(avg(is_case::INT), 6) AS prevalence FROM {_CC} GROUP BY CUBE (nation, segment)")
def study_prevalence(spark: SparkSession, sf_dir: str) -> DataFrame:
    return studies.case_control(spark, sf_dir).cube("nation", "segment").agg(F.count("*").alias("people"), F.round(F.avg(F.col("is_case").cast("double")), 6).alias("prevalence"))


_DEMO = f"(SELECT truth_id AS person, gender, (year(birth_date) // 10 * 10)::INT AS born FROM {_I})"
_AFTER = "(SELECT o_custkey AS person, l_shipdate FROM lineitem JOIN part ON p_partkey = l_partkey JOIN orders ON o_orderkey = l_orderkey WHERE l_returnflag = 'R' AND contains(p_type, 'PROMO') AND l_quantity >= 45)"


@query(f"""WITH x AS (SELECT e.person, e.first_exposure, count(l_shipdate) AS k, min(CASE WHEN l_shipdate > e.first_exposure THEN l_shipdate END) AS first_outcome FROM {_EXP} e LEFT JOIN {_AFTER} o USING (person) GROUP BY ALL)
SELECT count(*) AS exposed, count(*) FILTER (WHERE k > 0) AS with_outcome, count(first_outcome) AS diseased, round(count(first_outcome) / count(*), 6) AS incidence, strftime(min(first_outcome), '%Y-%m-%d') AS earliest FROM x""")
def study_cohort_mediated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The cohort study through tokens, site filters and the exact step."""
    c = studies.Mediated(spark, sf_dir, TEST_KEY).cohort()
    out = c.agg(F.count("*").alias("exposed"), F.count("outcomes").alias("with_outcome"), F.count("first_outcome").alias("diseased"), F.date_format(F.min("first_outcome"), "yyyy-MM-dd").alias("earliest"))
    return out.withColumn("incidence", F.round(F.col("diseased") / F.col("exposed"), 6))


@query(f"""WITH x AS (SELECT e.person, min(CASE WHEN l_shipdate > e.first_exposure THEN l_shipdate END) AS first_outcome FROM {_EXP} e LEFT JOIN {_AFTER} o USING (person) GROUP BY ALL)
SELECT gender, born, count(*) AS people, count(first_outcome) AS diseased FROM x JOIN {_DEMO} USING (person) GROUP BY ALL HAVING count(*) >= 5""")
def study_cohort_demographics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mediated cohort by gender and decade of birth; groups under five people are not released."""
    c = studies.Mediated(spark, sf_dir, TEST_KEY).cohort()
    return disclosure.release(c, ["gender", "born"], "token", {"diseased": F.count("first_outcome")})


@query(f"WITH x AS (SELECT {_CELLS} FROM {_CC}) SELECT a, b, c, d, round((a + b) / (a + b + c + d), 6) AS prevalence, round((a / (a + c)) / nullif(b / (b + d), 0), 6) AS relative_risk, round(a * d / nullif(b * c, 0), 6) AS odds_ratio FROM x")
def study_case_control_mediated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return studies.ratios(studies.two_by_two(studies.Mediated(spark, sf_dir, TEST_KEY).case_control()))


@query(f"SELECT nation, segment, count(*) AS people, round(avg(is_case::INT), 6) AS prevalence FROM {_CC} GROUP BY CUBE (nation, segment) HAVING count(*) >= 5")
def study_prevalence_mediated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prevalence by nation and segment, for groups of five people or more."""
    c = studies.Mediated(spark, sf_dir, TEST_KEY).case_control().cube("nation", "segment")
    return c.agg(F.count("*").alias("people"), F.round(F.avg(F.col("is_case").cast("double")), 6).alias("prevalence")).where("people >= 5")


_HIST = "(PARTITION BY user_id ORDER BY ts, event_id)"


@query(f"SELECT event_id, n_before, n_after, strftime(last_before, '%Y-%m-%d %H:%M:%S') AS last_before, strftime(first_after, '%Y-%m-%d %H:%M:%S') AS first_after FROM (SELECT event_id, event_type, value, row_number() OVER {_HIST} - 1 AS n_before, count(*) OVER (PARTITION BY user_id) - row_number() OVER {_HIST} AS n_after, lag(ts) OVER {_HIST} AS last_before, lead(ts) OVER {_HIST} AS first_after FROM events) WHERE event_type = 'error' AND value > 150")
def study_history(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").select("event_id", F.col("user_id").alias("person"), F.col("ts").alias("event_time"), "event_type", "value")
    h = studies.history(e, (F.col("event_type") == "error") & (F.col("value") > 150))
    fmt = lambda c: F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c)
    return h.select("event_id", F.col("n_before").cast("long").alias("n_before"), F.col("n_after").cast("long").alias("n_after"), fmt("last_before"), fmt("first_after"))


@query("SELECT followed, count(*) AS persons FROM (SELECT user_id, coalesce(max(ts) FILTER (WHERE event_type = 'purchase' AND value > 100) > min(ts) FILTER (WHERE event_type = 'error' AND value > 150), false) AS followed FROM events GROUP BY user_id HAVING count(*) FILTER (WHERE event_type = 'error' AND value > 150) > 0) GROUP BY followed")
def study_temporal_pattern(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").select(F.col("user_id").alias("person"), F.col("ts").alias("event_time"), "event_type", "value")
    p = studies.temporal_pattern(e, (F.col("event_type") == "error") & (F.col("value") > 150), (F.col("event_type") == "purchase") & (F.col("value") > 100))
    return p.groupBy("followed").agg(F.count("*").alias("persons"))


# releases ----------------------------------------------------------------------------------


@query("SELECT c_nationkey, count(*) AS people, round(avg(c_acctbal), 4) AS balance FROM customer WHERE c_mktsegment = 'BUILDING' GROUP BY 1 HAVING count(*) >= 5")
def disclose_min_cell(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "customer").where("c_mktsegment = 'BUILDING'").withColumn("token", hmac_code(message(F.lit("person"), F.col("c_custkey")), TEST_KEY))
    return disclosure.release(c, ["c_nationkey"], "token", {"balance": F.round(F.avg("c_acctbal"), 4)})


@query("SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS o_orderdate, regexp_replace(regexp_replace(regexp_replace(o_orderpriority, '[a-z]', 'x', 'g'), '[A-Z]', 'X', 'g'), '[0-9]', 'n', 'g') AS o_orderpriority FROM orders")
def disclose_scrub(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    return disclosure.scrub(o, drop=("o_custkey",), mask=("o_orderpriority",), month=("o_orderdate",)).withColumn("o_orderdate", F.date_format("o_orderdate", "yyyy-MM-dd"))


@query(f"SELECT event_type, count(*) AS n FROM ({sites.scatter_sql('events', 'event_id', 8)}) GROUP BY event_type")
def disclose_hide_site(spark: SparkSession, sf_dir: str) -> DataFrame:
    hidden = disclosure.hide_site(sites.scatter(load(spark, sf_dir, "events").select("event_id", "event_type"), "event_id", 8))
    return hidden.groupBy("event_type").agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment, count(*) AS people FROM customer GROUP BY c_mktsegment")
def disclose_split_identity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Identifiers and facts apart, joined again on the row token at a linkage node."""
    ids, facts = disclosure.split_identity(load(spark, sf_dir, "customer"), ["c_custkey", "c_name"], "query-7")
    return facts.join(ids, "row_token").groupBy("c_mktsegment").agg(F.count("*").alias("people"))


@query("SELECT count(*) AS facts FROM events")
def mediate_dedupe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Replicas at several sites count once."""
    return mediator.dedupe(_event_sites(spark, sf_dir)).agg(F.count("*").alias("facts"))


_FLAG = "SELECT DISTINCT user_id AS p FROM events WHERE event_type = 'error' AND value > 50"


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seed a cohort in one source, follow it through a filter of ratio 2 into another, exact at the end."""
    e = mediator.tokenise(sites.scatter(load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value"), "event_id", 8), "user_id", TEST_KEY)
    members = cut(mediator.cohort(mediator.select_round(e, (F.col("event_type") == "error") & (F.col("value") > 50))), "cohort")
    m = members.count()
    bits = sizing.bits_for(2.0, m) if m else None
    policy = spark.createDataFrame([(s, bits) for s in range(16)], "site_id int, bits int")
    back = mediator.semi_join_round(_order_sites(spark, sf_dir), members, policy)
    facts = mediator.dedupe(mediator.exact_match(back, members))
    return disclosure.release(facts, ["o_orderpriority"], "token", {"facts": F.count("*"), "total": F.round(F.sum("o_totalprice"), 2)}, 1)


@query(f"SELECT o_orderpriority, count(DISTINCT o_custkey) AS people, count(*) AS facts, round(sum(o_totalprice), 2) AS total FROM orders WHERE o_custkey IN ({_FLAG}) GROUP BY 1")
def mediate_flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return flagship(spark, sf_dir)




@query(f"SELECT event_type, count(DISTINCT user_id) AS people, count(*) AS facts, 8::INT AS sites_asked, (SELECT count(DISTINCT site_id) FROM ({sites.scatter_sql('events', 'event_id', 8)}))::INT AS sites_answered FROM events WHERE value > 20 AND user_id IN ({_SEED}) GROUP BY event_type HAVING count(DISTINCT user_id) >= 5")
def network_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Select, semi-join, exact step and release through the network object."""
    e = sites.scatter(load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value"), "event_id", 8)
    q = Network(spark, e, "user_id", sites.policy(spark)).query("study", TEST_KEY)
    facts = q.semi_join(q.select(SEED), "value > 20")
    return q.release(facts, ["event_type"], {"facts": F.count("*")})


@query("SELECT b AS bits, round(1 - exp(1000 * ln(1 - 1.0::DOUBLE / (1 << b))), 6) AS occ, round(lam / (lam + 99), 6) AS after FROM (SELECT b, 1 / (1 - exp(1000 * ln(1 - 1.0::DOUBLE / (1 << b)))) AS lam FROM (SELECT unnest(range(4, 25)) AS b))")
def sql_function_set(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The registered SQL functions on a grid of widths, at a prior of 1 %."""
    register(spark)
    return spark.sql("SELECT id AS bits, round(vj_occupancy(power(2D, id), 1000D, 1D), 6) AS occ, round(vj_posterior(0.01D, vj_likelihood_ratio(power(2D, id), 1000D, 1D, 1D)), 6) AS after FROM range(4, 25)")
