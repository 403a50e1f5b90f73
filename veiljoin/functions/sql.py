"""Sizing measures and codes as SQL functions, which the optimiser inlines."""

from __future__ import annotations

from pyspark.sql import SparkSession

#: name, arguments, type and body
FUNCTIONS = {
    "vj_occupancy": ("n DOUBLE, m DOUBLE, k DOUBLE", "DOUBLE", "CASE WHEN n <= 1 THEN 1D ELSE -expm1(k * m * log1p(-1 / n)) END"),
    "vj_likelihood_ratio": ("n DOUBLE, m DOUBLE, k DOUBLE, l DOUBLE", "DOUBLE", "power(-expm1(k * m * log1p(-1 / n)), -l)"),
    "vj_range_for": ("lam DOUBLE, m DOUBLE, k DOUBLE", "DOUBLE", "CASE WHEN lam <= 1 OR m * k = 0 THEN 1D ELSE -1 / expm1(log1p(-1 / lam) / (k * m)) END"),
    "vj_fp_min": ("people DOUBLE, n DOUBLE, m DOUBLE", "DOUBLE", "CASE WHEN people * -expm1(m * log1p(-1 / n)) >= m AND people > m THEN (people * -expm1(m * log1p(-1 / n)) - m) / (people - m) END"),
    "vj_fp_all_of": ("n DOUBLE, m DOUBLE, k DOUBLE, l DOUBLE", "DOUBLE", "power(-expm1(k * m * log1p(-1 / n)), l)"),
    "vj_posterior": ("prior DOUBLE, lam DOUBLE", "DOUBLE", "lam * prior / (lam * prior + 1 - prior)"),
    "vj_short_code": ("code BINARY, bits INT", "BIGINT", "shiftrightunsigned(CAST(conv(substring(hex(code), 1, 15), 16, 10) AS BIGINT), 60 - bits)"),
    "vj_hmac": ("text STRING, inner_pad BINARY, outer_pad BINARY", "BINARY", "unhex(sha2(concat(outer_pad, unhex(sha2(concat(inner_pad, encode(text, 'UTF-8')), 256))), 256))"),
}


def register(spark: SparkSession) -> list[str]:
    """Creates the functions in this session; gives their names."""
    for name, (arguments, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")
    return list(FUNCTIONS)
