"""Distribution of identifier combinations: entropy, per-value ratios, search for a combination."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def profile(df: DataFrame, cols: list[str]) -> DataFrame:
    """One row: people, distinct combinations, bits if uniform, entropy in bits, heaviest and lightest share."""
    counts = df.groupBy(*cols).agg(F.count("*").alias("c"))
    total = counts.agg(F.sum("c").alias("n"))  # one row
    p = F.col("c") / F.col("n")
    return counts.crossJoin(F.broadcast(total)).agg(
        F.sum("c").alias("people"), F.count("*").alias("combinations"), F.round(F.log2(F.count("*").cast("double")), 6).alias("bits"),
        F.round(-F.sum(p * F.log2(p)), 6).alias("entropy"), F.round(F.max(p), 9).alias("heaviest"), F.round(F.min(p), 9).alias("lightest"),
    )


def per_value_ratio(df: DataFrame, cols: list[str], m: int) -> DataFrame:
    """Likelihood ratio of each value when ``m`` members are drawn like the population: common low, rare high."""
    counts = df.groupBy(*cols).agg(F.count("*").alias("c"))
    total = counts.agg(F.sum("c").alias("n"))
    p = F.col("c") / F.col("n")
    share: Column = -F.expm1(F.lit(m) * F.log1p(-F.least(p, F.lit(0.999999999))))
    return counts.crossJoin(F.broadcast(total)).select(*cols, "c", F.round(p, 9).alias("p"), F.round(1 / share, 6).alias("lam"))


def rank_combinations(df: DataFrame, subsets: list[list[str]]) -> DataFrame:
    """Profile of each field subset, in one pass over the expanded rows."""
    every = F.array(*[F.struct(F.lit("+".join(s)).alias("fields"), F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("~")) for c in s]).alias("value")) for s in subsets])
    counts = df.select(F.explode(every).alias("x")).groupBy("x.fields", "x.value").agg(F.count("*").alias("c"))
    per = counts.groupBy("fields").agg(F.sum("c").alias("n"), F.count("*").alias("combinations"), F.sum(F.col("c") * F.log2(F.col("c").cast("double"))).alias("cl"), F.max("c").alias("top"))
    return per.select("fields", "combinations", F.round(F.log2(F.col("n").cast("double")) - F.col("cl") / F.col("n"), 6).alias("entropy"), F.round(F.col("top") / F.col("n"), 9).alias("heaviest"))
