"""What leaves the mediator: scrubbed rows, aggregates with a least cell size, hidden sites."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

EMAIL = "[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\\.[A-Za-z0-9-]+)+"


def scrub(df: DataFrame, drop: tuple[str, ...] = (), mask: tuple[str, ...] = (), month: tuple[str, ...] = (), text: tuple[str, ...] = ()) -> DataFrame:
    """Drop columns, mask letters and digits, cut dates to months, blank e-mail addresses in text."""
    new = {c: F.mask(F.col(c)) for c in mask} | {c: F.date_trunc("month", c) for c in month} | {c: F.regexp_replace(c, EMAIL, "<email>") for c in text}
    return df.drop(*drop).withColumns(new) if new else df.drop(*drop)


def release(df: DataFrame, by: list[str], person: str, measures: dict[str, Column], min_cell: int = 5) -> DataFrame:
    """Aggregates of groups of ``min_cell`` people or more; the person code is not among the columns."""
    return df.groupBy(*by).agg(F.count_distinct(person).alias("people"), *[c.alias(n) for n, c in measures.items()]).where(F.col("people") >= min_cell)


def hide_site(df: DataFrame, salt: int = 7) -> DataFrame:
    """Without the site column and in an order that says nothing about it."""
    return df.drop("site_id").repartition(F.xxhash64(*[c for c in df.columns if c != "site_id"], F.lit(salt)))


def split_identity(df: DataFrame, identity: list[str], salt: str) -> tuple[DataFrame, DataFrame]:
    """(identifiers, facts) that only a per-query row token connects."""
    token = F.sha2(F.concat_ws("|", F.lit(salt), *[F.col(c).cast("string") for c in df.columns]), 256)
    both = df.withColumn("row_token", token)
    return both.select("row_token", *identity), both.drop(*identity)
