"""Identity vectors derived from customer keys, with errors, and the rules over them.

The given tables hold no names; these are made from a hash of the key, the same in Spark
and in DuckDB (``*_sql`` texts).  ``truth_id`` serves tests alone.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keyedhash import QueryKey, hmac_code, message
from ..functions.phonetic import chain, nysiis, nysiis_sql

# fixed values: 64 common first names, the first ones the most frequent
FIRST = "JOHN JON MARY ROBERT PATRICIA MICHAEL JENNIFER DAVID LINDA WILLIAM ELIZABETH RICHARD BARBARA JOSEPH SUSAN THOMAS JESSICA CHARLES SARAH DANIEL KAREN MATTHEW LISA ANTHONY NANCY MARK BETTY DONALD SANDRA STEVEN ASHLEY PAUL EMILY ANDREW DONNA JOSHUA MICHELLE KENNETH CAROL KEVIN AMANDA BRIAN DOROTHY GEORGE MELISSA TIMOTHY DEBORAH RONALD STEPHANIE EDWARD REBECCA JASON SHARON JEFFREY LAURA RYAN CYNTHIA JACOB KATHLEEN GARY AMY NICHOLAS ANGELA ERIC".split()
# fixed values: syllables of last names
HEADS = "AL BER CAR DON EL FAR GOR HAR IN JAN KEL LOR MAR NOR OL PAR QUIN ROS SAN TOR".split()
TAILS = "BERG DALE ELL FORD GATE HAM ING KIN LEY MAN NER OVER PORT RICK SON TON US VILLE WELL YARD".split()


def h(tag: str, k: Column) -> Column:
    """A 32-bit hash of a tagged key."""
    return F.conv(F.substring(F.sha2(F.concat(F.lit(f"{tag}|"), k.cast("string")), 256), 1, 8), 16, 10).cast("long")


def h_sql(tag: str, k: str) -> str:
    return f"('0x' || substr(sha256('{tag}|' || ({k})::VARCHAR), 1, 8))::BIGINT"


def person(k: Column) -> dict[str, Column]:
    """Clean fields of the person with key ``k``."""
    u = lambda tag: h(tag, k) / F.lit(4294967296.0)
    first = F.floor(F.lit(64.0) * u("fn") * u("fn") * u("fn")).cast("int")
    last = F.floor(F.lit(400.0) * u("ln") * u("ln")).cast("int")
    pick = lambda words, i: F.element_at(F.array(*[F.lit(w) for w in words]), (i + 1).cast("int"))
    return {
        "first_name": pick(FIRST, first),
        "last_name": F.concat(pick(HEADS, F.floor(last / 20)), pick(TAILS, last % 20)),
        "gender": F.when(first % 2 == 0, "M").otherwise("F"),
        "birth_date": F.date_add(F.to_date(F.lit("1914-01-01")), (h("dob", k) % 32000).cast("int")),
        "number": F.when(h("miss", k) % 100 >= 31, F.lpad((h("num", k) % 1000000000).cast("string"), 9, "0")),
    }


def person_sql(k: str) -> dict[str, str]:
    u = lambda tag: f"({h_sql(tag, k)} / 4294967296e0)"
    first = f"floor(64e0 * {u('fn')} * {u('fn')} * {u('fn')})::INT"
    last = f"floor(400e0 * {u('ln')} * {u('ln')})::INT"
    words = lambda w: "[" + ", ".join(f"'{x}'" for x in w) + "]"
    return {
        "first_name": f"{words(FIRST)}[{first} + 1]",
        "last_name": f"{words(HEADS)}[({last}) // 20 + 1] || {words(TAILS)}[({last}) % 20 + 1]",
        "gender": f"CASE WHEN ({first}) % 2 = 0 THEN 'M' ELSE 'F' END",
        "birth_date": f"(DATE '1914-01-01' + ({h_sql('dob', k)} % 32000)::INT)::DATE",
        "number": f"CASE WHEN {h_sql('miss', k)} % 100 >= 31 THEN lpad(({h_sql('num', k)} % 1000000000)::VARCHAR, 9, '0') END",
    }


FIELDS = ("first_name", "last_name", "gender", "birth_date", "number")


def clean(customer: DataFrame) -> DataFrame:
    """truth_id and the identity fields of every customer."""
    k = F.col("c_custkey")
    return customer.select(k.alias("truth_id"), *[c.alias(n) for n, c in person(k).items()])


def clean_sql(source: str = "customer", k: str = "c_custkey") -> str:
    return f"SELECT {k} AS truth_id, " + ", ".join(f"{c} AS {n}" for n, c in person_sql(k).items()) + f" FROM {source}"


def corrupt(customer: DataFrame, tag: str = "err") -> DataFrame:
    """A second registration with errors: misspelling, nickname, swapped digits, a spouse's number, swapped day and month."""
    k = F.col("c_custkey")
    e = h(tag, k) % 100
    p, spouse = person(k), person(k.bitwiseXOR(F.lit(1)))
    d = p["birth_date"]
    swapped = F.when(F.dayofmonth(d) <= 12, F.make_date(F.year(d), F.dayofmonth(d), F.month(d))).otherwise(d)
    n = p["number"]
    return customer.select(
        k.alias("truth_id"),
        F.when(e < 4, F.concat(F.substring(p["first_name"], 1, 1), F.substring(p["first_name"], 3, 99))).when(e < 8, F.substring(p["first_name"], 1, 3)).otherwise(p["first_name"]).alias("first_name"),
        F.when((e >= 13) & (e < 16), F.concat(F.substring(p["last_name"], 1, 2), F.substring(p["last_name"], 4, 99))).otherwise(p["last_name"]).alias("last_name"),
        p["gender"].alias("gender"),
        F.when((e >= 16) & (e < 18), swapped).otherwise(d).alias("birth_date"),
        F.when((e >= 8) & (e < 11), F.concat(F.substring(n, 1, 2), F.substring(n, 4, 1), F.substring(n, 3, 1), F.substring(n, 5, 99))).when((e >= 11) & (e < 13), spouse["number"]).otherwise(n).alias("number"),
    )


def corrupt_sql(tag: str = "err", source: str = "customer", k: str = "c_custkey") -> str:
    p, spouse, e = person_sql(k), person_sql(f"xor({k}, 1)"), f"{h_sql(tag, k)} % 100"
    return f"""SELECT truth_id,
      CASE WHEN e < 4 THEN substr(first_name, 1, 1) || substr(first_name, 3) WHEN e < 8 THEN substr(first_name, 1, 3) ELSE first_name END AS first_name,
      CASE WHEN e BETWEEN 13 AND 15 THEN substr(last_name, 1, 2) || substr(last_name, 4) ELSE last_name END AS last_name, gender,
      CASE WHEN e BETWEEN 16 AND 17 AND day(birth_date) <= 12 THEN make_date(year(birth_date), day(birth_date), month(birth_date)) ELSE birth_date END AS birth_date,
      CASE WHEN e BETWEEN 8 AND 10 THEN substr(number, 1, 2) || substr(number, 4, 1) || substr(number, 3, 1) || substr(number, 5) WHEN e BETWEEN 11 AND 12 THEN spouse ELSE number END AS number
      FROM (SELECT {k} AS truth_id, {e} AS e, {spouse['number']} AS spouse, {", ".join(f"{c} AS {n}" for n, c in p.items())} FROM {source})"""


@dataclass(frozen=True)
class RuleSpec:
    """An identifier combination: all its parts must agree."""

    rule_id: int
    parts: tuple[str, ...]


# fixed values: the four combinations joined by OR, and the coarse fifth
RULES_OR4 = [
    RuleSpec(1, ("number", "phonetic", "year")),
    RuleSpec(2, ("number", "phonetic", "month")),
    RuleSpec(3, ("number", "phonetic", "day")),
    RuleSpec(4, ("last_name", "first_name", "birth_date")),
]
RULES_1_4 = [RULES_OR4[0], RULES_OR4[3]]
RULE_NUMBER_YEAR = RULES_OR4[0]
RULE_COARSE = RuleSpec(5, ("phonetic", "gender", "year"))


def part(name: str, phonetic: Column | None = None) -> Column:
    d = F.col("birth_date")
    return {"phonetic": nysiis(F.col("first_name")) if phonetic is None else phonetic, "year": F.year(d), "month": F.month(d), "day": F.dayofmonth(d)}.get(name, F.col(name))


def part_sql(name: str) -> str:
    return {"phonetic": nysiis_sql("first_name"), "year": "year(birth_date)", "month": "month(birth_date)", "day": "day(birth_date)"}.get(name, name)


def rule_message(rule: RuleSpec, phonetic: Column | None = None) -> Column:
    """The text that is hashed for a rule; null if any part is missing."""
    return message(F.lit(f"r{rule.rule_id}"), *[part(p, phonetic) for p in rule.parts])


def message_sql(*parts: str) -> str:
    return " || ".join(f"length(nullif(({p})::VARCHAR, ''))::VARCHAR || ':' || nullif(({p})::VARCHAR, '')" for p in parts)


def rule_message_sql(rule: RuleSpec) -> str:
    return message_sql(f"'r{rule.rule_id}'", *[part_sql(p) for p in rule.parts])


def rule_codes(people: DataFrame, rules: list[RuleSpec], key: QueryKey, keep: tuple[str, ...] = ("truth_id",)) -> DataFrame:
    """One row per person and rule with a full code; rules with a missing part give none."""
    # the phonetic chain is a column of its own: the optimiser doesn't copy it into every message
    people = people.withColumn("_chain", chain(F.col("first_name"))).withColumn("_phonetic", F.nullif(F.col("_chain"), F.lit("")))
    codes = F.array(*[F.struct(F.lit(r.rule_id).alias("rule_id"), hmac_code(rule_message(r, F.col("_phonetic")), key).alias("code")) for r in rules])
    return people.select(*keep, F.explode(codes).alias("c")).select(*keep, "c.rule_id", "c.code").where("code is not null")


def hmac_sql(text: str, key: QueryKey) -> str:
    """The keyed hash as DuckDB SQL, lower-case hex."""
    inner, outer = (p.hex() for p in key.pads())
    return f"sha256(unhex('{outer}') || unhex(sha256(unhex('{inner}') || encode({text}))))"


def rule_codes_sql(people: str, rules: list[RuleSpec], key: QueryKey, keep: str = "truth_id") -> str:
    """SELECT of keep, rule_id, code (hex) over a FROM item."""
    parts = [f"SELECT {keep}, {r.rule_id} AS rule_id, {hmac_sql(rule_message_sql(r), key)} AS code FROM {people} WHERE ({rule_message_sql(r)}) IS NOT NULL" for r in rules]
    return " UNION ALL ".join(parts)
