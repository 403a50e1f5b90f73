"""Phonetic codes of first names as chains of regular expressions, alike in Spark and DuckDB."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: (pattern, replacement) in order; "1" in braces is the first group.  NYSIIS-type: every
#: vowel becomes A, silent H goes, repeated letters fall together.
RULES: list[tuple[str, str]] = [
    ("[^A-Z]", ""), ("^MAC", "MCC"), ("^KN", "NN"), ("^K", "C"), ("^P[HF]", "FF"), ("^SCH", "SSS"),
    ("(EE|IE)$", "Y"), ("(DT|RT|RD|NT|ND)$", "D"), ("(.)EV", "{1}AF"), ("(.)[EIOU]", "{1}A"), ("(.)[EIOU]", "{1}A"),
    ("Q", "G"), ("Z", "S"), ("(.)M", "{1}N"), ("(.)K", "{1}C"), ("(.)SCH", "{1}SSS"), ("(.)PH", "{1}FF"),
    ("([^A])H", "{1}"), ("(.)H([^A])", "{1}{2}"), ("(.)H$", "{1}"), ("AW", "A"),
] + [(f"{x}{x}+", x) for x in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"] + [("(.)S$", "{1}"), ("AY$", "Y"), ("(.)A$", "{1}")]


def chain(name: Column) -> Column:
    """The replacements one after the other; an empty name gives empty text."""
    out = F.upper(name)
    for pattern, new in RULES:
        out = F.regexp_replace(out, pattern, new.replace("{", "$").replace("}", ""))
    return out


def nysiis(name: Column) -> Column:
    """Null or empty stays null."""
    return F.nullif(chain(name), F.lit(""))


def nysiis_sql(name: str) -> str:
    """The same chain as DuckDB SQL."""
    out = f"upper({name})"
    for pattern, new in RULES:
        new = new.replace("{", "\\").replace("}", "")
        out = f"regexp_replace({out}, '{pattern}', '{new}', 'g')"
    return f"nullif({out}, '')"


def phonetic(name: Column, scheme: str = "nysiis") -> Column:
    """``nysiis`` (default) or the built-in ``soundex``."""
    return nysiis(name) if scheme == "nysiis" else F.soundex(name)
