"""Record linkage on identifier combinations: rules, classes, comparison vectors, weights, accuracy."""

from __future__ import annotations

import math
from functools import reduce
from itertools import combinations, product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.scratch import cut, drop


def edges(left: DataFrame, right: DataFrame) -> DataFrame:
    """(left_id, right_id, rule_id) of records that agree on a rule's code.

    Inputs have columns id, rule_id, code.
    """
    a, b = left.select("rule_id", "code", F.col("id").alias("left_id")), right.select("rule_id", "code", F.col("id").alias("right_id"))
    return a.join(b, ["rule_id", "code"]).select("left_id", "right_id", "rule_id")


def match_any(left: DataFrame, right: DataFrame) -> DataFrame:
    """Distinct pairs that agree on at least one rule."""
    return edges(left, right).select("left_id", "right_id").distinct()


def gamma(pairs: DataFrame, rules: list[int]) -> DataFrame:
    """Comparison vector of each pair as a number: bit i is set if rule i agrees."""
    bits = [F.max(F.when(F.col("rule_id") == r, F.lit(1 << i)).otherwise(0)) for i, r in enumerate(rules)]
    total = bits[0]
    for b in bits[1:]:
        total = total + b
    return pairs.groupBy("left_id", "right_id").agg(total.alias("gamma"))


def accuracy(predicted: DataFrame, true: DataFrame, records: DataFrame | None = None) -> DataFrame:
    """tp, fp, fn, sensitivity, ppv, f1 of distinct pairs (left_id, right_id).

    ``records`` (one row: n_left, n_right) adds specificity, the share of all untrue pairs that were not predicted.
    """
    p, t = predicted.select("left_id", "right_id", F.lit(1).alias("p")), true.select("left_id", "right_id", F.lit(1).alias("t"))
    c = p.join(t, ["left_id", "right_id"], "full").agg(F.count_if(F.col("p").isNotNull() & F.col("t").isNotNull()).alias("tp"), F.count_if(F.col("t").isNull()).alias("fp"), F.count_if(F.col("p").isNull()).alias("fn"))
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    out = c.select("tp", "fp", "fn", F.round(tp / (tp + fn), 6).alias("sensitivity"), F.round(tp / (tp + fp), 6).alias("ppv"), F.round(2 * tp / (2 * tp + fp + fn), 6).alias("f1"))
    if records is None:
        return out
    untrue = F.col("n_left").cast("double") * F.col("n_right") - (tp + fn)
    return out.crossJoin(F.broadcast(records)).withColumn("specificity", F.round(1 - fp / untrue, 9)).drop("n_left", "n_right")


def star_edges(records: DataFrame) -> DataFrame:
    """Every record of a (rule, code) group tied to the group's least record: linear in the group."""
    low = records.groupBy("rule_id", "code").agg(F.min("id").alias("v"))
    return records.join(low, ["rule_id", "code"]).select(F.col("id").alias("u"), "v").where("u <> v").distinct()


def components(edge: DataFrame, nodes: DataFrame, max_iter: int = 40) -> DataFrame:
    """(id, class) of all records by least labels, with pointer jumping, until nothing changes.

    Each round is a table in the shared folder, so that a lost executor costs one round; the
    last round's goes when the next is written.
    """
    both = cut(edge.select("u", "v").unionByName(edge.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct(), "edges")
    label = nodes.select("id", F.col("id").alias("class"))
    last = None
    for _ in range(max_iter):
        near = both.join(label, both["v"] == label["id"]).groupBy("u").agg(F.min("class").alias("m"))
        step = label.join(near, label["id"] == near["u"], "left").select("id", F.col("class").alias("old"), F.least("class", F.coalesce("m", "class")).alias("class"))
        jump = step.select(F.col("id").alias("_i"), F.col("class").alias("_c"))
        new = cut(step.join(jump, step["class"] == jump["_i"], "left").select("id", "old", F.least("class", F.coalesce("_c", "class")).alias("class")), "classes")
        if last is not None:
            drop(last)
        last = new
        if new.where("old <> class").isEmpty():
            return new.select("id", "class")
        label = new.select("id", "class")
    raise RuntimeError("classes did not settle")


def missed_share(records: DataFrame, have_code: Column, by: list[Column] | None = None) -> DataFrame:
    """Share of people for whom a rule has no code, in all or by sub-population."""
    return records.groupBy(*(by or [])).agg(F.count("*").alias("people"), F.count_if(have_code.isNull()).alias("missed")).withColumn("share", F.round(F.col("missed") / F.col("people"), 6))


def fs_weight(agree: list[Column], m: list[float], u: list[float]) -> Column:
    """Sum of log2 agreement and disagreement weights of independent fields; a null comparison adds nothing."""
    total = F.lit(0.0)
    for a, mi, ui in zip(agree, m, u):
        total = total + F.when(a, math.log2(mi / ui)).when(~a, math.log2((1 - mi) / (1 - ui))).otherwise(0.0)
    return total


def outcome_counts(a: DataFrame, b: DataFrame, fields: list[str], blocks: list[tuple[str, ...]], rare: list[str], by: str | None = None) -> DataFrame:
    """How many pairs of a record of ``a`` and one of ``b`` show each outcome of the comparison: a boolean column
    per field (null if either value is missing) and ``pairs``.

    A pair counts if it agrees on all fields of one of ``blocks``.  Pairs that agree on one of the ``rare`` fields
    (identifiers: few records share a value) are formed; all others are only counted, so that a common value costs
    what its records cost, not their square.  Records per value of a set of the other fields, multiplied over the
    sides, are the pairs that agree on at least this set; alternating sums give those that agree on no more.
    With ``by``, a field among the others, the column ``value`` holds its value where it agrees.
    """
    bit = {f: 1 << i for i, f in enumerate(fields)}
    dense = [f for f in fields if f not in rare]
    others = sum(bit[f] for f in dense)
    sets = {sum(bit[f] for f in s): s for k in range(1, len(dense) + 1) for s in combinations(dense, k) if any(set(x) <= set(s) for x in blocks)}
    has = lambda c, x: F.col(c).bitwiseAND(F.lit(x)) == x
    flags = lambda test: reduce(Column.__add__, [F.when(test(f), bit[f]).otherwise(0) for f in fields])
    value = lambda c: F.when(has("agree", bit[by]), F.col(c)).alias("value") if by else F.lit(None).cast("string").alias("value")
    a, b = (d.select(*fields, flags(lambda f: F.col(f).isNull()).alias("absent")) for d in (a, b))

    parts = []
    for i, f in enumerate(rare):
        j = a.alias("a").join(b.alias("b"), F.col(f"a.{f}") == F.col(f"b.{f}"))
        j = j.select(flags(lambda x: F.col(f"a.{x}") == F.col(f"b.{x}")).alias("agree"), F.col("a.absent").bitwiseOR(F.col("b.absent")).alias("absent"), *([F.col(f"a.{by}").alias("_by")] if by else []))
        # a pair that agrees on several rare fields is formed in the first of them alone
        for x in rare[:i]:
            j = j.where(~has("agree", bit[x]))
        j = j.where(reduce(Column.__or__, [has("agree", sum(bit[x] for x in s)) for s in blocks]))
        formed = j.select("agree", "absent", value("_by")).groupBy("agree", "absent", "value").agg(F.count("*").alias("pairs"))
        # below, it is counted again among the pairs that agree on the same other fields
        again = formed.withColumns({"agree": F.col("agree").bitwiseAND(F.lit(others)), "pairs": -F.col("pairs")}).where(F.col("agree").isin(*sets))
        parts += [formed, again]
    if sets:
        # one driver round trip: which fields are missing together, on each side
        left, right = ([r["absent"] for r in d.select("absent").distinct().collect()] or [0] for d in (a, b))
        both = a.select(*dense, "absent", F.lit(True).alias("_a")).unionByName(b.select(*dense, "absent", F.lit(False).alias("_a")))
        number = [F.count_if((F.col("_a") == is_a) & (F.col("absent") == x)).alias(f"{side}{x}") for side, is_a, seen in (("l", True, left), ("r", False, right)) for x in seen]
        held = reduce(Column.__add__, [F.when(F.grouping(f) == 0, bit[f]).otherwise(0) for f in dense])
        cells = both.groupingSets([[F.col(f) for f in s] for s in sets.values()], *dense).agg(held.alias("held"), *number)
        joint = {}
        for x, y in product(left, right):
            joint.setdefault(x | y, []).append(F.col(f"l{x}") * F.col(f"r{y}"))
        sums = cells.groupBy("held", *([by] if by else [])).agg(F.array(*[F.struct(F.lit(x).alias("absent"), F.sum(reduce(Column.__add__, n)).alias("n")) for x, n in joint.items()]).alias("n"))
        # a missing value agrees with nothing
        least = sums.select("held", *([by] if by else []), F.inline("n")).where(F.col("held").bitwiseAND(F.col("absent")) == 0)
        signs = a.sparkSession.createDataFrame([(t, s, (-1) ** (t ^ s).bit_count()) for t in sets for s in sets if t & s == s], "held int, agree int, sign int")
        parts.append(least.join(F.broadcast(signs), "held").select("agree", "absent", value(by), (F.col("sign") * F.col("n")).alias("pairs")))
    out = reduce(DataFrame.unionByName, parts).groupBy("agree", "absent", "value").agg(F.sum("pairs").alias("pairs")).where("pairs <> 0")
    outcome = [F.when(~has("absent", bit[f]), has("agree", bit[f])).alias(f) for f in fields]
    return out.select(*outcome, *(["value"] if by else []), "pairs")


def fs_clipped_u(u: float, occupancy: float) -> float:
    """Chance agreement of outsiders once codes are clipped; true pairs are unaffected."""
    return u + (1 - u) * occupancy


def estimate_weights(labelled: DataFrame, fields: list[str]) -> DataFrame:
    """field, m, u from labelled pairs (is_match, one boolean agreement column per field, and pairs, the number of pairs that a row stands for)."""
    one = F.array(*[F.struct(F.lit(f).alias("field"), F.col(f).alias("agree")) for f in fields])
    long = labelled.select("is_match", "pairs", F.explode(one).alias("x")).select("is_match", "pairs", "x.field", "x.agree").where("agree is not null")
    rate = lambda match: F.round(F.sum(F.when(F.col("is_match") == match, F.col("agree").cast("long") * F.col("pairs"))) / F.sum(F.when(F.col("is_match") == match, F.col("pairs"))), 6)
    return long.groupBy("field").agg(rate(True).alias("m"), rate(False).alias("u"))
