"""Connected components by alternating large-star and small-star steps.

Each step is a minimum per node and a join back, so that a node with very many
neighbours is spread over tasks like any skewed join; edges live in shared tables.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import Scratch


#: Edges that one task takes well.
EDGES_A_TASK = 50_000


def _digest(edges: DataFrame) -> tuple:
    r = edges.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("u", "v")).alias("x")).first()
    return r["n"], r["x"]


def star_components(edges: DataFrame, scratch: Scratch, tag: str = "cc", max_rounds: int = 60) -> DataFrame:
    """(node, component) of every node with an edge; a component is named by its least node.

    ``edges`` has columns u, v (long).  Loops and repeated edges are harmless; no edges
    give no rows.
    """
    tasks = edges.count() // EDGES_A_TASK + 1
    e = scratch.table(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct(), f"{tag}-0", tasks)
    seen = _digest(e)
    for i in range(1, max_rounds + 1):
        # large star: every larger neighbour of u is tied to the least of u and its neighbours
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = scratch.table(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), f"{tag}-{i}-low", tasks)
        large = scratch.table(both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), f"{tag}-{i}-large", tasks)
        # small star: u and its smaller neighbours are tied to the least of them
        low = scratch.table(large.groupBy("u").agg(F.min("v").alias("m")), f"{tag}-{i}-low2", tasks)
        rest = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        old, e = e, scratch.table(rest.unionByName(low.select("u", F.col("m").alias("v"))).distinct(), f"{tag}-{i}", tasks)
        now = _digest(e)
        for name in (f"{tag}-{i - 1}", f"{tag}-{i}-low", f"{tag}-{i}-large", f"{tag}-{i}-low2"):
            scratch.drop(name)
        if now == seen:
            return e.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
        seen = now
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
