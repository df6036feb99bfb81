"""Connected components of an edge table by alternating star contractions.

Each round replaces every neighbourhood by edges to its least member, first toward larger
neighbours, then toward smaller ones. Labels stay in DataFrames; each round is written to the
shared folder, as are the least neighbours before their join, so that it can be split at a hub. Only
two totals per round come to the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairforge.session import drop_staged, staged


def _large_star(e: DataFrame) -> DataFrame:
    both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).union(e.select(F.col("b").alias("u"), F.col("a").alias("v")))
    low = staged(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")), "low")
    return both.where("v > u").join(low, "u").where("v <> m").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(e: DataFrame) -> DataFrame:
    down = e.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    low = staged(down.groupBy("u").agg(F.min("v").alias("m")), "low")
    hooked = down.join(low, "u").where("v <> m").select(F.col("v").alias("a"), F.col("m").alias("b"))
    return hooked.union(low.select(F.col("u").alias("a"), F.col("m").alias("b"))).distinct()


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """edges(a, b) -> (node, root): root is the least node of the component.

    Nodes without an edge to another node are absent. Rows with a null end and self loops are ignored.
    An empty input gives an empty result. Raises if max_rounds does not suffice.
    """
    e = edges.select("a", "b").where("a is not null and b is not null and a <> b")
    cur = staged(e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "cc")
    seen = None
    for _ in range(max_rounds):
        large = staged(_large_star(cur), "cc")
        nxt = staged(_small_star(large), "cc")
        drop_staged(large)
        now = tuple(nxt.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        drop_staged(cur)
        cur = nxt
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return cur.select(F.col("a").alias("node"), F.col("b").alias("root")).union(cur.select(F.col("b").alias("node"), F.col("b").alias("root"))).distinct()
