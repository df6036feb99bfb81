"""Cardinality of matches, one-to-one enforcement, record clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairforge.operators.components import connected_components
from pairforge.session import drop_staged, staged

PAIR = ["l_id", "r_id"]


def tag_cardinality(matches: DataFrame) -> DataFrame:
    """matches with kind: 1:1, 1:n, n:1 or n:m, by how many partners either record has."""
    nl = matches.groupBy("l_id").agg(F.count("*").alias("_nl"))
    nr = matches.groupBy("r_id").agg(F.count("*").alias("_nr"))
    kind = F.when((F.col("_nl") == 1) & (F.col("_nr") == 1), "1:1").when(F.col("_nr") == 1, "1:n").when(F.col("_nl") == 1, "n:1").otherwise("n:m")
    return matches.join(nl, "l_id").join(nr, "r_id").withColumn("kind", kind).drop("_nl", "_nr")


def cardinality(matches: DataFrame) -> DataFrame:
    """kind, n_pairs, n_l, n_r."""
    return tag_cardinality(matches).groupBy("kind").agg(F.count("*").alias("n_pairs"), F.count_distinct("l_id").alias("n_l"), F.count_distinct("r_id").alias("n_r"))


def one_to_one(matches: DataFrame, score: str = "score") -> DataFrame:
    """Pairs that are each other's best by score (ties by the other id).

    Best partners come from partial aggregates, so a record with very many matches is not sorted in one task.
    The matches are written first: they are read three times.
    """
    matches = staged(matches, "scored")

    def best(me: str, other: str) -> DataFrame:
        return matches.groupBy(me).agg(F.min(F.struct((-F.col(score)).alias("s"), F.col(other))).alias("x")).select(me, f"x.{other}")

    return matches.join(best("l_id", "r_id"), PAIR).join(best("r_id", "l_id"), PAIR).dropDuplicates(PAIR)


def one_to_one_greedy(matches: DataFrame, score: str = "score", max_rounds: int = 50) -> DataFrame:
    """Repeats mutual best over what is left until nothing is; each record ends with at most one partner."""
    left, out = staged(matches, "greedy"), None
    for _ in range(max_rounds):
        got = staged(one_to_one(left, score), "greedy")
        if not got.take(1):
            break
        out = got if out is None else out.unionByName(got)
        rest = left.join(got.select("l_id"), "l_id", "left_anti").join(got.select("r_id"), "r_id", "left_anti")
        nxt = staged(rest, "greedy")
        drop_staged(left)
        left = nxt
    return out if out is not None else left


def cluster_records(df: DataFrame, edges: DataFrame) -> DataFrame:
    """rid, cluster (least rid of its component) for all records; edges(a, b) link records of one table."""
    comp = connected_components(edges).withColumnRenamed("node", "rid")
    return df.select("rid").join(comp, "rid", "left").select("rid", F.coalesce("root", "rid").alias("cluster"))


def sibling_edges(matches: DataFrame, side: str) -> DataFrame:
    """Edges between records of one side that share a partner: a star around the least one, not all pairs."""
    me, other = ("l_id", "r_id") if side == "l" else ("r_id", "l_id")
    least = matches.groupBy(other).agg(F.min(me).alias("a"))
    return matches.join(least, other).where(F.col(me) != F.col("a")).select("a", F.col(me).alias("b")).distinct()


def match_clusters(matches: DataFrame, cl_l: DataFrame, cl_r: DataFrame) -> DataFrame:
    """l_cluster, r_cluster, n_pairs: one-to-one over clusters, each the other's best by number of record matches."""
    a = cl_l.select(F.col("rid").alias("l_id"), F.col("cluster").alias("l_cluster"))
    b = cl_r.select(F.col("rid").alias("r_id"), F.col("cluster").alias("r_cluster"))
    n = matches.join(a, "l_id").join(b, "r_id").groupBy("l_cluster", "r_cluster").agg(F.count("*").alias("n_pairs"))
    best = one_to_one(n.select(F.col("l_cluster").alias("l_id"), F.col("r_cluster").alias("r_id"), "n_pairs"), "n_pairs")
    return best.select(F.col("l_id").alias("l_cluster"), F.col("r_id").alias("r_cluster"), "n_pairs")


def match_components(matches: DataFrame) -> DataFrame:
    """side, id, cluster: components of the match graph over both tables (cluster: least left id)."""
    edges = matches.select((F.col("l_id") * 2).alias("a"), (F.col("r_id") * 2 + 1).alias("b"))
    comp = connected_components(edges)
    low = comp.where("node % 2 = 0").groupBy("root").agg(F.min(F.expr("node div 2")).alias("cluster"))
    return comp.join(low, "root").select(F.when(F.col("node") % 2 == 0, "l").otherwise("r").alias("side"), F.expr("node div 2").alias("id"), "cluster")
