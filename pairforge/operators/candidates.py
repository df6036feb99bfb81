"""Candidate sets: unions with provenance, their algebra, and what blocking keeps."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairforge.session import staged

PAIR = ["l_id", "r_id"]


@dataclass(frozen=True)
class ClassedPairs:
    """A set of pairs with provenance, of which those that frequent tokens alone make are not listed.

    members: side ('l' or 'r'), rid, class_id, the least rid of a class. classes: l_class, r_class, n, prov: all n pairs of their
    records are in the set, with that prov unless they are listed. pairs: l_id, r_id, prov, base: the listed pairs, once each; base
    is the prov that their classes would give them, and 0 where these do not meet. prov always has base's bits.
    """

    members: DataFrame
    classes: DataFrame
    pairs: DataFrame

    def tally(self) -> DataFrame:
        """prov, n: numbers of pairs, from counts of classes and listed pairs."""
        n = self.classes.select("prov", F.col("n").cast("long").alias("n"))
        n = n.unionByName(self.pairs.groupBy("prov").agg(F.count("*").alias("n")))
        less = self.pairs.where("base > 0").groupBy(F.col("base").alias("prov")).agg((-F.count("*")).alias("n"))
        return n.unionByName(less).groupBy("prov").agg(F.sum("n").alias("n")).where("n > 0")

    def product(self) -> DataFrame:
        """l_id, r_id, prov: all pairs of classes that meet, listed or not. Never shuffled: right records go to left ones in lists."""
        parts = int(self.members.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        a = self.members.where("side = 'l'").select(F.col("rid").alias("l_id"), F.col("class_id").alias("l_class"))
        b = self.members.where("side = 'r'").select(F.col("rid").alias("r_id"), F.col("class_id").alias("r_class"))
        lists = staged(b.groupBy("r_class", F.pmod(F.xxhash64("r_id"), F.lit(64)).alias("_p")).agg(F.collect_list("r_id").alias("r_ids")).drop("_p"), "lists")
        a = staged(a.join(self.classes.drop("n"), "l_class").select("l_id", "r_class", "prov").repartition(parts, "l_id"), "lefts")
        return a.join(lists, "r_class").select("l_id", F.explode("r_ids").alias("r_id"), "prov")

    def tiles(self, rows: int = 2048, lefts: Column | None = None) -> DataFrame:
        """l_ids, r_ids: the pairs of product() as products of two lists of about `rows` records, a row each; lefts is a condition on l_id."""
        parts = 4 * int(self.members.sparkSession.conf.get("spark.sql.shuffle.partitions"))

        def lists(s: str) -> DataFrame:
            m = self.members.where(F.col("side") == s).select(F.col("rid").alias(f"{s}_id"), F.col("class_id").alias(f"{s}_class"))
            m = m if s == "r" or lefts is None else m.where(lefts)
            blocks = m.groupBy(f"{s}_class").agg(F.ceil(F.count("*") / rows).alias("_n"))
            dealt = m.join(blocks, f"{s}_class").groupBy(f"{s}_class", F.pmod(F.xxhash64(f"{s}_id"), F.col("_n")).alias("_b"))
            return staged(dealt.agg(F.collect_list(f"{s}_id").alias(f"{s}_ids")).drop("_b"), "lists")

        return self.classes.select("l_class", "r_class").join(lists("l"), "l_class").join(lists("r"), "r_class").select("l_ids", "r_ids").repartition(parts)

    def all_pairs(self) -> DataFrame:
        """l_id, r_id: every pair once, as a stream without a shuffle of pairs; there may be very many."""
        return self.product().select(*PAIR).unionByName(self.pairs.where("base = 0").select(*PAIR))

    def among(self, pairs: DataFrame) -> DataFrame:
        """pairs (l_id, r_id) with the prov that their classes give them, 0 where these do not meet; listed pairs are not looked up."""
        got = pairs.select(*PAIR)
        for s in "lr":
            got = got.join(self.members.where(F.col("side") == s).select(F.col("rid").alias(f"{s}_id"), F.col("class_id").alias(f"{s}_class")), f"{s}_id", "left")
        got = got.join(self.classes.select("l_class", "r_class", "prov"), ["l_class", "r_class"], "left")
        return got.select(*PAIR, F.coalesce("prov", F.lit(0)).alias("prov"))

    def table(self) -> DataFrame:
        """All in one table, by part: 'record' (side, rid, class_id), 'classes' (l_id, r_id: the classes, prov) and 'pair' (l_id, r_id, prov)."""
        cols = {"part": "string", "side": "string", "rid": "long", "class_id": "long", "l_id": "long", "r_id": "long", "prov": "int"}
        parts = {"record": self.members, "classes": self.classes.select(F.col("l_class").alias("l_id"), F.col("r_class").alias("r_id"), "prov"), "pair": self.pairs.select(*PAIR, "prov")}
        out = None
        for name, df in parts.items():
            df = df.withColumn("part", F.lit(name))
            one = df.select(*[(F.col(c) if c in df.columns else F.lit(None)).cast(t).alias(c) for c, t in cols.items()])
            out = one if out is None else out.unionByName(one)
        return out


def add_rules(c: ClassedPairs, rules: Mapping[int, DataFrame]) -> ClassedPairs:
    """c with the pairs of rules, each under its bit; they are listed. The bits of c make room: they are moved up by the number of rules."""
    up = len(rules)
    moved = ClassedPairs(c.members, c.classes.withColumn("prov", F.shiftleft("prov", up)), c.pairs.select(*PAIR, *[F.shiftleft(x, up).alias(x) for x in ("prov", "base")]))
    out = moved.pairs
    for bit, pairs in rules.items():
        got = moved.among(pairs.select(*PAIR).distinct())
        out = out.unionByName(got.select(*PAIR, F.col("prov").bitwiseOR(1 << bit).alias("prov"), F.col("prov").alias("base")))
    return ClassedPairs(moved.members, moved.classes, staged(out.groupBy(*PAIR).agg(F.bit_or("prov").alias("prov"), F.max("base").alias("base")), "listed"))


def compare_classed(c: ClassedPairs) -> DataFrame:
    """As compare_candidates, for the two lowest bits of a set by classes."""
    n = lambda test: F.coalesce(F.sum(F.when(test, F.col("n"))), F.lit(0))
    p = F.col("prov")
    return c.tally().agg(n(p.bitwiseAND(1) > 0).alias("n_a"), n(p.bitwiseAND(2) > 0).alias("n_b"), n(p == 3).alias("n_both"), n(p == 1).alias("n_a_only"), n(p == 2).alias("n_b_only"))


def union_candidates(parts: Mapping[str, DataFrame]) -> DataFrame:
    """l_id, r_id, prov: bit i is set if part i (in the mapping's order) has the pair."""
    out = None
    for i, df in enumerate(parts.values()):
        one = df.select(*PAIR, F.lit(1 << i).alias("prov"))
        out = one if out is None else out.unionByName(one)
    return out.groupBy(*PAIR).agg(F.bit_or("prov").alias("prov"))


def compare_candidates(a: DataFrame, b: DataFrame) -> DataFrame:
    """n_a, n_b, n_both, n_a_only, n_b_only of two sets of pairs, from one shuffle."""
    both = union_candidates({"a": a, "b": b})
    return both.agg(
        F.count_if(F.col("prov").bitwiseAND(1) > 0).alias("n_a"), F.count_if(F.col("prov").bitwiseAND(2) > 0).alias("n_b"),
        F.count_if(F.col("prov") == 3).alias("n_both"), F.count_if(F.col("prov") == 1).alias("n_a_only"), F.count_if(F.col("prov") == 2).alias("n_b_only"),
    )


def extend_candidates(c: DataFrame, new: DataFrame, bit: int) -> DataFrame:
    """c plus new pairs; pairs of new get that provenance bit, in c or not."""
    return c.select(*PAIR, "prov").unionByName(new.select(*PAIR, F.lit(1 << bit).alias("prov"))).groupBy(*PAIR).agg(F.bit_or("prov").alias("prov"))


def minus(c: DataFrame, gone: DataFrame) -> DataFrame:
    return c.join(gone.select(*PAIR).distinct(), PAIR, "left_anti")


def blocking_report(c: DataFrame | ClassedPairs, l: DataFrame, r: DataFrame) -> DataFrame:
    """n_l, n_r, n_pairs, reduction (share of all pairs avoided)."""
    n_pairs = c.tally().agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_pairs")) if isinstance(c, ClassedPairs) else c.agg(F.count("*").alias("n_pairs"))
    n = n_pairs.crossJoin(l.agg(F.count("*").alias("n_l"))).crossJoin(r.agg(F.count("*").alias("n_r")))  # one row each
    return n.select("n_l", "n_r", "n_pairs", (1 - F.col("n_pairs") / (F.col("n_l").cast("double") * F.col("n_r"))).alias("reduction"))


def pair_completeness(c: DataFrame, wanted: DataFrame) -> DataFrame:
    """n_wanted, n_kept, completeness of the wanted pairs in c."""
    hit = wanted.select(*PAIR).distinct().join(c.select(*PAIR).distinct().withColumn("_in", F.lit(1)), PAIR, "left")
    return hit.agg(F.count("*").alias("n_wanted"), F.count("_in").alias("n_kept")).withColumn("completeness", F.try_divide(F.col("n_kept").cast("double"), F.col("n_wanted")))


def blocking_loss(c: DataFrame, rule_pairs: DataFrame) -> DataFrame:
    """n_rule_all, n_in_c, n_lost: pairs of a rule over whole tables against those that blocking kept."""
    return pair_completeness(c, rule_pairs).select(F.col("n_wanted").alias("n_rule_all"), F.col("n_kept").alias("n_in_c"), (F.col("n_wanted") - F.col("n_kept")).alias("n_lost"))


def match_density_of_all(l: DataFrame, r: DataFrame, gold: DataFrame) -> DataFrame:
    """n, n_match, share of true matches among all pairs of the tables, from counts alone."""
    hit = gold.select(*PAIR).distinct().join(l.select(F.col("rid").alias("l_id")), "l_id", "left_semi").join(r.select(F.col("rid").alias("r_id")), "r_id", "left_semi")
    n = hit.agg(F.count("*").alias("n_match")).crossJoin(l.agg(F.count("*").alias("a"))).crossJoin(r.agg(F.count("*").alias("b")))  # one row each
    return n.select((F.col("a") * F.col("b")).alias("n"), "n_match").withColumn("share", F.try_divide(F.col("n_match").cast("double"), F.col("n")))


def match_density(pairs: DataFrame, gold: DataFrame) -> DataFrame:
    """n, n_match, share of true matches among pairs."""
    hit = pairs.select(*PAIR).join(gold.select(*PAIR).distinct().withColumn("_m", F.lit(1)), PAIR, "left")
    return hit.agg(F.count("*").alias("n"), F.count("_m").alias("n_match")).withColumn("share", F.try_divide(F.col("n_match").cast("double"), F.col("n")))
