"""Rules over pairs: a small serialisable predicate language, sure matches, negative rules, coverage."""

from __future__ import annotations

import json
from collections.abc import Callable, Mapping
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairforge.operators.blocking import block_equal

PAIR = ["l_id", "r_id"]
_OPS = {
    ">=": lambda a, b: a >= b, ">": lambda a, b: a > b, "<=": lambda a, b: a <= b, "<": lambda a, b: a < b,
    "=": lambda a, b: a == b, "!=": lambda a, b: a != b, "is_null": lambda a, b: a.isNull(), "not_null": lambda a, b: a.isNotNull(),
}


@dataclass(frozen=True)
class Cmp:
    """A feature against a constant. A null feature satisfies nothing but is_null."""

    feature: str
    op: str
    value: float | str | None = None

    def to_column(self) -> Column:
        got = _OPS[self.op](F.col(self.feature), F.lit(self.value))
        return got if self.op.endswith("null") else F.coalesce(got, F.lit(False))

    def to_dict(self) -> dict:
        return {"feature": self.feature, "op": self.op, "value": self.value}


@dataclass(frozen=True)
class Rule:
    """All or any of its parts; positive or negative; named."""

    kind: str
    parts: tuple
    name: str = ""
    positive: bool = True

    @staticmethod
    def all_of(*parts, name: str = "", positive: bool = True) -> Rule:
        return Rule("all", parts, name, positive)

    @staticmethod
    def any_of(*parts, name: str = "", positive: bool = True) -> Rule:
        return Rule("any", parts, name, positive)

    def to_column(self) -> Column:
        out = F.lit(self.kind == "all")
        for p in self.parts:
            out = (out & p.to_column()) if self.kind == "all" else (out | p.to_column())
        return out

    def to_dict(self) -> dict:
        return {"kind": self.kind, "name": self.name, "positive": self.positive, "parts": [p.to_dict() for p in self.parts]}

    def to_json(self) -> str:
        return json.dumps(self.to_dict())

    @staticmethod
    def from_json(text: str) -> Rule:
        def build(d: dict):
            return Cmp(d["feature"], d["op"], d["value"]) if "feature" in d else Rule(d["kind"], tuple(map(build, d["parts"])), d["name"], d["positive"])

        return build(json.loads(text))


@dataclass(frozen=True)
class SureRule:
    """A positive rule that is an equality of two keys (column names, or functions that build expressions), so it runs over whole tables as one equi join."""

    name: str
    left: Callable[[], Column] | str
    right: Callable[[], Column] | str

    def pairs(self, l: DataFrame, r: DataFrame) -> DataFrame:
        a, b = (x() if callable(x) else x for x in (self.left, self.right))
        return block_equal(l, r, a, b)


def apply_sure(l: DataFrame, r: DataFrame, rules: list[SureRule]) -> DataFrame:
    """l_id, r_id, rule: whole-table matches of all rules; a pair under several keeps the first."""
    out = None
    for i, rule in enumerate(rules):
        one = rule.pairs(l, r).select(*PAIR, F.struct(F.lit(i).alias("i"), F.lit(rule.name).alias("rule")).alias("x"))
        out = one if out is None else out.unionByName(one)
    return out.groupBy(*PAIR).agg(F.min("x").alias("x")).select(*PAIR, "x.rule")


def consume_sure(l: DataFrame, r: DataFrame, sure: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Both tables without records that a sure match already has; the option not taken by default."""
    a = l.join(sure.select(F.col("l_id").alias("rid")).distinct(), "rid", "left_anti")
    b = r.join(sure.select(F.col("r_id").alias("rid")).distinct(), "rid", "left_anti")
    return a, b


def fetch(pairs: DataFrame, l: DataFrame, r: DataFrame, l_cols: list[str], r_cols: list[str]) -> DataFrame:
    """Pairs with attributes of both sides as l_<name> and r_<name>."""
    a = l.select(F.col("rid").alias("l_id"), *[F.col(c).alias(f"l_{c}") for c in l_cols])
    b = r.select(F.col("rid").alias("r_id"), *[F.col(c).alias(f"r_{c}") for c in r_cols])
    return pairs.join(a, "l_id").join(b, "r_id")


def apply_negative(matches: DataFrame, fetched: DataFrame, *conditions: Column) -> tuple[DataFrame, DataFrame]:
    """(kept, flipped): matches flip where any condition holds on the fetched attributes; an unknown condition does not."""
    bad = F.lit(False)
    for c in conditions:
        bad = bad | F.coalesce(c, F.lit(False))
    flags = fetched.select(*PAIR, bad.alias("_bad"))
    got = matches.join(flags, PAIR, "left")
    return got.where("not coalesce(_bad, false)").drop("_bad"), got.where("_bad").drop("_bad")


def rule_coverage(rule_pairs: DataFrame, c: DataFrame, predicted: DataFrame) -> DataFrame:
    """n_rule_all, n_in_c, n_predicted: a rule's pairs over whole tables, in the candidates, and among predicted matches."""
    x = rule_pairs.select(*PAIR).distinct().join(c.select(*PAIR).distinct().withColumn("_c", F.lit(1)), PAIR, "left").join(predicted.select(*PAIR).distinct().withColumn("_p", F.lit(1)), PAIR, "left")
    return x.agg(F.count("*").alias("n_rule_all"), F.count("_c").alias("n_in_c"), F.count("_p").alias("n_predicted"))


def rules_from_mapping(specs: Mapping[str, str]) -> dict[str, Rule]:
    return {k: Rule.from_json(v) for k, v in specs.items()}
