"""From raw tables to two aligned match tables."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Correspondence:
    """One aligned attribute: its source column on each side (null where a side lacks it)."""

    name: str
    left: str | None
    right: str | None


@dataclass(frozen=True)
class MatchSchema:
    """Attribute -> kind (text, person, date, number, code). Checked against both tables."""

    kinds: tuple[tuple[str, str], ...]

    def check(self, *tables: DataFrame) -> None:
        for df in tables:
            lost = [a for a, _ in self.kinds if a not in df.columns]
            if lost:
                raise ValueError(f"missing attributes: {lost}")


def project(df: DataFrame, pairs: Sequence[Correspondence], side: str, keep: Sequence[str] = ()) -> DataFrame:
    """Only the aligned attributes of one side ('left' or 'right'), renamed, plus columns to keep."""
    cols = []
    for c in pairs:
        src = c.left if side == "left" else c.right
        cols.append((F.col(src) if src else F.lit(None).cast("string")).alias(c.name))
    return df.select(*keep, *cols)


def align(df: DataFrame, names: Mapping[str, str]) -> DataFrame:
    return df.withColumnsRenamed(dict(names))


def attach_multivalue(df: DataFrame, other: DataFrame, on: str, value: Column | str, name: str, sep: str = "|", distinct: bool = True) -> DataFrame:
    """Fold many values into a sorted array `name` and the text `name`_text; rows without any keep null. Aggregates before the join."""
    v = F.col(value) if isinstance(value, str) else value
    agg = F.collect_set("_v") if distinct else F.collect_list("_v")
    folded = other.select(F.col(on), v.alias("_v")).groupBy(on).agg(F.array_sort(agg).alias(name))
    return df.join(folded, on, "left").withColumn(f"{name}_text", F.array_join(name, sep))


def add_record_id(df: DataFrame, key: Sequence[str], name: str = "rid") -> DataFrame:
    """A stable 64-bit id from a natural key. For tables that need dense ids use dense_record_id."""
    return df.withColumn(name, F.xxhash64(*key))


def dense_record_id(df: DataFrame, order: Sequence[str], name: str = "rid") -> DataFrame:
    """Ids 0, 1, ... in the given total order: range partitions are numbered on their own, then shifted by those before."""
    from pyspark.sql import Window

    from pairforge.session import staged

    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_p", F.spark_partition_id())
    local = staged(ranged.withColumn("_i", F.row_number().over(Window.partitionBy("_p").orderBy(*order)) - 1), "rid")
    sizes = {x["_p"]: x["n"] for x in local.groupBy("_p").agg(F.count("*").alias("n")).collect()}  # one row a range
    base, rows = 0, []
    for p in sorted(sizes):
        rows.append((p, base))
        base += sizes[p]
    at = df.sparkSession.createDataFrame(rows, "_p int, _base long")
    return local.join(F.broadcast(at), "_p").withColumn(name, F.col("_base") + F.col("_i")).drop("_p", "_i", "_base")


def enrich(df: DataFrame, raw: DataFrame, on: str, cols: Sequence[str]) -> DataFrame:
    """Bring back raw columns that a later rule needs."""
    return df.join(raw.select(on, *cols), on, "left")


def infer_match_schema(l: DataFrame, r: DataFrame) -> MatchSchema:
    """Kinds from the types of attributes that both tables have."""
    kinds = []
    for f in l.schema.fields:
        if f.name in r.columns:
            t = f.dataType.simpleString()
            kinds.append((f.name, "person" if t.startswith("array") else "date" if t in ("date", "timestamp") else "text" if t == "string" else "number"))
    return MatchSchema(tuple(kinds))
