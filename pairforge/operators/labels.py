"""Sampling pairs, the three-valued label log, cross-checks and label debugging."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairforge.functions.md5 import pair_bits
from pairforge.operators.candidates import ClassedPairs
from pairforge.session import ship_package, staged

PAIR = ["l_id", "r_id"]
LOG_SCHEMA = "l_id long, r_id long, annotator string, round int, label string"


def hash_order(seed: int, key: Sequence[str] = PAIR) -> Column:
    """A uniform order that any engine can rebuild: md5 of seed and key, comma-joined."""
    return F.md5(F.concat_ws(",", F.lit(str(seed)), *[F.col(k).cast("string") for k in key]))


def sample_pairs(c: DataFrame, n: int, seed: int, exclude: DataFrame | None = None) -> DataFrame:
    """n pairs in hash order. The same pairs come again from a table that still holds them."""
    left = c if exclude is None else c.join(exclude.select(*PAIR).distinct(), PAIR, "left_anti")
    return left.orderBy(hash_order(seed), *PAIR).limit(n)


def sample_classed(c: ClassedPairs, n: int, seed: int, lefts: Column | None = None, rows: int = 2048) -> DataFrame:
    """sample_pairs of c.all_pairs(), of which only those whose l_id meets the condition lefts count.

    Pairs of classes are hashed in arrays, in their tasks. A task hands on those of the n least first 32 bits of a hash, ties included, and
    these and the listed pairs are put in order by whole hashes.
    """
    ship_package(c.members.sparkSession)
    kinds = [c.pairs.schema[x].dataType.simpleString() for x in PAIR]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        least, held, most = [], 0, np.uint32(2**32 - 1)

        def cut():
            nonlocal least, held, most
            got = [np.concatenate(x) for x in zip(*least)]
            if len(got[2]) > n:
                most = np.partition(got[2], n - 1)[n - 1]
                got = [x[got[2] <= most] for x in got]
            least, held = [got], len(got[2])

        for b in batches:
            for k in range(b.num_rows):
                left, right = (b.column(x)[k].values.to_numpy() for x in (0, 1))
                for i, j, bits in pair_bits(seed, left, right):
                    p, q = np.nonzero(bits <= most)
                    if len(p):
                        least.append((left[i[p, 0]], right[j[q]], bits[p, q]))
                        held += len(p)
                        if held > 4 * n + 1000:
                            cut()
        if least and n > 0:
            cut()
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in least[0][:2]], PAIR)

    pairs = c.pairs.where("base = 0").select(*PAIR)
    drawn = c.tiles(rows, lefts).mapInArrow(run, f"l_id {kinds[0]}, r_id {kinds[1]}")
    return sample_pairs(drawn.unionByName(pairs if lefts is None else pairs.where(lefts)), n, seed)


def sample_union(c: ClassedPairs, others: Sequence[DataFrame], n: int, seed: int) -> DataFrame:
    """sample_pairs of c.all_pairs() and the pairs of others (distinct within each), once each. The first n of a union are among the first n of its parts, so only these meet."""
    got = sample_classed(c, n, seed)
    for p in others:
        got = got.unionByName(sample_pairs(p.select(*PAIR), n, seed))
    return sample_pairs(got.distinct(), n, seed)


def sample_stratified(c: DataFrame, band: Column | str, per_band: int, seed: int) -> DataFrame:
    w = Window.partitionBy(F.col(band) if isinstance(band, str) else band).orderBy(hash_order(seed), *PAIR)
    return c.withColumn("_n", F.row_number().over(w)).where(F.col("_n") <= per_band).drop("_n")


class SimulatedAnnotator:
    """Labels by a gold set: Yes iff gold, Unsure where `unsure` holds on a pair that is not gold.

    With flips > 0 the label is turned on pairs whose md5 of (salt, l_id, r_id) starts in the lowest 1/flips.
    """

    def __init__(self, name: str, gold: DataFrame, unsure: DataFrame | None = None, flips: int = 0, salt: int = 0):
        self.name, self.gold, self.unsure, self.flips, self.salt = name, gold, unsure, flips, salt

    def label(self, pairs: DataFrame, round_no: int) -> DataFrame:
        got = pairs.select(*PAIR).join(self.gold.select(*PAIR).distinct().withColumn("_g", F.lit(True)), PAIR, "left")
        got = got.join(self.unsure.select(*PAIR).distinct().withColumn("_u", F.lit(True)), PAIR, "left") if self.unsure is not None else got.withColumn("_u", F.lit(None).cast("boolean"))
        label = F.when(F.col("_g"), "Yes").when(F.col("_u"), "Unsure").otherwise("No")
        if self.flips:
            low = F.conv(F.substring(hash_order(self.salt), 1, 4), 16, 10).cast("long") < (1 << 16) // self.flips
            label = F.when(low & (label == "Yes"), "No").when(low & (label == "No"), "Yes").otherwise(label)
        return got.select(*PAIR, F.lit(self.name).alias("annotator"), F.lit(round_no).cast("int").alias("round"), label.alias("label"))


def current(log: DataFrame) -> DataFrame:
    """The latest label of each pair (highest round; ties by annotator)."""
    w = Window.partitionBy(*PAIR).orderBy(F.desc("round"), "annotator")
    return log.withColumn("_n", F.row_number().over(w)).where("_n = 1").drop("_n")


def revise(log: DataFrame, changes: DataFrame) -> DataFrame:
    """Append changes(l_id, r_id, annotator, label) as a new round; nothing is overwritten."""
    top = log.agg(F.coalesce(F.max("round"), F.lit(0)).alias("_top"))
    new = changes.crossJoin(F.broadcast(top)).select(*PAIR, "annotator", (F.col("_top") + 1).cast("int").alias("round"), "label")
    return log.select(*new.columns).unionByName(new)


class LabelStore:
    """An append-only log of labels in a folder."""

    def __init__(self, spark, path: str):
        self.spark, self.path = spark, path

    def add(self, batch: DataFrame) -> None:
        batch.selectExpr("cast(l_id as long) l_id", "cast(r_id as long) r_id", "annotator", "cast(round as int) round", "label").write.mode("append").parquet(self.path)

    def log(self) -> DataFrame:
        return self.spark.read.schema(LOG_SCHEMA).parquet(self.path)

    def current(self) -> DataFrame:
        return current(self.log())


def export_batch(pairs: DataFrame, path: str) -> None:
    """A CSV for people to fill in: pairs with whatever attributes were fetched, and an empty label."""
    pairs.withColumn("label", F.lit("")).coalesce(1).write.option("header", True).mode("overwrite").csv(path)


def import_batch(spark, path: str, annotator: str, round_no: int) -> DataFrame:
    """Labels from a filled-in CSV, checked: only Yes, No and Unsure pass, in any case; empty rows are left out."""
    got = spark.read.option("header", True).csv(path)
    label = F.initcap(F.trim("label"))
    rows = got.where(F.trim("label") != "").select(F.col("l_id").cast("long").alias("l_id"), F.col("r_id").cast("long").alias("r_id"), F.lit(annotator).alias("annotator"), F.lit(round_no).cast("int").alias("round"), label.alias("label"))
    odd = [r["label"] for r in rows.where(~F.col("label").isin("Yes", "No", "Unsure")).select("label").distinct().limit(5).collect()]
    if odd:
        raise ValueError(f"unknown labels: {odd}")
    return rows


class LabelSession:
    """Rounds of labelling: each draws unseen pairs, until there are enough of one label."""

    def __init__(self, candidates: DataFrame, annotator: SimulatedAnnotator, seed: int = 0):
        self.candidates, self.annotator, self.seed = candidates, annotator, seed
        self.rounds: list[DataFrame] = []

    def log(self) -> DataFrame | None:
        out = None
        for r in self.rounds:
            out = r if out is None else out.unionByName(r)
        return out

    def next_batch(self, n: int = 100) -> DataFrame:
        got = self.annotator.label(sample_pairs(self.candidates, n, self.seed, self.log()), len(self.rounds) + 1)
        self.rounds.append(got)
        return got

    def until(self, min_yes: int, n: int = 100, max_rounds: int = 20) -> DataFrame:
        while len(self.rounds) < max_rounds:
            if self.next_batch(n).count() == 0 or self.log().where("label = 'Yes'").count() >= min_yes:
                break
        return self.log()


def resample_after_change(new_c: DataFrame, n: int, seed: int, log: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(sample of the changed set, the part of it that still needs a label)."""
    got = sample_pairs(new_c, n, seed)
    return got, got.join(log.select(*PAIR).distinct(), PAIR, "left_anti")


def cross_check(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs that two annotators label differently: l_id, r_id, label_a, label_b."""
    both = current(a).select(*PAIR, F.col("label").alias("label_a")).join(current(b).select(*PAIR, F.col("label").alias("label_b")), PAIR)
    return both.where("label_a <> label_b")


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """n, n_same, observed, kappa."""
    both = current(a).select(*PAIR, F.col("label").alias("la")).join(current(b).select(*PAIR, F.col("label").alias("lb")), PAIR)
    names = ["Yes", "No", "Unsure"]
    got = both.agg(F.count("*").alias("n"), F.count_if(F.col("la") == F.col("lb")).alias("n_same"), *[F.count_if(F.col(c) == v).alias(f"{c}{v}") for c in ("la", "lb") for v in names])
    n = F.col("n").cast("double")
    chance = sum((F.col(f"la{v}") * F.col(f"lb{v}") for v in names), F.lit(0)) / (n * n)
    seen = F.col("n_same") / n
    return got.select("n", "n_same", seen.alias("observed"), F.try_divide(seen - chance, 1 - chance).alias("kappa"))


def labels_vs_rule(labels: DataFrame, rule_pairs: DataFrame) -> DataFrame:
    """Pairs labelled No that a sure rule calls a match."""
    return labels.where("label = 'No'").join(rule_pairs.select(*PAIR).distinct(), PAIR, "left_semi")


def label_tally(log: DataFrame) -> DataFrame:
    """round, yes, no, unsure."""
    return log.groupBy("round").agg(F.count_if(F.col("label") == "Yes").alias("yes"), F.count_if(F.col("label") == "No").alias("no"), F.count_if(F.col("label") == "Unsure").alias("unsure"))


def unsure_share(log: DataFrame) -> DataFrame:
    """n, n_unsure, share over current labels; a high share points at dirty data."""
    got = current(log).agg(F.count("*").alias("n"), F.count_if(F.col("label") == "Unsure").alias("n_unsure"))
    return got.withColumn("share", F.try_divide(F.col("n_unsure").cast("double"), F.col("n")))


def usable(log: DataFrame) -> DataFrame:
    """Current labels without Unsure, as y = 1 or 0."""
    return current(log).where("label <> 'Unsure'").select(*PAIR, (F.col("label") == "Yes").cast("int").alias("y"))


def training_pairs(log: DataFrame, sure: DataFrame) -> DataFrame:
    """Usable labels of pairs that no sure rule decides."""
    return usable(log).join(sure.select(*PAIR).distinct(), PAIR, "left_anti")


def classify_discrepancies(d: DataFrame, rules: Sequence[tuple[str, Column, str]]) -> DataFrame:
    """Tag rows by the first predicate that holds: class, action ('Unsure', 'Yes', 'No' or 'keep'); none: 'other', 'keep'."""
    kind, act = F.lit("other"), F.lit("keep")
    for name, when, action in reversed(rules):
        kind, act = F.when(when, name).otherwise(kind), F.when(when, action).otherwise(act)
    return d.withColumn("class", kind).withColumn("action", act)


def relabel(log: DataFrame, classified: DataFrame, annotator: str = "review") -> DataFrame:
    return revise(log, classified.where("action <> 'keep'").select(*PAIR, F.lit(annotator).alias("annotator"), F.col("action").alias("label")))


# Leave-one-out label debugging: one small forest per left-out pair, slices of pairs in parallel tasks.


def _tree(x: np.ndarray, y: np.ndarray, rng: np.random.Generator, depth: int, tries: int):
    p = y.mean()
    if depth == 0 or len(y) < 4 or p in (0.0, 1.0):
        return p
    best = None
    for f in rng.choice(x.shape[1], min(tries, x.shape[1]), replace=False):
        v = np.unique(x[:, f])
        if len(v) < 2:
            continue
        cuts = (v[1:] + v[:-1]) / 2
        for c in cuts if len(cuts) <= 16 else rng.choice(cuts, 16, replace=False):
            m = x[:, f] <= c
            a, b = y[m], y[~m]
            g = len(a) * a.mean() * (1 - a.mean()) + len(b) * b.mean() * (1 - b.mean())
            if best is None or g < best[0]:
                best = (g, f, c, m)
    if best is None:
        return p
    _, f, c, m = best
    return f, c, _tree(x[m], y[m], rng, depth - 1, tries), _tree(x[~m], y[~m], rng, depth - 1, tries)


def _leaf(t, row: np.ndarray) -> float:
    while isinstance(t, tuple):
        t = t[2] if row[t[0]] <= t[1] else t[3]
    return float(t)


def forest_score(x: np.ndarray, y: np.ndarray, row: np.ndarray, trees: int, seed: int, depth: int = 6) -> float:
    rng = np.random.default_rng(seed)
    tries = max(1, int(np.sqrt(x.shape[1])) + 1)
    out = 0.0
    for _ in range(trees):
        i = rng.integers(0, len(y), len(y))
        out += _leaf(_tree(x[i], y[i], rng, depth, tries), row)
    return out / trees


def debug_labels_loo(h: DataFrame, features: Sequence[str], n_trees: int = 10, seed: int = 7, slices: int | None = None, limit: int = 20_000) -> DataFrame:
    """h(l_id, r_id, y, features): pairs whose label a forest trained on all the others disagrees with.

    Labels number in the hundreds (people gave them), so h is collected and each task leaves out its slice. More than
    `limit` labels are refused: a forest for each would not pay. Features must not be null.
    """
    h = staged(h.select(*PAIR, "y", *features), "labelled")
    if (n := h.count()) > limit:
        raise ValueError(f"{n} labels; raise the limit, or debug a sample of them")
    rows = h.toPandas().sort_values(PAIR).reset_index(drop=True)
    x, y = rows[list(features)].to_numpy(float), rows["y"].to_numpy(float)
    spark = h.sparkSession
    at = spark.range(0, len(rows), numPartitions=slices or spark.sparkContext.defaultParallelism)
    ids = rows[PAIR].to_numpy()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for i in b["id"]:
                m = np.arange(len(y)) != i
                s = forest_score(x[m], y[m], x[i], n_trees, seed)
                if (s >= 0.5) != (y[i] == 1):
                    out.append((int(ids[i][0]), int(ids[i][1]), int(y[i]), int(s >= 0.5), s))
            yield pd.DataFrame(out, columns=["l_id", "r_id", "label", "pred", "score"]).astype({"l_id": "int64", "r_id": "int64", "label": "int32", "pred": "int32", "score": "float64"})

    return at.mapInPandas(run, "l_id long, r_id long, label int, pred int, score double")
