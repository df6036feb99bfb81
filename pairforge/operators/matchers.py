"""Learned matchers: six learners (and two more), cross-validated selection, debugging, compiled scoring."""

from __future__ import annotations

import re
from collections.abc import Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark.ml import Pipeline, PipelineModel
from pyspark.ml.classification import DecisionTreeClassifier, GBTClassifier, LinearSVC, LogisticRegression, MultilayerPerceptronClassifier, NaiveBayes, RandomForestClassifier
from pyspark.ml.feature import StandardScaler, VectorAssembler
from pyspark.ml.regression import LinearRegression
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairforge.operators.labels import hash_order

PAIR = ["l_id", "r_id"]
SIX = ("decision_tree", "random_forest", "svm", "logistic", "naive_bayes", "linear")


@dataclass
class Matcher:
    """A fitted learner over named feature columns. Features must be imputed before."""

    kind: str
    features: list[str]
    model: PipelineModel

    def predict(self, df: DataFrame) -> DataFrame:
        """df's columns, prediction (0 or 1) and score (comparable within one model)."""
        got = self.model.transform(df)
        if self.kind == "linear":
            return got.select(*df.columns, (F.col("prediction") >= 0.5).cast("int").alias("prediction"), F.col("prediction").alias("score"))
        from pyspark.ml.functions import vector_to_array

        score = vector_to_array("probability")[1] if "probability" in got.columns else vector_to_array("rawPrediction")[1]
        return got.select(*df.columns, F.col("prediction").cast("int").alias("prediction"), score.alias("score"))


def _learner(kind: str, seed: int, width: int):
    at = {"featuresCol": "features", "labelCol": "y"}
    return {
        "decision_tree": lambda: DecisionTreeClassifier(maxDepth=6, seed=seed, **at),
        "random_forest": lambda: RandomForestClassifier(numTrees=20, maxDepth=6, seed=seed, **at),
        "svm": lambda: LinearSVC(maxIter=20, regParam=0.01, **at),
        "logistic": lambda: LogisticRegression(maxIter=30, regParam=0.001, **at),
        "naive_bayes": lambda: NaiveBayes(modelType="gaussian", **at),
        "linear": lambda: LinearRegression(regParam=0.001, solver="normal", **at),
        "gbt": lambda: GBTClassifier(maxIter=10, maxDepth=4, seed=seed, **at),
        "mlp": lambda: MultilayerPerceptronClassifier(layers=[width, 8, 2], maxIter=60, seed=seed, **at),
    }[kind]()


def train(h: DataFrame, kind: str, features: Sequence[str], seed: int = 7) -> Matcher:
    """Fit on h(y, features). Columns without spread are left out; labels are few, so h is put in one sorted partition and the fit does not depend on partitioning."""
    spread = h.agg(*[F.coalesce(F.stddev(c), F.lit(0.0)).alias(c) for c in features]).first()
    used = [c for c in features if spread[c] > 1e-12] or list(features[:1])
    scaled = kind in ("svm", "logistic", "mlp", "linear")
    stages = [VectorAssembler(inputCols=used, outputCol="raw" if scaled else "features")]
    if scaled:
        stages.append(StandardScaler(inputCol="raw", outputCol="features", withMean=True))
    keys = [c for c in (*PAIR, "y") if c in h.columns]
    rows = h.select(*keys, *used).withColumn("y", F.col("y").cast("double")).coalesce(1).sortWithinPartitions(*keys)
    return Matcher(kind, used, Pipeline(stages=[*stages, _learner(kind, seed, len(used))]).fit(rows))


def prf_row(tp: int, fp: int, fn: int) -> tuple[float, float, float]:
    p = tp / (tp + fp) if tp + fp else 0.0
    r = tp / (tp + fn) if tp + fn else 0.0
    return p, r, 2 * p * r / (p + r) if p + r else 0.0


def fold_of(k: int, seed: int) -> Column:
    return (F.conv(F.substring(hash_order(seed), 1, 8), 16, 10).cast("long") % k).cast("int")


def _counts(m: Matcher, df: DataFrame) -> tuple[int, int, int]:
    got = m.predict(df).agg(F.count_if((F.col("prediction") == 1) & (F.col("y") == 1)), F.count_if((F.col("prediction") == 1) & (F.col("y") == 0)), F.count_if((F.col("prediction") == 0) & (F.col("y") == 1))).first()
    return tuple(int(x) for x in got)


def select_matcher(h: DataFrame, features: Sequence[str], matchers: Sequence[str] = SIX, k: int = 5, seed: int = 7, threads: int = 4) -> DataFrame:
    """matcher, fold, p, r, f1 of every learner on every fold. Folds come from pair hashes; fits run side by side from threads."""
    spark = h.sparkSession
    rows = h.select(*PAIR, "y", *features).withColumn("fold", fold_of(k, seed)).coalesce(1).cache()
    rows.count()

    def one(job: tuple[str, int]) -> tuple:
        kind, i = job
        m = train(rows.where(F.col("fold") != i), kind, features, seed)
        return kind, i, *prf_row(*_counts(m, rows.where(F.col("fold") == i)))

    with ThreadPoolExecutor(threads) as pool:
        got = list(pool.map(one, [(m, i) for m in matchers for i in range(k)]))
    rows.unpersist()
    return spark.createDataFrame(got, "matcher string, fold int, p double, r double, f1 double")


def cv_summary(folds: DataFrame) -> DataFrame:
    """matcher, p, r, f1 (means over folds) and f1_of_means; the mean of F1 is not the F1 of the means."""
    got = folds.groupBy("matcher").agg(F.avg("p").alias("p"), F.avg("r").alias("r"), F.avg("f1").alias("f1"))
    return got.withColumn("f1_of_means", F.try_divide(2 * F.col("p") * F.col("r"), F.col("p") + F.col("r")))


def best_matcher(folds: DataFrame, metric: str = "f1") -> str:
    return cv_summary(folds).orderBy(F.desc(metric), "matcher").first()["matcher"]


def debug_matcher_split(h: DataFrame, features: Sequence[str], kind: str, seed: int = 7) -> DataFrame:
    """Train on one half and test on the other, both ways: pairs whose prediction differs from the label, and the half they were in."""
    rows = h.select(*PAIR, "y", *features).withColumn("half", fold_of(2, seed))
    out = None
    for i in (0, 1):
        m = train(rows.where(F.col("half") == 1 - i), kind, features, seed)
        got = m.predict(rows.where(F.col("half") == i)).where("prediction <> y").select(*PAIR, F.col("y").cast("int").alias("label"), F.col("prediction").alias("pred"), "half")
        out = got if out is None else out.unionByName(got)
    return out


# Compiling: a fitted model as one Column, so scoring stays in generated code.

_NODE = re.compile(r"^( *)(If|Else) \(feature (\d+) (<=|>) ([-\d.eE]+)\)$|^( *)Predict: ([-\d.]+)$")


def _parse_tree(text: str, names: Sequence[str]):
    """Nested (feature, threshold, low, high) with predictions at the leaves, from a tree's printed form."""
    lines = [m for m in map(_NODE.match, text.splitlines()) if m]
    at = 0

    def node():
        nonlocal at
        m = lines[at]
        at += 1
        if m[7] is not None:
            return float(m[7])
        f, cut = names[int(m[3])], float(m[5])
        low = node()
        at += 1  # the else line
        return f, cut, low, node()

    return node()


def _tree_column(t) -> Column:
    return F.when(F.col(t[0]) <= t[1], _tree_column(t[2])).otherwise(_tree_column(t[3])) if isinstance(t, tuple) else F.lit(t)


def _tree_sql(t) -> str:
    return f"CASE WHEN {t[0]} <= {t[1]!r} THEN {_tree_sql(t[2])} ELSE {_tree_sql(t[3])} END" if isinstance(t, tuple) else repr(float(t))


def tree_of(m: Matcher):
    """The nested form of a fitted decision tree."""
    if m.kind != "decision_tree":
        raise ValueError("not a decision tree")
    return _parse_tree(m.model.stages[-1].toDebugString, m.features)


def _vote(node, names: Sequence[str]):
    """Nested form of one tree of a forest; leaves hold the share of matches less that of the others."""
    if node.getClass().getSimpleName() == "LeafNode":
        no, yes = list(node.impurityStats().stats())
        return (yes - no) / (yes + no) if yes + no else 0.0
    split = node.split()
    return names[split.featureIndex()], split.threshold(), _vote(node.leftChild(), names), _vote(node.rightChild(), names)


def votes_of(m: Matcher) -> list:
    """The nested forms of a fitted random forest's trees; their sum is above zero where it predicts a match."""
    if m.kind != "random_forest":
        raise ValueError("not a random forest")
    return [_vote(t._java_obj.rootNode(), m.features) for t in m.model.stages[-1].trees]


def to_column(m: Matcher) -> Column:
    """The prediction (0 or 1) as an expression over the feature columns: decision trees, random forests and the linear models."""
    if m.kind == "decision_tree":
        return _tree_column(tree_of(m)).cast("int")
    if m.kind == "random_forest":
        total = F.lit(0.0)
        for t in votes_of(m):
            total = total + _tree_column(t)
        return (total > 0).cast("int")
    last = m.model.stages[-1]
    if m.kind in ("logistic", "svm", "linear"):
        scaler = m.model.stages[1]
        z = F.lit(float(last.intercept))
        for name, w, mean, sd in zip(m.features, last.coefficients, scaler.mean, scaler.std):
            z = z + F.lit(float(w)) * (F.col(name) - F.lit(float(mean))) / F.lit(float(sd) or 1.0)
        return (z >= 0.5).cast("int") if m.kind == "linear" else (z > 0).cast("int")
    raise ValueError(f"{m.kind} is not compiled; use predict()")


def used_features(m: Matcher) -> list[str]:
    """Features that a decision tree asks for; all of them for other learners."""
    if m.kind != "decision_tree":
        return list(m.features)
    text = to_sql(m)
    return [f for f in m.features if f in text]  # a name inside a longer one only adds a feature


def to_sql(m: Matcher) -> str:
    """The prediction as SQL over the feature columns: decision trees and random forests."""
    if m.kind == "random_forest":
        return f"CASE WHEN {' + '.join(_tree_sql(t) for t in votes_of(m))} > 0 THEN 1 ELSE 0 END"
    return _tree_sql(tree_of(m))


def explain_column(m: Matcher) -> Column:
    """The comparisons that lead each pair to its leaf, as an array of text, for whole tables."""

    def path(t) -> Column:
        if not isinstance(t, tuple):
            return F.array(F.lit(f"prediction {t:g}"))
        step = lambda sign: F.array(F.concat(F.lit(f"{t[0]} = "), F.format_number(t[0], 6), F.lit(f" {sign} {t[1]:g}")))
        return F.when(F.col(t[0]) <= t[1], F.concat(step("<="), path(t[2]))).otherwise(F.concat(step(">"), path(t[3])))

    return path(tree_of(m))


def explain_tree(m: Matcher, row: dict) -> list[str]:
    """The comparisons that lead a pair to its leaf."""
    t, out = tree_of(m), []
    while isinstance(t, tuple):
        low = row[t[0]] <= t[1]
        out.append(f"{t[0]} = {row[t[0]]:g} {'<=' if low else '>'} {t[1]:g}")
        t = t[2] if low else t[3]
    return [*out, f"prediction {t:g}"]
