"""Accuracy: exact measures against gold, estimates with intervals from labelled samples, label reuse and cost."""

from __future__ import annotations

import math
from collections.abc import Callable, Mapping, Sequence
from functools import cache
from statistics import NormalDist

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairforge.operators.labels import usable

PAIR = ["l_id", "r_id"]


def prf(pred: DataFrame, gold: DataFrame) -> DataFrame:
    """n_pred, n_gold, n_both, p, r, f1."""
    both = pred.select(*PAIR, F.lit(1).alias("s")).distinct().unionByName(gold.select(*PAIR, F.lit(2).alias("s")).distinct()).groupBy(*PAIR).agg(F.bit_or("s").alias("s"))
    got = both.agg(F.count_if(F.col("s") != 2).alias("n_pred"), F.count_if(F.col("s") != 1).alias("n_gold"), F.count_if(F.col("s") == 3).alias("n_both"))
    n = F.col("n_both").cast("double")
    got = got.withColumns({"p": F.try_divide(n, F.col("n_pred")), "r": F.try_divide(n, F.col("n_gold"))})
    return got.withColumn("f1", F.try_divide(2 * n, F.col("n_pred") + F.col("n_gold")))


def consolidate(parts: Mapping[str, DataFrame]) -> DataFrame:
    """The common set on which matchers are judged: the union of candidate sets and outputs."""
    out = None
    for df in parts.values():
        out = df.select(*PAIR) if out is None else out.unionByName(df.select(*PAIR))
    return out.distinct()


def outsiders(pred: DataFrame, e: DataFrame) -> DataFrame:
    """Predicted pairs outside a candidate set."""
    return pred.select(*PAIR).distinct().join(e.select(*PAIR), PAIR, "left_anti")


def half_width(q: float, d: int, population: float, z: float, fpc: bool) -> float:
    if d == 0:
        return 1.0
    shrink = max(0.0, (population - d) / (population - 1)) if fpc and population > 1 else 1.0
    return z * math.sqrt(q * (1 - q) / d * shrink)


def wilson(k: int, n: int, z: float) -> tuple[float, float]:
    if n == 0:
        return 0.0, 1.0
    q = k / n
    mid = (q + z * z / (2 * n)) / (1 + z * z / n)
    w = z / (1 + z * z / n) * math.sqrt(q * (1 - q) / n + z * z / (4 * n * n))
    return max(0.0, mid - w), min(1.0, mid + w)


def interval(k: int, n: int, population: float, confidence: float = 0.95, fpc: bool = True, method: str = "normal") -> tuple[float, float, float]:
    """(share, low, high). The normal form has no width at 0 and 1; Wilson's does."""
    z = NormalDist().inv_cdf(0.5 + confidence / 2)
    q = k / n if n else float("nan")
    if method == "wilson":
        return (q, *wilson(k, n, z))
    if not n:
        return q, 0.0, 1.0
    w = half_width(q, n, population, z, fpc)
    return q, max(0.0, q - w), min(1.0, q + w)


ACCURACY_SCHEMA = "matcher string, n_labels long, n_p long, n_a long, n_t long, p double, p_lo double, p_hi double, r double, r_lo double, r_hi double"


def estimate_accuracy(log: DataFrame, preds: Mapping[str, DataFrame], e: DataFrame, confidence: float = 0.95, fpc: bool = True, method: str = "normal") -> DataFrame:
    """One row a matcher: precision and recall with intervals from usable labels of pairs in e.

    Unsure labels count for nothing. The number of true matches in e is estimated from the sample for recall's population.
    """
    y = usable(log).join(e.select(*PAIR), PAIR, "left_semi")
    inside = {name: pred.select(*PAIR).distinct().join(e.select(*PAIR), PAIR, "left_semi") for name, pred in preds.items()}
    return estimate_sampled(y, inside, {name: pred.count for name, pred in inside.items()}, e.count, confidence, fpc, method)


def estimate_sampled(y: DataFrame, preds: Mapping[str, DataFrame], n_preds: Mapping[str, Callable[[], int]], n_e: Callable[[], int], confidence: float = 0.95, fpc: bool = True, method: str = "normal") -> DataFrame:
    """estimate_accuracy from y(l_id, r_id, y), the usable labels of pairs in e, and of each matcher at least its predictions among these, once each.

    Numbers of predictions and of pairs in e are asked for where an interval depends on them: in normal ones that have a width.
    """
    count_e = cache(n_e)

    def bounds(k: int, n: int, population: Callable[[], float]) -> tuple[float, float, float]:
        asked = fpc and method == "normal" and 0 < k < n
        return interval(k, n, population() if asked else 0, confidence, fpc, method)

    rows = []
    for name, pred in preds.items():
        got = y.join(pred.select(*PAIR, F.lit(1).alias("_p")), PAIR, "left")
        n, n_p, n_a, n_t = got.agg(F.count("*"), F.count("_p"), F.coalesce(F.sum("y"), F.lit(0)), F.count_if((F.col("y") == 1) & F.col("_p").isNotNull())).first()
        rows.append((name, n, n_p, n_a, n_t, *bounds(n_t, n_p, n_preds[name]), *bounds(n_t, n_a, lambda: count_e() * n_a / n)))
    return y.sparkSession.createDataFrame(rows, ACCURACY_SCHEMA)


def labels_for_width(share: float, width: float, confidence: float = 0.95) -> int:
    """Labels in the denominator for an interval of the given total width, without the finite-population term."""
    z = NormalDist().inv_cdf(0.5 + confidence / 2)
    return math.ceil(share * (1 - share) * (2 * z / width) ** 2) if width > 0 else 0


def labels_for_widths(shares: DataFrame, share: str, widths: Sequence[float], confidence: float = 0.95) -> DataFrame:
    """Every row of shares with each width, and n, the labels_for_width of its share."""
    z = NormalDist().inv_cdf(0.5 + confidence / 2)
    each = F.array(*[F.struct(F.lit(float(w)).alias("width"), F.lit((2 * z / w) ** 2).alias("f")) for w in widths])
    n = F.ceil(F.col(share) * (1 - F.col(share)) * F.col("_w.f"))
    return shares.withColumn("_w", F.explode(each)).select(*shares.columns, "_w.width", n.cast("long").alias("n"))


def reusable(log: DataFrame, e_new: DataFrame) -> DataFrame:
    """Labels that still count for another matcher judged on e_new."""
    return log.join(e_new.select(*PAIR), PAIR, "left_semi")


def labels_needed(sample_new: DataFrame, log: DataFrame) -> DataFrame:
    """n_sample, n_labelled, n_new: what a redo with another sample would cost people."""
    hit = sample_new.select(*PAIR).join(log.select(*PAIR).distinct().withColumn("_l", F.lit(1)), PAIR, "left")
    return hit.agg(F.count("*").alias("n_sample"), F.count("_l").alias("n_labelled"), F.count_if(F.col("_l").isNull()).alias("n_new"))


def by_step(matches: DataFrame) -> DataFrame:
    """decided_by, n; with the total under a null step."""
    return matches.rollup("decided_by").agg(F.count("*").alias("n"))
