"""Pairs that blocking probably missed."""

from __future__ import annotations

from collections.abc import Sequence
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairforge.functions.text import word_tokens
from pairforge.operators.rules import SureRule
from pairforge.operators.simjoin import jaccard_pairs, ordered_tokens
from pairforge.session import staged

PAIR = ["l_id", "r_id"]


def debug_blocking(l: DataFrame, r: DataFrame, c: DataFrame, configs: Sequence[Sequence[str]], k: int = 100, start: Fraction = Fraction(4, 5), step: Fraction = Fraction(1, 5), floor: Fraction = Fraction(1, 5)) -> DataFrame:
    """rank, l_id, r_id, score: the k most similar pairs outside c.

    Each config names attributes whose word sets are joined into one; the best score over configs counts
    (ties by ids). The similarity threshold starts high and falls only while fewer than k pairs are found;
    fewer come out where not so many reach the floor. Token sets are ordered and written once a config,
    and serve all thresholds.
    """
    sets = []
    for attrs in configs:
        words = word_tokens(F.lower(F.concat_ws(" ", *attrs)))
        sets.append(ordered_tokens(l, r, words, words))
    tau = start
    while True:
        parts = None
        for a, b in sets:
            one = jaccard_pairs(a, b, tau)
            one = one.select(*PAIR, (F.col("shared") / (F.col("l_n") + F.col("r_n") - F.col("shared"))).alias("jaccard"))
            parts = one if parts is None else parts.unionByName(one)
        got = parts.join(c.select(*PAIR), PAIR, "left_anti").groupBy(*PAIR).agg(F.max("jaccard").alias("score"))
        top = got.orderBy(F.desc("score"), *PAIR).limit(k)
        if tau - step < floor or top.count() >= k:
            break
        tau -= step
    from pyspark.sql import Window

    return top.select(F.row_number().over(Window.orderBy(F.desc("score"), *PAIR)).alias("rank"), *PAIR, "score")  # k rows


def _levels(k: int, tau: Fraction, floor: Fraction) -> list[tuple[Fraction, list[tuple[int, int, int]]]]:
    """Similarities of at least floor, greatest first, each with the (left size, right size, shared words) that give it where neither k words nor tau of the smaller set are shared."""
    out: dict[Fraction, list[tuple[int, int, int]]] = {}
    for s in range(1, k):
        most = int(s / floor) + s  # of both sizes together
        for n in range(s, most):
            for m in range(s, most - n + 1):
                if s < min(n, m) * tau and (score := Fraction(s, n + m - s)) >= floor:
                    out.setdefault(score, []).append((n, m, s))
    return sorted(out.items(), reverse=True)


def debug_unblocked(l: DataFrame, r: DataFrame, rules: Sequence[SureRule], attrs: Sequence[str], block_k: int, block_tau: Fraction, k: int = 100, floor: Fraction = Fraction(1, 5), chunk: int = 100, most: int = 20_000) -> DataFrame:
    """debug_blocking, for candidates that are those of rules, of block_k common words of attrs, or of block_tau of the smaller word set. The candidates are not listed.

    What such a pair shares, and so how large its records may be, follows from the blockers' thresholds, and so does every
    similarity it can have. For each of these, greatest first, left records are taken in the order of their ids, some at a
    time (from chunk to most of them, which are broadcast), until k pairs are found: later records only give pairs of a later rank.
    """
    levels = _levels(block_k, Fraction(block_tau), Fraction(floor))
    words = word_tokens(F.lower(F.concat_ws(" ", *attrs)))

    def able(df: DataFrame, side: int) -> DataFrame:
        sizes = sorted({x[side] for _, each in levels for x in each})
        return df.where(F.size(words).isin(sizes))

    l, r = able(l, 0), able(r, 1)
    a = staged(l.select(F.col("rid").alias("l_id"), words.alias("l_toks"), F.size(words).alias("l_n")), "lefts")
    b = staged(r.select(F.col("rid").alias("r_id"), words.alias("r_toks"), F.size(words).alias("r_n")), "rights")
    sure = None
    for rule in rules:
        sure = rule.pairs(l, r).select(*PAIR) if sure is None else sure.unionByName(rule.pairs(l, r).select(*PAIR))
    sure = None if sure is None else staged(sure, "sure")
    top: list[tuple[int, int, float]] = []
    for score, each in levels:
        left = a.where(F.col("l_n").isin(sorted({n for n, _, _ in each})))
        right = b.where(F.col("r_n").isin(sorted({m for _, m, _ in each}))).withColumn("tok", F.explode("r_toks"))
        ok = F.lit(False)
        for n, m, s in each:
            ok = ok | ((F.col("l_n") == n) & (F.col("r_n") == m) & (F.col("shared") == s))
        size, last = chunk, None
        while len(top) < k:
            part = left if last is None else left.where(F.col("l_id") > last)
            at = part.orderBy("l_id").limit(size)
            end = at.agg(F.max("l_id")).first()[0]
            if end is None:
                break
            some = part.where(F.col("l_id") <= end).withColumn("tok", F.explode("l_toks"))
            met = right.join(F.broadcast(some), "tok").withColumn("_both", F.array_intersect("l_toks", "r_toks"))
            met = met.where((F.col("_both")[0] == F.col("tok"))).withColumn("shared", F.size("_both")).where(ok).select(*PAIR)
            met = met if sure is None else met.join(sure.where(F.col("l_id") <= end), PAIR, "left_anti")
            top += [(x["l_id"], x["r_id"], float(score)) for x in met.orderBy(*PAIR).limit(k - len(top)).collect()]
            size, last = min(2 * size, most), end
    ids = f"l_id {a.schema['l_id'].dataType.simpleString()}, r_id {b.schema['r_id'].dataType.simpleString()}"
    return l.sparkSession.createDataFrame([(i + 1, *x) for i, x in enumerate(top)], f"rank int, {ids}, score double")


def missed_rate(debug: DataFrame, gold: DataFrame) -> DataFrame:
    """n, n_missed, share of listed pairs that are true matches: near zero means blocking is good enough."""
    hit = debug.join(gold.select(*PAIR).distinct().withColumn("_g", F.lit(1)), PAIR, "left")
    return hit.agg(F.count("*").alias("n"), F.count("_g").alias("n_missed")).withColumn("share", F.try_divide(F.col("n_missed").cast("double"), F.col("n")))
