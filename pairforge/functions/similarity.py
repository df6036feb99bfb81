"""Similarity functions as Column builders. Any missing input gives null, never zero."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf


def _c(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def _sizes(a, b) -> tuple[Column, Column, Column]:
    a, b = _c(a), _c(b)
    return F.size(F.array_intersect(a, b)).cast("double"), F.size(a).cast("double"), F.size(b).cast("double")


def _known(a, b, value: Column) -> Column:
    return F.when(_c(a).isNotNull() & _c(b).isNotNull(), value)


def overlap_size(a, b) -> Column:
    return _known(a, b, _sizes(a, b)[0])


def overlap_coeff(a, b) -> Column:
    """Shared tokens over the smaller set; null if either is empty."""
    i, n, m = _sizes(a, b)
    return _known(a, b, F.when((n > 0) & (m > 0), i / F.least(n, m)))


def jaccard(a, b) -> Column:
    i, n, m = _sizes(a, b)
    return _known(a, b, F.when(n + m > 0, i / (n + m - i)))


def dice(a, b) -> Column:
    i, n, m = _sizes(a, b)
    return _known(a, b, F.when(n + m > 0, 2 * i / (n + m)))


def set_cosine(a, b) -> Column:
    i, n, m = _sizes(a, b)
    return _known(a, b, F.when((n > 0) & (m > 0), i / F.sqrt(n * m)))


def edit_distance(a, b, max_d: int | None = None) -> Column:
    """Unit-cost edits; -1 beyond max_d where that is given (the cheaper, banded form)."""
    return (F.levenshtein(_c(a), _c(b)) if max_d is None else F.levenshtein(_c(a), _c(b), max_d)).cast("double")


def edit_sim(a, b) -> Column:
    longest = F.greatest(F.length(_c(a)), F.length(_c(b)))
    return F.when(longest > 0, 1 - edit_distance(a, b) / longest).when(longest == 0, 1.0)


def exact(a, b) -> Column:
    return (_c(a) == _c(b)).cast("double")


def abs_diff(a, b) -> Column:
    return F.abs(_c(a) - _c(b)).cast("double")


def rel_diff(a, b) -> Column:
    return F.try_divide(F.abs(_c(a) - _c(b)), F.greatest(F.abs(_c(a)), F.abs(_c(b)))).cast("double")


def day_gap(a, b) -> Column:
    return F.abs(F.datediff(_c(a), _c(b))).cast("double")


def within_years(a, b, years: int) -> Column:
    """The later date at most so many years after the earlier."""
    lo, hi = F.least(_c(a), _c(b)), F.greatest(_c(a), _c(b))
    return _known(a, b, (hi <= F.add_months(lo, 12 * years)).cast("double"))


def casefold(fn):
    """The case-insensitive twin of a string function."""
    return lambda a, b, *more: fn(F.lower(_c(a)), F.lower(_c(b)), *more)


def person_overlap(a, b) -> Column:
    return overlap_size(a, b)


def shares_person(a, b) -> Column:
    return F.arrays_overlap(_c(a), _c(b)).cast("double")


def vec_cosine(a, b) -> Column:
    def total(x: Column) -> Column:
        return F.aggregate(x, F.lit(0.0), lambda s, v: s + v.cast("double"))

    dot = total(F.zip_with(_c(a), _c(b), lambda x, y: x.cast("double") * y.cast("double")))
    na, nb = (total(F.transform(_c(v), lambda x: x.cast("double") * x.cast("double"))) for v in (a, b))
    return F.try_divide(dot, F.sqrt(na) * F.sqrt(nb))


def vec_l2(a, b) -> Column:
    d = F.zip_with(_c(a), _c(b), lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double")))
    return F.sqrt(F.aggregate(d, F.lit(0.0), lambda s, v: s + v))


def same_soundex(a, b) -> Column:
    return (F.soundex(_c(a)) == F.soundex(_c(b))).cast("double")


# Sequence similarities beyond the built-in functions: Arrow batches, one pair at a time in NumPy or plain Python.


def _jaro(a: str, b: str) -> float:
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(max(len(a), len(b)) // 2 - 1, 0)
    used = [False] * len(b)
    left = []
    for i, ch in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not used[j] and b[j] == ch:
                used[j] = True
                left.append(ch)
                break
    m = len(left)
    if not m:
        return 0.0
    swaps = sum(x != y for x, y in zip(left, (c for c, u in zip(b, used) if u))) / 2
    return (m / len(a) + m / len(b) + (m - swaps) / m) / 3


def _jaro_winkler(a: str, b: str) -> float:
    j = _jaro(a, b)
    if j <= 0.7:
        return j
    p = 0
    while p < min(4, len(a), len(b)) and a[p] == b[p]:
        p += 1
    return j + 0.1 * p * (1 - j)


def _align(a: str, b: str, local: bool) -> float:
    """Match 1, mismatch -1, gap -1; the global score over the longer length, the local one over the shorter."""
    if not a or not b:
        return 1.0 if a == b else 0.0
    bs = np.frombuffer(b.encode("utf-32-le"), np.uint32)
    cols = np.arange(len(b) + 1, dtype=np.int64)
    row = np.zeros(len(b) + 1, np.int64) if local else -cols
    best = 0
    for i, ch in enumerate(a, 1):
        up = row - 1
        up[1:] = np.maximum(up[1:], row[:-1] + np.where(bs == ord(ch), 1, -1))
        up[0] = 0 if local else -i
        if local:
            up = np.maximum(up, 0)
        row = np.maximum.accumulate(up + cols) - cols  # gaps along the row
        best = max(best, int(row.max()))
    return best / min(len(a), len(b)) if local else max(0.0, row[-1] / max(len(a), len(b)))


def _monge_elkan(a: str, b: str) -> float:
    x, y = a.split(), b.split()
    return sum(max(_jaro_winkler(p, q) for q in y) for p in x) / len(x) if x and y else 0.0


def _batched(fn):
    @pandas_udf("double")
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else fn(x, y) for x, y in zip(a, b)], dtype="float64")

    return run


def jaro_winkler(a, b) -> Column:
    return _batched(_jaro_winkler)(_c(a), _c(b))


def jaro(a, b) -> Column:
    return _batched(_jaro)(_c(a), _c(b))


def needleman_wunsch(a, b) -> Column:
    return _batched(lambda x, y: _align(x, y, False))(_c(a), _c(b))


def smith_waterman(a, b) -> Column:
    return _batched(lambda x, y: _align(x, y, True))(_c(a), _c(b))


def monge_elkan(a, b) -> Column:
    return _batched(_monge_elkan)(_c(a), _c(b))
