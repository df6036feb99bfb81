"""Exact removal of repeated byte strings.

A byte goes if a string of `length` bytes that covers it also starts anywhere else. Every such window
picks a seed, the place of least hash among its strings of `seed` bytes; equal windows pick the same
one. Consecutive windows with one seed form a context, the stretch of text they span. Contexts whose
seed occurs once hold no repeat. Contexts that occur twice whole are all repeat, and one copy stands for
them. What is left meets by seed, in bounded batches: over the concatenated contexts a Burrows-Wheeler
transform is built, and intervals of suffixes are expanded backward, breadth first. The first pattern
length at which an interval ends at a place is the common prefix there; lengths come in increasing
order, so the expansion stops at `length`, and places not reached by then have at least that much in
common.

A seed with very many different contexts is split by more context bytes: windows whose seed stands at an
offset in some range share all but a few of their bytes, and only those that agree on these meet. The
range is halved until the lists fit a batch; at a range of one offset a list holds equal windows only.
Texts go by 128 bits of their bytes, so rows of one text are alike whatever their ids.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.llm.textio import documents, sliced, utf8
from pairforge.session import drop_staged, release, ship_package, staged

LENGTH = 200
SEED = 64  # a power of two
BATCH = 1 << 18
HOT = 1024  # contexts of a seed, about a batch of them
SLICE = 1 << 22  # windows of one text taken at a time
_U = np.uint64
LOW = _U(0xFFFFFF)


def seed_hashes(b: np.ndarray, k: int = SEED) -> np.ndarray:
    """Hash of every k-byte string, by doubling."""
    with np.errstate(over="ignore"):
        h = (b.astype(_U) + _U(1)) * _U(0x9E3779B97F4A7C15)
        h ^= h >> _U(29)
        s, m = 1, 0xD6E8FEB86659FD93
        while s < k:
            h = h[:-s] * _U(m) + h[s:]
            h ^= h >> _U(32)
            m = (m * 0x2545F4914F6CDD1D | 1) & 0xFFFFFFFFFFFFFFFF
            s *= 2
        h *= _U(0x9E3779B97F4A7C15)
        return h ^ (h >> _U(31))


def contexts_of(data: bytes, length: int = LENGTH, k: int = SEED) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(seed hash, first window, windows) of each context of a text; none if it is shorter than a window."""
    seeds, firsts, counts = [], [], []
    for lo in range(0, max(0, len(data) - length + 1), SLICE):
        part = data[lo : lo + SLICE + length - 1]
        h = seed_hashes(np.frombuffer(part, np.uint8), k)
        least = (h & ~LOW) | np.arange(len(h), dtype=_U)
        w, s = length - k + 1, 1
        while 2 * s <= w:
            least = np.minimum(least[:-s], least[s:])
            s *= 2
        if w > s:
            least = np.minimum(least[: len(least) - (w - s)], least[w - s :])
        at = (least & LOW).astype(np.int64)
        first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
        seeds.append(h[at[first]])
        firsts.append(first + lo)
        counts.append(np.diff(np.r_[first, len(at)]))
    if not seeds:
        return np.empty(0, _U), np.empty(0, np.int64), np.empty(0, np.int64)
    return np.concatenate(seeds), np.concatenate(firsts), np.concatenate(counts)


def suffix_order(t: np.ndarray, depth: int) -> np.ndarray:
    """Positions of t in the order of the first `depth` bytes from them; a zero byte ends a string, and equal ones tie."""
    n = len(t)
    ends = np.flatnonzero(t == 0)
    left = ends[np.searchsorted(ends, np.arange(n))] - np.arange(n)
    padded = np.r_[t, np.zeros(8, np.uint8)].astype(_U)
    key = np.zeros(n, _U)
    for i in range(8):
        key = (key << _U(8)) | padded[i : i + n]
    cut = (_U(8) - np.minimum(left, 8).astype(_U)) * _U(8)
    key = np.where(left == 0, _U(0), (key >> np.minimum(cut, _U(63))) << np.minimum(cut, _U(63)))
    known = 8
    while True:
        order = np.argsort(key)
        if known >= depth:
            return order
        ranked = key[order]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(np.r_[True, ranked[1:] != ranked[:-1]])
        step = min(known, depth - known)
        ahead = np.zeros(n, np.int64)
        ahead[: n - step] = rank[step:]
        ahead[left < step] = 0
        key = (rank << 32) | ahead
        known += step


def repeated_starts(t: np.ndarray, length: int = LENGTH) -> np.ndarray:
    """Which positions of t (strings ended by zero bytes) start a `length`-byte string that starts elsewhere in t too."""
    n = len(t)
    order = suffix_order(t, length)
    place = np.empty(n, np.int64)
    place[order] = np.arange(n)
    before = order - 1
    bwt = np.where(before >= 0, t[before], 0)
    back = np.where(before >= 0, place[before], 0)
    common = np.full(n + 1, -1, np.int32)
    common[[0, n]] = 0
    lb, rb = np.array([0]), np.array([n - 1])
    for size in range(length):
        if not len(lb):
            break
        wide = rb > lb
        one = lb[~wide]
        nl = back[one[(bwt[one] > 0) | (size == 0)]]  # the end mark extends only the empty pattern
        nr = nl
        if wide.any():
            lo, w = lb[wide], (rb - lb + 1)[wide]
            which = np.repeat(np.arange(len(lo)), w)
            at = np.repeat(lo - (np.cumsum(w) - w), w) + np.arange(len(which))
            c = bwt[at]
            if size:
                live = c > 0
                which, at, c = which[live], at[live], c[live]
            key = (which << 8) | c
            o = np.argsort(key, kind="stable")
            ks, to = key[o], back[at[o]]
            if len(ks):
                head = np.flatnonzero(np.r_[True, ks[1:] != ks[:-1]])
                nl = np.r_[nl, np.minimum.reduceat(to, head)]
                nr = np.r_[nr, np.maximum.reduceat(to, head)]
        fresh = common[nr + 1] < 0
        lb, rb = nl[fresh], nr[fresh]
        common[rb + 1] = size
    deep = common < 0
    out = np.zeros(n, bool)
    out[order] = deep[:-1] | deep[1:]
    ends = np.flatnonzero(t == 0)
    return out & (ends[np.searchsorted(ends, np.arange(n))] - np.arange(n) >= length)


def _runs(hit: np.ndarray) -> list[tuple[int, int]]:
    edge = np.flatnonzero(np.diff(np.r_[False, hit, False].astype(np.int8)))
    return list(zip(edge[::2].tolist(), edge[1::2].tolist()))


def _list_contexts(length: int, k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = utf8(b)
            for lo in range(0, len(texts), 1024):
                rows, seeds, firsts, counts, names = [], [], [], [], []
                for i, t in enumerate(texts[lo : lo + 1024], lo):
                    s, a, n = contexts_of(t, length, k)
                    if len(s):
                        rows.append(np.full(len(s), i))
                        seeds.append(s)
                        firsts.append(a)
                        counts.append(n)
                        names.append(np.array([xxhash.xxh3_64_intdigest(t[x : x + m + length - 1]) for x, m in zip(a.tolist(), n.tolist())], _U))
                if rows:
                    at, *c = [np.concatenate(x) for x in (rows, seeds, names, firsts, counts)]
                    of = [b.column(b.schema.get_field_index(x)).take(pa.array(at)) for x in ("doc_id", "h1", "h2")]
                    yield pa.RecordBatch.from_arrays([*of, pa.array(c[0].view(np.int64)), pa.array(c[1].view(np.int64)), pa.array(c[2]), pa.array(c[3].astype(np.int32))], ["doc_id", "h1", "h2", "seed", "ctx", "first", "n"])

    return run


def _cut_contexts(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            seeds, names, hot, data = [], [], [], []
            for t, wants in zip(utf8(b), b.column(1).to_pylist()):
                for w in wants:
                    seeds.append(w["seed"])
                    names.append(w["ctx"])
                    hot.append(w["hot"])
                    data.append(t[w["first"] : w["first"] + w["n"] + length - 1])
            yield pa.RecordBatch.from_arrays([pa.array(seeds, pa.int64()), pa.array(names, pa.int64()), pa.array(hot, pa.bool_()), pa.array(data, pa.binary())], ["seed", "ctx", "hot", "data"])

    return run


_FOUND = "seed long, ctx long, runs array<struct<a: int, b: int>>"
_RUNS = pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))


def _expand(length: int, batch: int):
    """Rows sorted by seed: seed, ctx, data -> the runs of repeated window starts of each context."""

    def solve(rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
        # zero bytes of the text itself take the highest unused code, so that zero only ends strings
        data = [d for _, _, d in rows]
        if any(b"\0" in d for d in data):
            free = next(c for c in (0xFF, 0xFE, 0xC0, 0xC1, 0xF5))  # never in UTF-8
            data = [d.replace(b"\0", bytes([free])) for d in data]
        t = np.frombuffer(b"\0".join(data) + b"\0", np.uint8)
        hit = repeated_starts(t, length)
        at, out = 0, []
        for d in data:
            out.append([{"a": a, "b": b} for a, b in _runs(hit[at : at + len(d)])])
            at += len(d) + 1
        return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array(out, _RUNS)], ["seed", "ctx", "runs"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[int, int, bytes]] = []
        size = 0
        for b in batches:
            for row in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist()):
                if size >= batch and row[0] != held[-1][0]:
                    yield solve(held)
                    held, size = [], 0
                held.append(row)
                size += len(row[2]) + 1
        if held:
            yield solve(held)

    return run


_PART = "seed long, ctx long, shift int, low int, high int, pos int, key long, name long, data binary"


def _halve(length: int, k: int):
    """Contexts (columns of _PART, low..high the offsets of the seed that their windows may have) -> those of either half of the offsets, keyed by the bytes that all such windows share."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            out = []
            for seed, ctx, shift, low, high, pos, _, _, d in zip(*(c.to_pylist() for c in b.columns)):
                if pos < 0:  # the seed of the last window, the first of its hash there
                    least = len(d) - length
                    pos = least + int(np.flatnonzero(seed_hashes(np.frombuffer(d, np.uint8)[least:], k) == _U(seed & 0xFFFFFFFFFFFFFFFF))[0])
                mid = (low + high) // 2
                for x, y in ((low, mid), (mid, high)):
                    i, j = max(0, pos - y + 1), min(len(d) - length, pos - x)
                    if i <= j:
                        part = d[i : j + length]
                        key = xxhash.xxh3_64_intdigest(d[pos - x : pos - y + 1 + length], x << 16 | y)
                        out.append((seed, ctx, shift + i, x, y, pos - i, key, xxhash.xxh3_64_intdigest(part), part))
            c = list(zip(*out)) or [()] * 9
            long = [pa.array(np.array(x, _U).view(np.int64) if j > 1 else x, pa.int64()) for j, x in enumerate((c[0], c[1], c[6], c[7]))]
            ints = [pa.array(x, pa.int32()) for x in c[2:6]]
            yield pa.RecordBatch.from_arrays([*long[:2], *ints, *long[2:], pa.array(c[8], pa.binary())], [x.split()[0] for x in _PART.split(", ")])

    return run


def _found_in_hot(contexts: DataFrame, length: int, k: int, hot: int, batch: int) -> DataFrame:
    """Runs of repeated windows of distinct contexts(seed, ctx, data) of hot seeds; several rows a context may come."""
    none = F.lit(0)
    rest = contexts.select("seed", "ctx", none.alias("shift"), none.alias("low"), F.lit(length - k + 1).alias("high"), F.lit(-1).alias("pos"), F.lit(0).cast("long").alias("key"), F.lit(0).cast("long").alias("name"), "data")
    out = None
    while True:
        parts = staged(rest.mapInArrow(_halve(length, k), _PART), "parts")
        names = staged(parts.groupBy("key", "name").agg(F.count("*").alias("c")), "names")
        lists = staged(names.groupBy("key").agg(F.count("*").alias("m"), F.min("c").alias("least")).where("m > 1 and least = 1").select("key", "m"), "lists")
        n = F.octet_length("data") - (length - 1)
        whole = parts.join(names.where("c > 1").select("key", "name"), ["key", "name"], "left_semi")
        got = whole.select("seed", "ctx", F.array(F.struct(F.col("shift").alias("a"), (F.col("shift") + n).cast("int").alias("b"))).alias("runs"))
        once = parts.join(lists, "key").dropDuplicates(["key", "name"])
        cool = once.where(F.col("m") <= hot).select("key", "name", "data").repartition("key").sortWithinPartitions("key")
        runs = cool.mapInArrow(_expand(length, batch), _FOUND.replace("seed", "key").replace("ctx", "name")).where("size(runs) > 0")
        moved = F.transform("runs", lambda r: F.struct((r["a"] + F.col("shift")).alias("a"), (r["b"] + F.col("shift")).alias("b")))
        got = got.unionByName(parts.join(names.where("c = 1").select("key", "name"), ["key", "name"], "left_semi").join(runs, ["key", "name"]).select("seed", "ctx", moved.alias("runs")))
        got = staged(got, "found")
        out = got if out is None else out.unionByName(got)
        if not lists.where(F.col("m") > hot).take(1):
            return out
        rest = once.where(F.col("m") > hot).select(*[x.split()[0] for x in _PART.split(", ")])


def _text_key() -> list:
    """128 bits that stand for a text."""
    return [F.xxhash64("text").alias("h1"), F.xxhash64(F.lit(7), "text").alias("h2")]


def repeated_spans(docs: DataFrame, length: int = LENGTH, seed: int = SEED, hot: int = HOT, batch: int = BATCH) -> DataFrame:
    """doc_id, h1, h2 (128 bits of the text), spans: byte ranges covered by strings of `length` bytes that start elsewhere too.

    One row per id and text with such a range. Ranges may overlap and come unordered.
    """
    spark = docs.sparkSession
    ship_package(spark)
    src = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).select("doc_id", "text", *_text_key())
    kind = src.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, h1 long, h2 long, seed long, ctx long, first long, n int"
    listed = staged(src.select("text", "doc_id", "h1", "h2").mapInArrow(_list_contexts(length, seed), schema), "seeds")
    twice = staged(listed.groupBy("seed").agg(F.count("*").alias("c")).where("c > 1").select("seed"), "twice")  # written, so that a hot seed's join can be split
    met = staged(listed.join(twice.hint("shuffle_hash"), "seed", "left_semi"), "met")
    drop_staged(listed)
    release(spark)

    groups = staged(met.groupBy("seed", "ctx").agg(F.count("*").alias("c"), F.min(F.struct("h1", "h2", "doc_id", "first", "n")).alias("at")), "groups")
    open_seeds = staged(groups.groupBy("seed").agg(F.count("*").alias("m"), F.min("c").alias("least")).where("m > 1 and least = 1").select("seed", (F.col("m") > hot).alias("hot")), "open")
    wants = groups.join(open_seeds, "seed").groupBy(F.col("at.doc_id").alias("_d"), F.col("at.h1").alias("_h1"), F.col("at.h2").alias("_h2")).agg(F.collect_list(F.struct("seed", "ctx", "hot", "at.first", "at.n")).alias("wants"))
    held = src.join(wants.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("h1") == F.col("_h1")) & (F.col("h2") == F.col("_h2")))
    cut = held.select("text", "wants").mapInArrow(_cut_contexts(length), "seed long, ctx long, hot boolean, data binary")
    contexts = staged(cut, "contexts", ["hot"])
    release(spark)

    once = contexts.dropDuplicates(["seed", "ctx"])
    cool = once.where("not hot").select("seed", "ctx", "data").repartition("seed").sortWithinPartitions("seed")
    found = cool.mapInArrow(_expand(length, batch), _FOUND)
    if contexts.where("hot").take(1):
        found = found.unionByName(_found_in_hot(once.where("hot").select("seed", "ctx", "data"), length, seed, hot, batch))
    found = staged(found.where("size(runs) > 0"), "found")
    drop_staged(contexts)
    release(spark)

    reach = F.lit(length - 1)
    whole = met.join(groups.where("c > 1").select("seed", "ctx"), ["seed", "ctx"], "left_semi").select("doc_id", "h1", "h2", F.col("first").alias("a"), (F.col("first") + F.col("n") + reach).alias("b"))
    part = groups.where("c = 1").join(found, ["seed", "ctx"]).select("at.doc_id", "at.h1", "at.h2", "at.first", F.explode("runs").alias("r"))
    part = part.select("doc_id", "h1", "h2", (F.col("first") + F.col("r.a")).alias("a"), (F.col("first") + F.col("r.b") + reach).alias("b"))
    return whole.unionByName(part).groupBy("doc_id", "h1", "h2").agg(F.collect_set(F.struct("a", "b")).alias("spans"))


def _removed(spans: list[dict] | None, n: int) -> list[tuple[int, int]]:
    """Sorted, merged ranges; touching ones are one."""
    out: list[list[int]] = []
    for a, b in sorted((s["a"], s["b"]) for s in spans or ()):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, min(b, n)) for a, b in out]


def remove_repeats(docs: DataFrame, length: int = LENGTH, seed: int = SEED, hot: int = HOT, batch: int = BATCH, with_kept: bool = True) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, and with with_kept the kept bytes; one row per input row.

    Null texts are empty. Texts shorter than `length` keep all. Rows that repeat a text are each other's
    repeats, whatever their ids. Other columns are ignored; an empty table gives an empty result.
    """
    spans = repeated_spans(docs, length, seed, hot, batch)
    src = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).select("doc_id", "text", *_text_key())
    kind = src.schema["doc_id"].dataType.simpleString()
    right = staged(spans, "spans").withColumnRenamed("doc_id", "_d").hint("shuffle_hash")  # written, so that many rows of one text can be split
    both = src.join(right, (src.h1 == right.h1) & (src.h2 == right.h2) & F.col("doc_id").eqNullSafe(F.col("_d")), "left").select("doc_id", "text", "spans")
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"] + ["kept"] * with_kept

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            rows = []
            for t, spans in zip(utf8(b), b.column(2).to_pylist()):
                gone = _removed(spans, len(t))
                at = [0, *(x for r in gone for x in r), len(t)]
                kept = b"".join(t[x:y] for x, y in zip(at[::2], at[1::2]))
                rows.append((len(t), len(t) - len(kept), len(gone), hashlib.sha256(kept).hexdigest(), kept))
            c = list(zip(*rows)) or [()] * 5
            arrays = [b.column(0), *(pa.array(x, pa.int64()) for x in c[:3]), pa.array(c[3], pa.string())] + [pa.array(c[4], pa.binary())] * with_kept
            yield pa.RecordBatch.from_arrays(arrays, names)

    return both.mapInArrow(run, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_kept)


def op7_interval_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(documents(spark, sf_dir), with_kept=False)
