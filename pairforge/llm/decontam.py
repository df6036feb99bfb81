"""Benchmark decontamination by latent semantic retrieval.

Words outside the benchmark cannot take part in a match, so texts become arrays of benchmark word
ids (0 for others), read once and stored. Over passages of these a one-pass randomised SVD of the
TF-IDF matrix A is taken: tasks add up A'(A R) for a fixed random R, and the driver factors that
(words x rank) product. Windows of each document and benchmark items are compared by cosine in the
whitened latent space; a window is the sum of its halves, and those of longer windows are sums of shorter
ones. Places where enough word n-grams of an item stand close together are candidates as well,
so a verbatim copy is found whatever surrounds it. Candidates are verified by longest common subsequence of words, and borderline ones
must also hold the item's answer, its closing words.

The benchmark is taken in blocks of `block` items, which bounds what tasks are sent.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.llm.textio import documents, fresh, table
from pairforge.session import ship_package, staged

_WORD_BYTES = bytes(i if i > 127 or chr(i).isalnum() else 32 for i in range(256))
RANK = 64
PASSAGE = 64
FIRST_SCALE = 16  # words of the shortest windows; each class of items has windows twice as long as the one before
COSINE = 0.45
GRAM = 3  # words in a row that mark a place to verify whatever the latent space says
GRAM_SHARE = 0.2  # of the item's grams that such a place holds at least
SURE, LIKELY, ANSWER = 0.8, 0.6, 0.75
ANSWER_WORDS = 8
BLOCK = 20_000  # items; tasks are sent some 4 kB each, and 260 bytes for each word of theirs
BATCH_WORDS = 1 << 14
SLOTS = 256  # marks of the words that stand in a window; a power of two


def words_of(text: str | None) -> list[bytes]:
    """Lower-cased runs of ASCII letters and digits and of other characters, as UTF-8."""
    return text.lower().encode("utf-8", "replace").translate(_WORD_BYTES).split() if text else []


def lcs(a: np.ndarray, b: list[int]) -> int:
    """Length of the longest common subsequence; 0 matches nothing. One big integer holds a row."""
    place: dict[int, int] = {}
    for i, w in enumerate(a.tolist()):
        place[w] = place.get(w, 0) | 1 << i
    place.pop(0, None)
    full = (1 << len(a)) - 1
    v = full
    for w in b:
        m = place.get(w)
        if m:
            u = v & m
            v = (v + u | v - u) & full
    return len(a) - v.bit_count()


def _gram_keys(ids: np.ndarray, n: int, size: int) -> np.ndarray:
    key = ids[: len(ids) - n + 1].astype(np.uint64)
    for j in range(1, n):
        key = key * np.uint64(size) + ids[j : len(ids) - n + 1 + j].astype(np.uint64)
    return key


@dataclass
class Grams:
    """Where n words in a row stand in items: sorted keys, the items of each, and a bit table of keys. Items shorter than GRAM are marked as a whole."""

    n: int
    size: int
    keys: np.ndarray
    first: np.ndarray
    item: np.ndarray
    bits: np.ndarray
    length: np.ndarray
    need: np.ndarray

    @classmethod
    def of(cls, items: list[np.ndarray], n: int, size: int) -> Grams | None:
        which = [k for k, x in enumerate(items) if len(x) == n or len(x) > n == GRAM]
        if not which:
            return None
        parts = [np.unique(_gram_keys(items[k], n, size)) for k in which]
        key, item = np.concatenate(parts), np.repeat(which, [len(x) for x in parts])
        order = np.argsort(key, kind="stable")
        keys, first = np.unique(key[order], return_index=True)
        bits = np.zeros(1 << 22, bool)
        bits[cls.slot(keys)] = True
        length = np.array([len(x) for x in items])
        grams = np.zeros(len(items), np.int64)
        grams[which] = [len(x) for x in parts]
        return cls(n, size, keys, np.r_[first, len(key)], item[order], bits, length, np.maximum(1, np.ceil(GRAM_SHARE * grams)).astype(np.int64))

    @staticmethod
    def slot(keys: np.ndarray) -> np.ndarray:
        return (keys * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(42)

    def places(self, ids: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(first word, item): places from which on enough grams of the item follow within 1.25 times its length, in order of text and item."""
        none = np.empty(0, np.int64)
        if len(ids) < self.n:
            return none, none
        key = _gram_keys(ids, self.n, self.size)
        at = np.flatnonzero(self.bits[self.slot(key)])
        k = np.minimum(np.searchsorted(self.keys, key[at]), len(self.keys) - 1)
        hit = self.keys[k] == key[at]
        at, k = at[hit], k[hit]
        many = self.first[k + 1] - self.first[k]
        pos = np.repeat(at, many)
        item = self.item[np.repeat(self.first[k], many) + np.arange(len(pos)) - np.repeat(np.cumsum(many) - many, many)]
        order = np.lexsort((pos, item, of[pos]))
        pos, item = pos[order], item[order]
        run = np.cumsum(np.r_[0, (np.diff(item) != 0) | (np.diff(of[pos]) != 0)])[: len(pos)] * np.int64(len(ids) * 4 + 4)
        wide = np.minimum(self.length[item] * 5 // 4, len(ids))
        count = np.searchsorted(run + pos, run + pos + wide) - np.arange(len(pos))
        enough = count >= self.need[item]
        return pos[enough], item[enough]


@dataclass
class Index:
    """Items as word ids, the word projection (whitened, idf-weighted), and item vectors of unit length."""

    ids: list
    items: list[np.ndarray]
    word_vec: np.ndarray
    item_vec: np.ndarray
    cosine: float

    def __post_init__(self):
        self.live = self.word_vec.any(1)
        self.times = [Counter(x.tolist()) for x in self.items]
        self.length = np.array([len(x) for x in self.items])
        self.slot = (np.arange(len(self.live), dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - SLOTS.bit_length() + 1)).astype(np.int64)
        self.weight = np.array([np.bincount(self.slot[x], minlength=SLOTS) for x in self.items], np.float32)
        self.grams = [g for n in range(1, GRAM + 1) if (g := Grams.of(self.items, n, len(self.live)))]


def _encoded(docs: DataFrame, vocab: dict[bytes, int]) -> DataFrame:
    src = docs.select("doc_id", "text")
    kind = src.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        get = vocab.get
        for b in batches:
            for lo in range(0, b.num_rows, 1024):
                part = b.slice(lo, 1024)
                rows = [np.array([get(w, 0) for w in words_of(t)], "<i4").tobytes() for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(rows, pa.binary())], ["doc_id", "ids"])

    return src.mapInArrow(run, f"doc_id {kind}, ids binary")


def _batched(b: pa.RecordBatch, limit: int = BATCH_WORDS) -> Iterator[np.ndarray]:
    """Word ids of several texts at a time, as passages x PASSAGE; each text is padded with 0 to whole passages (one at least)."""
    rows, held = [], 0
    for raw in b.column(0).to_pylist():
        ids = np.frombuffer(raw, "<i4")
        rows.append(ids)
        rows.append(np.zeros(-len(ids) % PASSAGE if len(ids) else PASSAGE, "<i4"))
        held += len(ids)
        if held >= limit:
            yield np.concatenate(rows).reshape(-1, PASSAGE)
            rows, held = [], 0
    if rows:
        yield np.concatenate(rows).reshape(-1, PASSAGE)


def _passage_counts(encoded: DataFrame, size: int) -> tuple[np.ndarray, int]:
    """Passages that hold each word, and passages in all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df, total = np.zeros(size, np.int64), 0
        for b in batches:
            for w in _batched(b):
                w = np.sort(w, axis=1)
                df += np.bincount(w[:, 1:][w[:, 1:] != w[:, :-1]], minlength=size) + np.bincount(w[:, 0], minlength=size)
                total += len(w)
        df[0] = total
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(df[at])], ["w", "n"])

    rows = encoded.select("ids").mapInArrow(run, "w long, n long").groupBy("w").agg(F.sum("n").alias("n")).collect()
    df = np.zeros(size, np.int64)
    for r in rows:  # one row a benchmark word
        df[r["w"]] = r["n"]
    return df, int(df[0])


def _latent_words(encoded: DataFrame, idf: np.ndarray, rank: int, seed: int = 8) -> np.ndarray:
    """Right singular vectors of the passages' TF-IDF matrix, each divided by its singular value."""
    size = len(idf)
    rank = min(rank, size)
    probe = np.random.default_rng(seed).standard_normal((size, rank)).astype(np.float32)
    probe[0] = 0
    weighted = probe * idf[:, None].astype(np.float32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = np.zeros((size, rank))
        for b in batches:
            for w in _batched(b):
                norm = (idf[w] ** 2).sum(1)
                w, norm = w[norm > 0], norm[norm > 0].astype(np.float32)
                y = np.take(weighted, w.ravel(), axis=0).reshape(-1, PASSAGE, rank).sum(1)
                y /= norm[:, None]  # passages of unit length
                at = np.flatnonzero(w)
                ws = w.ravel()[at]
                order = np.argsort(ws, kind="stable")
                ws = ws[order]
                head = np.flatnonzero(np.r_[True, ws[1:] != ws[:-1]][: len(ws)])
                if len(head):
                    out[ws[head]] += np.add.reduceat(y[at[order] // PASSAGE], head, axis=0)
        at = np.flatnonzero(out.any(1))
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array((out[at] * idf[at, None]).tolist(), pa.list_(pa.float64()))], ["w", "v"])

    parts = encoded.select("ids").mapInArrow(run, "w long, v array<double>")
    rows = parts.groupBy("w").agg(*[F.sum(F.col("v")[i]).alias(f"v{i}") for i in range(rank)]).collect()
    y = np.zeros((size, rank))
    for r in rows:  # one row a benchmark word
        y[r[0]] = r[1:]
    core = probe.T.astype(np.float64) @ y
    lam, q = np.linalg.eigh((core + core.T) / 2)
    ok = lam > max(lam.max(), 1e-12) * 1e-9
    u, s, _ = np.linalg.svd(y @ (q[:, ok] / np.sqrt(lam[ok])), full_matrices=False)
    ok = s > max(s.max(initial=0), 1e-12) * 1e-6
    return u[:, ok] / s[ok]


def build_index(encoded: DataFrame, items: list[tuple[object, list[bytes]]], vocab: dict[bytes, int], rank: int = RANK, cosine: float = COSINE) -> Index:
    df, n = _passage_counts(encoded, len(vocab) + 1)
    idf = np.log((n + 1) / (df + 1.0)) + 0.1
    idf[0] = 0
    vec = _latent_words(encoded, idf, rank)
    vec = (vec * idf[:, None]).astype(np.float32)
    if not vec.shape[1]:
        vec = np.zeros((len(idf), 1), np.float32)
    ids = [np.array([vocab[w] for w in ws], np.int32) for _, ws in items]
    iv = np.array([vec[i].sum(0) for i in ids])
    norm = np.linalg.norm(iv, axis=1)
    return Index([i for i, _ in items], ids, vec, (iv / np.maximum(norm, 1e-12)[:, None]).astype(np.float32), cosine)


def _halves(x: np.ndarray, first: np.ndarray, many: np.ndarray) -> np.ndarray:
    """Sums of neighbouring rows, two by two within each run (first row, rows)."""
    per = (many + 1) // 2
    of = np.repeat(np.arange(len(many)), per)
    j = np.arange(len(of)) - np.repeat(np.cumsum(per) - per, per)
    at = first[of] + 2 * j
    out = x[at]
    pair = 2 * j + 1 < many[of]
    out[pair] += x[at[pair] + 1]
    return out


def _may_hold(index: Index, marks: np.ndarray, at: np.ndarray, item: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Which windows (the halves at, at + 1 and one on either side, inside low..high) may hold enough words of the items, by the marks of their words."""
    keep = np.zeros(len(at), bool)
    for lo in range(0, len(at), 4096):
        s = slice(lo, lo + 4096)
        seen = marks[np.maximum(at[s] - 1, low[s])] | marks[at[s]] | marks[np.minimum(at[s] + 1, high[s])] | marks[np.minimum(at[s] + 2, high[s])]
        keep[s] = np.einsum("ij,ij->i", seen.astype(np.float32), index.weight[item[s]]) >= LIKELY * index.length[item[s]] - 1e-6
    return keep


def _search(texts: list[np.ndarray], index: Index, classes: list[tuple[int, np.ndarray]]) -> dict[tuple[int, int], tuple[float, float, bool, int]]:
    """(text, item) -> best common share, cosine, answer found, first word of the window."""
    best: dict[tuple[int, int], tuple[float, float, bool, int]] = {}
    sizes = np.array([len(t) for t in texts], np.int64)
    ends = np.cumsum(sizes)
    ids = np.concatenate(texts) if texts else np.empty(0, np.int32)

    def verify(d: int, k: int, text: list[int], words: set[int], cos: float | None, first: int, near: slice) -> None:
        item, times = index.items[k], index.times[k]
        if sum([times[t] for t in times.keys() & words]) < LIKELY * len(item):
            return
        share = lcs(item, text) / len(item)
        if share < LIKELY:
            return
        if cos is None:
            v = index.word_vec[ids[near]].sum(0)
            cos = float(v @ index.item_vec[k] / max(float(np.linalg.norm(v)), 1e-12))
        answer = item[-ANSWER_WORDS:]
        got = (share, cos, bool(lcs(answer, text) >= ANSWER * len(answer)), first)
        if (d, k) not in best or got > best[d, k]:
            best[d, k] = got

    of_word = np.repeat(np.arange(len(texts)), sizes)
    for grams in index.grams:
        last = (-1, -1, -1)
        for p, k in zip(*[x.tolist() for x in grams.places(ids, of_word)]):
            d, n = int(of_word[p]), len(index.items[k])
            if last[:2] == (d, k) and p <= last[2] or (d, k) in best and best[d, k][0] == 1:
                continue
            last = (d, k, p + n // 4)  # a copy that begins up to there lies in the same stretch
            begin = int(ends[d] - sizes[d])
            first = max(begin, p - n // 4)
            text = ids[first : min(int(ends[d]), p + n + n // 2)].tolist()
            verify(d, k, text, set(text), None, first - begin, slice(p, min(int(ends[d]), p + n)))

    # sums of half a window, from the beginning of each text on, so that they don't depend on the texts around
    half, many = FIRST_SCALE // 2, -(-sizes // (FIRST_SCALE // 2))
    first = np.cumsum(many) - many
    padded = np.zeros((int(many.sum()), half), np.int64)
    padded.ravel()[np.repeat(first * half - (ends - sizes), sizes) + np.arange(len(ids))] = ids
    part = np.concatenate([index.word_vec[:0], *(np.take(index.word_vec, x.ravel(), axis=0).reshape(len(x), half, -1).sum(1) for x in (padded[i : i + BATCH_WORDS // half] for i in range(0, len(padded), BATCH_WORDS // half)))])
    live = index.live[padded].sum(1)
    marks = np.zeros((len(padded), SLOTS), bool)
    marks[np.repeat(np.arange(len(padded)), half), index.slot[padded].ravel()] = True
    for w, which in classes:
        while half < w // 2:
            part, live, marks = _halves(part, first, many), _halves(live, first, many), _halves(marks, first, many)
            many = (many + 1) // 2
            first, half = np.cumsum(many) - many, 2 * half
        of = np.repeat(np.arange(len(texts)), many)
        inner = np.r_[of[1:] == of[:-1], False] if len(of) else np.empty(0, bool)
        v, alive = part.copy(), live.copy()
        v[:-1][inner[:-1]] += part[1:][inner[:-1]]
        alive[:-1][inner[:-1]] += live[1:][inner[:-1]]
        full = np.flatnonzero(alive >= 2)
        v = v[full]
        norm = np.sqrt(np.einsum("ij,ij->i", v, v))
        for part_of in (which[i : i + 4096] for i in range(0, len(which), 4096)):
            cos = v @ index.item_vec[part_of].T
            x, y = np.nonzero((cos > 0) & (cos >= index.cosine * norm[:, None]))
            keep = _may_hold(index, marks, full[x], part_of[y], first[of[full[x]]], (first + many - 1)[of[full[x]]])
            seen = -1
            for a, b in zip(x[keep].tolist(), y[keep].tolist()):
                if a != seen:
                    seen, d = a, int(of[full[a]])
                    begin = int(ends[d] - sizes[d])
                    at = begin + (int(full[a]) - int(first[d])) * half
                    text = ids[max(begin, at - half) : min(int(ends[d]), at + w + half)].tolist()
                    words = set(text)
                k = int(part_of[b])
                if (d, k) not in best or best[d, k][0] < 1:
                    verify(d, k, text, words, float(cos[a, b] / norm[a]), max(begin, at - half) - begin, slice(0))
    return best


def find_leaks(docs: DataFrame, benchmark: DataFrame, cosine: float = COSINE, rank: int = RANK, block: int = BLOCK) -> DataFrame:
    """doc_id, item_id, cosine, common (share of the item's words in common order), answer_found, first_word.

    One row per document row and item that match: common >= 0.8, or >= 0.6 with the answer found. Null
    and empty texts match nothing, nor do items without words; an empty table on either side gives no row.
    Rows that repeat a text each match; repeated items are kept apart by item_id.
    """
    spark = docs.sparkSession
    ship_package(spark)
    kind, item_kind = docs.schema["doc_id"].dataType.simpleString(), benchmark.schema["item_id"].dataType.simpleString()
    schema = f"doc_id {kind}, item_id {item_kind}, cosine double, common double, answer_found boolean, first_word long"
    bench = benchmark.select("item_id", "text").where("text is not null")
    blocks = max(1, math.ceil(bench.count() / block))
    out = None
    for k in range(blocks):
        rows = bench.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k).collect()  # about `block` items
        items = [(r["item_id"], ws) for r in rows if (ws := words_of(r["text"]))]
        if not items:
            continue
        vocab = {w: i + 1 for i, w in enumerate(sorted({w for _, ws in items for w in ws}))}
        encoded = staged(_encoded(docs, vocab), "encoded")
        found = _matches(encoded, build_index(encoded, items, vocab, rank, cosine), kind, schema)
        out = found if out is None else out.unionByName(found)
    return out if out is not None else spark.createDataFrame([], schema)


def _matches(encoded: DataFrame, index: Index, kind: str, schema: str) -> DataFrame:
    scale = [max(FIRST_SCALE, 1 << (len(x) - 1).bit_length()) for x in index.items]
    classes = [(w, np.flatnonzero(np.array(scale) == w)) for w in sorted(set(scale))]
    item_type = pa.array(index.ids).type

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at, rows = [], []
            texts = [np.frombuffer(raw, "<i4") for raw in b.column(1).to_pylist()]
            lo = held = 0
            for hi in range(1, len(texts) + 1):
                held += len(texts[hi - 1])
                if held >= BATCH_WORDS or hi == len(texts):
                    for (d, k), (share, cos, found, first) in _search(texts[lo:hi], index, classes).items():
                        if share >= SURE or found:
                            at.append(lo + d)
                            rows.append((index.ids[k], cos, share, found, first))
                    lo, held = hi, 0
            c = list(zip(*rows)) or [()] * 5
            yield pa.RecordBatch.from_arrays(
                [b.column(0).take(pa.array(at, pa.int64())), pa.array(c[0], item_type), pa.array(c[1], pa.float64()), pa.array(c[2], pa.float64()), pa.array(c[3], pa.bool_()), pa.array(c[4], pa.int64())],
                ["doc_id", "item_id", "cosine", "common", "answer_found", "first_word"],
            )

    return encoded.mapInArrow(run, schema)


def op8_latent_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_leaks(documents(spark, sf_dir), table(spark, sf_dir, "benchmark"))


def keep_uncontaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of docs, whole, that match no benchmark item. Rows of one id, or of none, are told apart by their text."""
    d, k = fresh(docs, "bad_id"), fresh(docs, "bad_key")
    key = F.xxhash64(F.coalesce("text", F.lit("")))
    leaks = find_leaks(docs.select(F.struct("doc_id", key.alias("k")).alias("doc_id"), "text"), benchmark)
    bad = staged(leaks.select(F.col("doc_id.doc_id").alias(d), F.col("doc_id.k").alias(k)).distinct(), "leaks")
    return docs.join(bad.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col(d)) & (key == F.col(k)), "left_anti")
