"""Language identification by nearest centroids.

Byte n-grams (1 to 3) of the lower-cased words (digits and ASCII marks dropped) are hashed into buckets; a text's vector holds
log-scaled counts times inverse document frequency, of unit length. Each language keeps several
centroids, found by spherical k-means on at most `max_train` labelled texts (those with the least
hash). A text takes the language of its nearest centroid by cosine; texts farther from it than the
training distances allow are marked as rejected.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairforge.llm.textio import documents, fold
from pairforge.session import ship_package

BUCKETS = 1 << 12
CENTROIDS = 4
MAX_TRAIN = 4_000
SHARPNESS = 20.0
_MIX = (np.uint32(0x9E3779B1), np.uint32(0x85EBCA77), np.uint32(0xC2B2AE3D))
_LETTERS_ONLY = bytes(i if i > 127 or chr(i).isalpha() else 32 for i in range(256))
CHUNK = 1 << 20


def has_letter(text: str | None) -> bool:
    """Whether a character of Unicode category L stands in the text."""
    return bool(text) and any(map(str.isalpha, text))


def gram_counts(text: str) -> np.ndarray:
    """Hashed counts of byte 1-, 2- and 3-grams over the words of the whole lower-cased text."""
    words = text.lower().encode("utf-8", "replace").translate(_LETTERS_ONLY).split()
    raw = np.frombuffer(b" " + b" ".join(words) + b" ", np.uint8)
    out = np.zeros(BUCKETS, np.int64)
    shift = np.uint32(32 - BUCKETS.bit_length() + 1)
    for lo in range(0, len(raw), CHUNK):
        b = raw[lo : lo + CHUNK + 2].astype(np.uint32)
        m = min(CHUNK, len(raw) - lo)
        g = b.copy()
        for n in range(3):
            if n:
                g = (g[:-1] << np.uint32(8)) | b[n:]
            out += np.bincount((g[:m] + np.uint32(n + 1)) * _MIX[n] >> shift, minlength=BUCKETS)
    return out


@dataclass
class LanguageModel:
    """idf per bucket; unit centroids, their languages, and the least cosine that is not rejected."""

    idf: np.ndarray
    centroids: np.ndarray
    langs: list[str]
    floor: np.ndarray

    def vectors(self, counts: np.ndarray) -> np.ndarray:
        v = np.log1p(counts) * self.idf
        return v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12)

    def predict(self, texts: list[str | None]) -> list[tuple[str, float, bool]]:
        """(language, score, rejected); und, 0 and rejected for texts without a letter."""
        live = [i for i, t in enumerate(texts) if has_letter(t)]
        out: list[tuple[str, float, bool]] = [("und", 0.0, True)] * len(texts)
        if not live or not self.langs:
            return out
        cos = self.vectors(np.array([gram_counts(texts[i]) for i in live])) @ self.centroids.T
        names = sorted(set(self.langs))
        of = np.array([names.index(x) for x in self.langs])
        by = np.stack([cos[:, of == k].max(1) for k in range(len(names))], 1)
        e = np.exp(SHARPNESS * (by - by.max(1, keepdims=True)))
        p = e / e.sum(1, keepdims=True)
        best = by.argmax(1)
        near = cos.argmax(1)
        for i, k, j, row, c in zip(live, best, near, p, cos):
            out[i] = (names[k], float(row[k]), bool(c[j] < self.floor[j]))
        return out


def _clusters(v: np.ndarray, k: int, rounds: int = 12) -> tuple[np.ndarray, np.ndarray]:
    """Spherical k-means from farthest-first seeds: unit centroids and each row's cluster."""
    c = [v.mean(0)]
    while len(c) < k:
        c.append(v[np.argmin((v @ np.array(c).T / np.maximum(np.linalg.norm(c, axis=1), 1e-12)).max(1))])
    c = np.array(c)
    for _ in range(rounds):
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
        at = (v @ c.T).argmax(1)
        c = np.array([v[at == j].sum(0) if (at == j).any() else c[j] for j in range(k)])
    c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
    return c, (v @ c.T).argmax(1)


def fit_language(docs: DataFrame, max_train: int = MAX_TRAIN, centroids: int = CENTROIDS) -> LanguageModel:
    """Fit on labelled rows of docs(text, lang): of each language the texts of least hash, as many as an equal share of max_train.

    Texts that repeat within a language count once. With more languages than max_train one text each is
    taken. Rows without a language or without a text are left out, as are texts without a letter. Without any row the model knows
    no language. Two passes over the rows: one counts each language's texts, the other takes those of small hash.
    """
    ship_package(docs.sparkSession)
    known = docs.where("lang is not null and text is not null").select("lang", "text", F.xxhash64("text").alias("h"))
    many = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.approx_count_distinct("h", 0.02).alias("n")).collect()}  # one row a language
    if not many:
        return LanguageModel(np.zeros(BUCKETS), np.zeros((0, BUCKETS)), [], np.zeros(0))
    share = max(1, max_train // len(many))
    enough = {lang: min(1.0, (2 * share + 200) / n) for lang, n in many.items()}  # more than the share but for a chance of nought
    below = docs.sparkSession.createDataFrame([(lang, min(2**64 - 1, int(p * 2**64)) - 2**63) for lang, p in enough.items()], "lang string, most long")
    near = known.join(F.broadcast(below), "lang").where("h <= most").groupBy("lang", "h").agg(F.min("text").alias("text"))
    rows = near.withColumn("place", F.row_number().over(Window.partitionBy("lang").orderBy("h"))).where(F.col("place") <= share).select("lang", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = [i for i, t in enumerate(b.column(1).to_pylist()) if has_letter(t)]
            counts = [np.minimum(gram_counts(b.column(1)[i].as_py()), 65535).astype("<u2").tobytes() for i in at]
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at, pa.int64())), pa.array(counts, pa.binary())], ["lang", "v"])

    got = rows.mapInArrow(run, "lang string, v binary").toArrow().to_pydict()  # at most max_train rows, or one a language
    order = sorted(range(len(got["lang"])), key=lambda i: (got["lang"][i], got["v"][i]))
    y = np.array([got["lang"][i] for i in order], object)
    if not len(y):
        return LanguageModel(np.zeros(BUCKETS), np.zeros((0, BUCKETS)), [], np.zeros(0))
    x = np.array([np.frombuffer(got["v"][i], "<u2") for i in order])
    model = LanguageModel(np.log((len(y) + 1) / ((x > 0).sum(0) + 1.0)) + 0.1, np.zeros((0, BUCKETS)), [], np.zeros(0))
    v = model.vectors(x)
    cs, names, floors = [], [], []
    for lang in sorted(set(y)):
        own = v[y == lang]
        c, at = _clusters(own, min(centroids, len(own)))
        for j in range(len(c)):
            if (at == j).any():
                cos = own[at == j] @ c[j]
                cs.append(c[j])
                names.append(str(lang))
                floors.append(cos.mean() - 4 * cos.std() - 0.02)
    model.centroids, model.langs, model.floor = np.array(cs), names, np.array(floors)
    return model


def identify_language(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, lang_pred, score, rejected: one row per input row, from its text alone.

    `und` with score 0 for a null text or one without a letter. rejected marks texts far from every
    centroid; their nearest language is still given. Other columns are ignored.
    """
    ship_package(docs.sparkSession)
    src = docs.select("doc_id", "text")
    kind = src.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                got = model.predict(part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64()), pa.array([g[2] for g in got], pa.bool_())], ["doc_id", "lang_pred", "score", "rejected"]
                )

    return src.mapInArrow(run, f"doc_id {kind}, lang_pred string, score double, rejected boolean")


def op6_centroid_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = fit_language(docs.where(fold() != 0).select("doc_id", "text", "lang"))
    return identify_language(docs, model).select("doc_id", F.coalesce(fold() == 0, F.lit(True)).alias("held_out"), "lang_pred", "score", "rejected")
