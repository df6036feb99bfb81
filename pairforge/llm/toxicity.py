"""Toxicity by noisy-channel restoration and a learned word list.

Writers hide words by look-alike characters, inserted separators, spaced letters and repeated
letters. Each suspicious token becomes a lattice of the letters its characters may stand for; the
best path under a character trigram model (and the channel's costs) is its restored form. Documents
are then scored on plain and restored words by a noisy-or over learned word probabilities.

The word list, the base probability and the character model are fitted on all labelled rows. A word
counts once per pair of neighbouring words, so copies of one text do not lend it support.
"""

from __future__ import annotations

import math
import re
import string
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.llm.textio import documents, fold, sliced, table
from pairforge.session import release, ship_package, staged

# Characters and the letters they stand for.
LOOKALIKES = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "(": "c", "€": "e", "£": "l"}
EDGE = string.punctuation + "“”„‘’«»…–—"
COST_LOOKALIKE, COST_DROP, COST_REPEAT, COST_DOUBLE, COST_UNKNOWN = (math.log(p) for p in (0.4, 0.5, 0.6, 0.002, 1e-8))
BROADCAST_ROWS = 500_000  # labelled ids that are broadcast; more are joined by a shuffle
OTHER = "\0"  # any letter that no listed word and no look-alike has
CACHE = 100_000
TRIPLE = re.compile(r"([^\W\d_])\1\1")


class CharModel:
    """Character trigrams with additive smoothing, backing off to bigrams and single letters."""

    def __init__(self, words: dict[str, float], trigrams: dict[str, float] | None = None):
        """words: counts by word, or trigrams: counts by trigram of ^^word$, from which all shorter ones follow."""
        self.uni: dict[str, float] = {}
        self.bi: dict[str, float] = {}
        self.ctx1: dict[str, float] = {}
        self.tri: dict[str, float] = {}
        self.ctx2: dict[str, float] = {}
        spelled = ((s[i - 2 : i + 1], n) for w, n in words.items() for s in (f"^^{w}$",) for i in range(2, len(s)))
        for t, n in chain(spelled, (trigrams or {}).items()):
            for d, k in ((self.uni, t[2]), (self.bi, t[1:]), (self.ctx1, t[1]), (self.tri, t), (self.ctx2, t[:2])):
                d[k] = d.get(k, 0.0) + n
        self.total = sum(self.uni.values()) or 1.0

    def logp(self, a: str, b: str, c: str) -> float:
        p = (self.uni.get(c, 0.0) + 0.1) / (self.total + 10)
        p = (self.bi.get(b + c, 0.0) + 5 * p) / (self.ctx1.get(b, 0.0) + 5)
        p = (self.tri.get(a + b + c, 0.0) + 5 * p) / (self.ctx2.get(a + b, 0.0) + 5)
        return math.log(p)


def restore(token: str, lm: CharModel) -> str:
    """Best letter sequence for an observed token (lower case)."""
    paths: dict[str, tuple[float, tuple | None]] = {"^^": (0.0, None)}  # state -> score, and the letters so far as a chain
    prev = ""
    runs = [len(m.group()) for m in re.finditer(r"(.)\1*", token, re.S) for _ in m.group()]
    for ch, run in zip(token, runs):
        repeat = COST_REPEAT if run > 2 else COST_DOUBLE
        options: list[tuple[str, float]] = []
        if ch.isalpha():
            options.append((ch, 0.0))
            if ch == prev:
                options.append(("", repeat))
        else:
            options += [(c, COST_LOOKALIKE) for c in LOOKALIKES.get(ch, "")]
            if ch == prev and ch in LOOKALIKES:
                options.append(("", repeat))
            options.append(("", COST_DROP if not ch.isalnum() else COST_UNKNOWN))
        prev = ch
        nxt: dict[str, tuple[float, tuple | None]] = {}
        for state, (score, out) in paths.items():
            for c, cost in options:
                s, o, k = (score + cost, out, state) if not c else (score + cost + lm.logp(state[0], state[1], c), (out, c), state[1] + c)
                if k not in nxt or s > nxt[k][0]:
                    nxt[k] = (s, o)
        paths = nxt
    best = max(paths, key=lambda k: (paths[k][0] + lm.logp(k[0], k[1], "$"), k))
    path, letters = paths[best][1], []
    while path is not None:
        path, c = path
        letters.append(c)
    return "".join(reversed(letters))


@dataclass
class ToxicityModel:
    """base: probability without any listed word; words: probability given one; chars, trigrams: word or trigram counts for the character model."""

    base: float
    words: dict[str, float]
    chars: dict[str, float] = field(default_factory=dict)
    trigrams: dict[str, float] = field(default_factory=dict)


def _contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        words, ctx, tox = [], [], []
        for t, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            toks = [w.strip(EDGE) for w in (t or "").lower().split()]
            seen = {}
            for i, w in enumerate(toks):
                if w not in seen and w.isalpha():
                    seen[w] = f"{toks[i - 1] if i else ''} {toks[i + 1] if i + 1 < len(toks) else ''}"
            words += seen
            ctx += seen.values()
            tox += [y] * len(seen)
        yield pa.RecordBatch.from_arrays([pa.array(words, pa.string()), pa.array(ctx, pa.string()), pa.array(tox, pa.int32())], ["word", "ctx", "toxic"])


def _trigrams(counts: DataFrame, letters: set[str]) -> DataFrame:
    """t, n: trigrams of ^^word$ over all words, weighted by their counts.

    Letters outside the given ones count as one letter, as no listed word and no look-alike has them; the counts
    of all other trigrams and the totals stay what they were. So there are at most (letters + 3) ** 3 rows.
    """
    s = F.concat(F.lit("^^"), F.regexp_replace("word", f"[^{''.join(sorted(letters))}]", OTHER), F.lit("$"))
    each = counts.select("n", s.alias("s")).select("n", "s", F.explode(F.sequence(F.lit(1), F.length("s") - 2)).alias("i"))
    return each.groupBy(F.substr("s", F.col("i"), F.lit(3)).alias("t")).agg(F.sum("n").alias("n"))


def fit_toxicity(docs: DataFrame, labels: DataFrame, z: float = 2.58, broadcast_rows: int = BROADCAST_ROWS) -> ToxicityModel:
    """Fit on all labelled documents. Conflicting labels of one id count as toxic; null labels are left out.

    A word is listed if the lower Wilson bound of its toxic share exceeds one half. The character model takes
    all words with two or more pairs of neighbours. Without labelled rows the base is 0.05 and no word is listed.
    """
    ship_package(docs.sparkSession)
    y = labels.where("toxic is not null and doc_id is not null").groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    y = staged(y.withColumnRenamed("doc_id", "_d"), "labelled")
    small = y.count() <= broadcast_rows
    rows = docs.select("doc_id", "text").join(F.broadcast(y) if small else y.hint("shuffle_hash"), F.col("doc_id") == F.col("_d")).select("text", "toxic")
    if not small:
        rows = staged(rows, "labelled-texts")
        release(docs.sparkSession)
    counts = (
        rows.mapInArrow(_contexts, "word string, ctx string, toxic int")
        .groupBy("word", F.xxhash64("ctx").alias("c")).agg(F.max("toxic").alias("toxic"))
        .groupBy("word").agg(F.sum("toxic").alias("pos"), F.count("*").alias("n"))
    )
    low = (F.col("pos") / F.col("n") + z * z / (2 * F.col("n")) - z * F.sqrt(F.col("pos") / F.col("n") * (1 - F.col("pos") / F.col("n")) / F.col("n") + z * z / (4 * F.col("n") * F.col("n")))) / (1 + z * z / F.col("n"))
    counts = staged(counts.where("n > 1").select("word", "n", "pos", (low > 0.5).alias("listed")), "words")
    listed = {r["word"]: (r["pos"] + 0.5) / (r["n"] + 1) for r in counts.where("listed").collect()}  # the toxic part of the vocabulary
    letters = set("".join(listed)) | set("".join(LOOKALIKES.values()))
    trigrams = {r["t"]: float(r["n"]) for r in _trigrams(counts, letters).collect()} if listed else {}
    words = F.split(F.lower(F.coalesce("text", F.lit(""))), "[^\\p{L}]+")  # a listed word has letters only, so it stands alone if it is one of these
    n, pos = rows.where(~F.arrays_overlap(words, F.array(*map(F.lit, sorted(listed))).cast("array<string>"))).agg(F.count("*"), F.sum("toxic")).first()
    base = ((pos or 0) + 0.5) / (n + 10)
    return ToxicityModel(min(base, 0.45), listed, trigrams=trigrams)


class Scorer:
    def __init__(self, model: ToxicityModel):
        self.words, self.base = model.words, model.base
        self.lengths = sorted({len(w) for w in model.words}, reverse=True)
        self.lm = CharModel(model.chars, model.trigrams)
        self.cache: dict[str, str] = {}

    def _restored(self, token: str) -> str:
        out = self.cache.get(token)
        if out is None:
            if len(self.cache) >= CACHE:
                self.cache.clear()
            out = self.cache[token] = restore(token, self.lm)
        return out

    def _spelled(self, run: str) -> list[str]:
        """Listed words that spaced letters spell one after another, but for one letter (a word of its own) at either end."""
        for first in range(min(2, len(run))):
            size = len(run) - first
            before = [0] + [-1] * size  # where the last word of a spelling of run[first : first + end] begins
            for end in range(1, size + 1):
                before[end] = next((end - n for n in self.lengths if n <= end and before[end - n] >= 0 and run[first + end - n : first + end] in self.words), -1)
            for end in (size, size - 1):
                if end > 0 and before[end] >= 0:
                    out = []
                    while end:
                        out.append(run[first + before[end] : first + end])
                        end = before[end]
                    return list(dict.fromkeys(out))
        return []

    def hits(self, text: str) -> dict[str, str]:
        """Listed words found -> the token they were found in."""
        if not self.words:
            return {}
        low = text.lower()
        toks = low.split()
        distinct = set(toks)
        found = {w: w for w in distinct & self.words.keys()}
        triple = TRIPLE.search(low) is not None
        for w in distinct:
            if w.isalpha():
                if triple and TRIPLE.search(w) and (r := self._restored(w)) in self.words:
                    found.setdefault(r, w)
                continue
            s = w.strip(EDGE)
            if s in self.words:
                found.setdefault(s, w)
            elif s and not s.isalpha() or s != w and (w[0] in LOOKALIKES or w[-1] in LOOKALIKES):
                for v in dict.fromkeys((s, w.rstrip(".,;:?"))):
                    if any(c.isalpha() for c in v) or sum(c in LOOKALIKES for c in v) > 2:
                        for part in (v, *([] if "-" not in v and "/" not in v else re.split("[-/]", v))):
                            if (r := self._restored(part)) in self.words:
                                found.setdefault(r, w)
            elif triple and TRIPLE.search(s) and (r := self._restored(s)) in self.words:
                found.setdefault(r, w)
        ones = [i for i, w in enumerate(toks) if len(w) == 1]
        at = 0
        while at < len(ones):
            end = at
            while end + 1 < len(ones) and ones[end + 1] == ones[end] + 1:
                end += 1
            if end - at >= 2:
                run = "".join(toks[ones[at] : ones[end] + 1])
                for w in self._spelled(self._restored(run)):
                    found.setdefault(w, " ".join(run))
            at = end + 1
        return found

    def score(self, text: str | None) -> tuple[float, dict[str, str]]:
        found = self.hits(text) if text else {}
        miss = 1 - self.base
        for w, seen in sorted(found.items()):
            miss *= 1 - self.words[w] * (1.0 if w in seen else 0.95)
        return min(1.0, max(0.0, 1 - miss)), found


def score_toxicity(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """doc_id, score, restored (list of 'token -> word' for words that were not plainly there).

    One row per input row. Null and empty texts get the base score. Whole texts are scored; other
    columns are ignored. An empty table gives an empty result.
    """
    ship_package(docs.sparkSession)
    src = docs.select("doc_id", "text")
    kind = src.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(model)
        for b in sliced(batches):
            got = [scorer.score(t) for t in b.column(1).to_pylist()]
            notes = [[f"{s} -> {w}" for w, s in sorted(f.items()) if w not in s] for _, f in got]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([s for s, _ in got], pa.float64()), pa.array(notes, pa.list_(pa.string()))], ["doc_id", "score", "restored"])

    return src.mapInArrow(run, f"doc_id {kind}, score double, restored array<string>")


def _model(docs: DataFrame, labels: DataFrame) -> ToxicityModel:
    return fit_toxicity(docs, labels.where(fold() != 0))


def op9_noisy_channel_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    scored = score_toxicity(docs, _model(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", F.coalesce(fold() == 0, F.lit(True)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.concat_ws("; ", "restored").alias("restored"))


def keep_nontoxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """The rows of docs, whole, whose score stays under the threshold. The model is fitted on all labels given, held-out rows of the op9 query included."""
    ship_package(docs.sparkSession)
    model = fit_toxicity(docs, labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(model)
        for b in sliced(batches):
            texts = b.column(b.schema.get_field_index("text")).to_pylist()
            yield b.filter(pa.array([scorer.score(t)[0] < threshold for t in texts], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
