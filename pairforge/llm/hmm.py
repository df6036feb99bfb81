"""Hidden Markov language model.

Latent states emit classes: each of the `max_classes` most frequent training tokens is one, all other
tokens share the last. Inside the shared class a token has its smoothed relative frequency, so the
model gives every token sequence a probability, with one slot for all unseen tokens as the base has.
Each Baum-Welch round runs the scaled forward-backward recursion over all training texts in parallel
tasks; their expected counts are summed by class in Spark, and parameters come from the sums.

The first guess comes from all training texts too: each class sums a random projection of the passages
it stands in, and clusters of these sums are the states' first classes. So states are parted before the
first round, and few rounds suffice.

What tasks are sent is bounded: at most max_classes words and max_classes x states numbers, and the
hashes and counts of at most `max_listed` further tokens. Exact counts of all rarer tokens stay in a
table and meet the texts in a join.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.llm.textio import documents, fold, utf8
from pairforge.session import ship_package, staged

STATES = 5
MAX_CLASSES = 1 << 15
MAX_LISTED = 1 << 20
ROUNDS = 3
PASSAGE, DIMS = 64, 16  # tokens of a passage and dimensions of its projection, for the first guess alone
END = b""  # no word is empty, so this stands for the end of a text
BATCH_TOKENS = 1 << 20


def tokens_of(text: bytes) -> list[bytes]:
    """Words of the ASCII-lower-cased text, then the end."""
    return [*text.lower().split(), END]


def count_tokens(docs: DataFrame) -> DataFrame:
    """token, n over all texts of docs (null: the end alone)."""
    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter[bytes] = Counter()

        def out():
            b = pa.RecordBatch.from_arrays([pa.array(list(held.keys()), pa.binary()), pa.array(list(held.values()), pa.int64())], ["token", "n"])
            held.clear()
            return b

        for b in batches:
            texts = utf8(b)
            for lo in range(0, len(texts), 256):
                held.update(chain.from_iterable(map(tokens_of, texts[lo : lo + 256])))
                if len(held) > 600_000:
                    yield out()
        if held:
            yield out()

    return docs.select("text").mapInArrow(run, "token binary, n long").groupBy("token").agg(F.sum("n").alias("n"))


@dataclass
class Vocabulary:
    """Classes of the frequent tokens (0 is the shared class) and their counts; hashes (sorted) and counts of
    further tokens; totals over all training tokens."""

    classes: dict[bytes, int]
    counts: np.ndarray
    hashes: np.ndarray
    listed: np.ndarray
    total: int
    distinct: int

    @property
    def mass(self) -> float:
        """Smoothed mass of all tokens, the unseen slot included."""
        return self.total + 0.5 * (self.distinct + 1)

    @property
    def shared_mass(self) -> float:
        """That of the shared class."""
        return self.total - float(self.counts[1:].sum()) + 0.5 * (self.distinct - (len(self.counts) - 1) + 1)


def _least_count(histogram: list[tuple[int, int]], most: int) -> int:
    """Least count such that at most `most` tokens reach it."""
    held = 0
    for n, tokens in sorted(histogram, reverse=True):
        held += tokens
        if held > most:
            return n + 1
    return 1


def vocabulary(counts: DataFrame, max_classes: int = MAX_CLASSES, max_listed: int = MAX_LISTED) -> Vocabulary:
    """Thresholds come from the histogram of counts, so no sort of all tokens is needed."""
    total, distinct = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    cap = 1 << 20  # larger counts share a bar; there are at most total / cap such tokens
    bars = counts.groupBy(F.least("n", F.lit(cap)).alias("n")).agg(F.count("*").alias("tokens")).collect()
    bars = [(r["n"], r["tokens"]) for r in bars]
    classes, listed = _least_count(bars, max_classes), _least_count(bars, max_listed)
    top = sorted((bytes(r["token"]), r["n"]) for r in counts.where(F.col("n") >= classes).collect())  # at most max_classes
    rest = counts.where((F.col("n") < classes) & (F.col("n") >= listed)).select(F.xxhash64("token").alias("h"), "n").toArrow()  # at most max_listed
    h, n = rest.column("h").to_numpy().view(np.uint64), rest.column("n").to_numpy()
    order = np.argsort(h)
    return Vocabulary({t: i + 1 for i, (t, _) in enumerate(top)}, np.array([0] + [c for _, c in top], np.float64), h[order], n[order], int(total), int(distinct))


def encode(docs: DataFrame, vocab: Vocabulary) -> DataFrame:
    """rid, doc_id, train, n_tokens, classes (little-endian 16-bit), n_rare (tokens of the shared class), and of these:
    n_listed and listed_base (count, and log10 base probability, of the listed ones), rare (the others with their counts)."""
    if len(vocab.counts) > 1 << 16:
        raise ValueError("classes are stored as 16 bits")
    src = docs.select("doc_id", "train", "text")
    kind = src.schema["doc_id"].dataType.simpleString()
    rare_type = pa.list_(pa.struct([("token", pa.binary()), ("n", pa.int64())]))
    names = ["rid", "doc_id", "train", "n_tokens", "classes", "n_rare", "n_listed", "listed_base", "rare"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        get, digest = vocab.classes.get, xxhash.xxh64_intdigest
        logs = np.log10((vocab.listed + 0.5) / vocab.mass)
        rid = TaskContext.get().partitionId() << 40
        for b in batches:
            texts = utf8(b)
            for lo in range(0, len(texts), 256):
                ids, sizes, other, owner = [], [], [], []
                for i, t in enumerate(texts[lo : lo + 256]):
                    toks = tokens_of(t)
                    c = [get(w, 0) for w in toks]
                    sizes.append(len(c))
                    ids.append(np.array(c, "<u2").tobytes())
                    mine = [w for w, k in zip(toks, c) if not k]
                    other += mine
                    owner.append(len(mine))
                n = len(ids)
                of = np.repeat(np.arange(n), owner)
                h = np.fromiter((digest(w, 42) for w in other), np.uint64, len(other))
                at = np.minimum(np.searchsorted(vocab.hashes, h), max(len(vocab.hashes) - 1, 0))
                hit = vocab.hashes[at] == h if len(vocab.hashes) else np.zeros(len(h), bool)
                base = np.bincount(of[hit], logs[at[hit]], n).astype(np.float64)  # whole numbers come out of an empty input
                left: list[Counter] = [Counter() for _ in range(n)]
                for j in np.flatnonzero(~hit).tolist():
                    left[of[j]][other[j]] += 1
                rare = [[{"token": w, "n": m} for w, m in x.items()] for x in left]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.arange(rid, rid + n)), b.column(0).slice(lo, n), b.column(1).slice(lo, n), pa.array(sizes, pa.int64()), pa.array(ids, pa.binary()), pa.array(owner, pa.int64()),
                     pa.array(np.bincount(of[hit], minlength=n)), pa.array(base), pa.array(rare, rare_type)], names)
                rid += n

    return src.mapInArrow(run, f"rid long, doc_id {kind}, train boolean, n_tokens long, classes binary, n_rare long, n_listed long, listed_base double, rare array<struct<token: binary, n: bigint>>")


@dataclass
class Hmm:
    """start[k], move[k, k], emit[class, k]: probabilities."""

    start: np.ndarray
    move: np.ndarray
    emit: np.ndarray


def first_guess(vocab: Vocabulary, states: int, cluster: np.ndarray | None = None, seed: int = 3) -> Hmm:
    """A starting point: sticky states that emit the classes of their cluster ten times as often as others (without clusters: perturbed base emissions)."""
    base = vocab.counts + 0.5
    base[0] = vocab.shared_mass
    base /= base.sum()
    if cluster is None:
        weight = np.random.default_rng(seed).uniform(0.5, 1.5, (len(base), states))
    else:
        weight = np.where(cluster[:, None] == np.arange(states), 1.0, 0.1)
        weight[0] = 1
    emit = base[:, None] * weight
    move = np.full((states, states), 0.02 / max(states - 1, 1)) + (0.98 - 0.02 / max(states - 1, 1)) * np.eye(states)
    return Hmm(np.full(states, 1 / states), move / move.sum(1, keepdims=True), emit / emit.sum(0))


def _class_sums(train: DataFrame, run_sums, width: int, size: int) -> np.ndarray:
    """Sums over all tasks of what run_sums(sequences) yields as (keys, rows of numbers); at most `size` keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, rows = run_sums(batches)
        yield pa.RecordBatch.from_arrays([pa.array(keys), *(pa.array(rows[:, j].copy()) for j in range(width))], ["key", *(f"v{j}" for j in range(width))])

    sums = train.select("classes").mapInArrow(run, "key long, " + ", ".join(f"v{j} double" for j in range(width)))
    out = np.zeros((size, width))
    for r in sums.groupBy("key").agg(*[F.sum(f"v{j}").alias(f"v{j}") for j in range(width)]).collect():  # at most `size` rows
        out[r[0]] = r[1:]
    return out


def latent_clusters(train: DataFrame, vocab: Vocabulary, states: int, seed: int = 3) -> np.ndarray:
    """A cluster for each class, from the passages of all training texts that it stands in."""
    size = len(vocab.counts)
    probe = np.vstack([np.random.default_rng(seed).standard_normal((size, DIMS)), np.zeros((1, DIMS))]).astype(np.float32)  # the last for padding

    def sums(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray]:
        out = np.zeros((size, DIMS))
        for seqs, _, _ in _sequences(batches, 0, 1 << 17):
            ids = np.concatenate([np.r_[s.astype(np.int64), np.full(-len(s) % PASSAGE, size)] for s in seqs]).reshape(-1, PASSAGE)
            live = ids < size
            many = live.sum(1)
            mean = probe.take(ids.ravel(), axis=0).reshape(-1, PASSAGE, DIMS).sum(1) / many[:, None]
            words, line = ids[live], np.repeat(np.arange(len(ids)), many)
            for j in range(DIMS):
                out[:, j] += np.bincount(words, mean[line, j], size)
        at = np.flatnonzero(out.any(1))
        return at, out[at]

    n = vocab.counts
    v = _class_sums(train, sums, DIMS, size) / np.maximum(n, 1)[:, None]
    if n.sum() == 0:
        return np.zeros(size, np.int64)
    v = (v - np.average(v, axis=0, weights=n)) * (n > 0)[:, None]
    _, axes = np.linalg.eigh((v * n[:, None]).T @ v)
    v = v @ axes[:, ::-1][:, :states]  # the main directions
    v /= np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12)
    weight = np.sqrt(n)
    centre = [v[np.argmax(weight)]]
    while len(centre) < states:
        centre.append(v[np.argmax(weight * np.min([((v - c) ** 2).sum(1) for c in centre], axis=0))])
    centre = np.array(centre)
    for _ in range(30):
        at = ((v[:, None] - centre) ** 2).sum(2).argmin(1)
        centre = np.array([np.average(v[at == j], axis=0, weights=weight[at == j]) if weight[at == j].sum() > 0 else centre[j] for j in range(states)])
    return at


def _lanes(seqs: list[np.ndarray], width: int = 2048) -> Iterator[tuple[np.ndarray, np.ndarray, list[int]]]:
    """Batches of sequences of like length as (padded steps x lanes, lengths, which), longest first."""
    order = sorted(range(len(seqs)), key=lambda i: -len(seqs[i]))
    at = 0
    while at < len(order):
        n = len(seqs[order[at]])
        take = order[at : at + max(1, min(width, (1 << 21) // max(n, 1)))]
        grid = np.zeros((n, len(take)), np.int64)
        for j, i in enumerate(take):
            grid[: len(seqs[i]), j] = seqs[i]
        yield grid, np.array([len(seqs[i]) for i in take]), take
        at += len(take)


def _alive(lengths: np.ndarray, steps: int) -> np.ndarray:
    """Lanes (longest first) that still run at each step."""
    return len(lengths) - np.searchsorted(lengths[::-1], np.arange(steps), "right")


def forward(model: Hmm, grid: np.ndarray, lengths: np.ndarray, keep: bool = False) -> tuple[np.ndarray, np.ndarray | None, np.ndarray | None, np.ndarray | None]:
    """Log10 probability of each lane by the scaled forward recursion; with keep, in single precision, the scaled
    alphas (steps x states x lanes), scales and emissions instead."""
    steps, lanes = grid.shape
    alive = _alive(lengths, steps)
    kind = np.float32 if keep else np.float64
    start, back, emit = (x.astype(kind) for x in (model.start[:, None], model.move.T, np.ascontiguousarray(model.emit.T)))
    total = np.zeros(lanes)
    if keep:
        alphas, seen = (np.empty((steps, len(start), lanes), kind) for _ in range(2))
        scales = np.ones((steps, lanes), kind)
    held = np.ones(lanes)
    a = start
    for t in range(steps):
        m = alive[t]
        e = emit.take(grid[t, :m], axis=1)
        a = (back @ a[:, :m] if t else start) * e
        s = a.sum(0)
        a /= s
        if keep:
            alphas[t, :, :m], scales[t, :m], seen[t, :, :m] = a, s, e
            continue
        held[:m] *= s
        if t % 16 == 15:  # ahead of underflow
            total += np.log10(held)
            held[:] = 1
    if keep:
        return total, alphas, scales, seen
    return total + np.log10(held), None, None, None


def expected_counts(model: Hmm, grid: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Expected starts, moves, emissions by class, and the log10 probability summed over lanes."""
    steps, lanes = grid.shape
    k = len(model.start)
    alive = _alive(lengths, steps)
    _, alphas, scales, emit = forward(model, grid, lengths, keep=True)
    moves = np.zeros((k, k))
    beta = np.ones((k, lanes), np.float32)
    move = model.move.astype(np.float32)
    for t in range(steps - 1, -1, -1):
        m = alive[t]
        if t + 1 < steps:
            n = alive[t + 1]
            ahead = emit[t + 1, :, :n]
            ahead *= beta[:, :n]
            ahead /= scales[t + 1, :n]
            moves += alphas[t, :, :n] @ ahead.T
            beta[:, :n] = move @ ahead
        alphas[t, :, :m] *= beta[:, :m]  # now the posterior of each state
    moves *= model.move
    seen = np.arange(steps)[:, None] < lengths[None, :]
    ids = grid[seen]
    return alphas[0].sum(1), moves, np.stack([np.bincount(ids, alphas[:, j][seen], len(model.emit)) for j in range(k)], 1), float(np.log10(scales[seen].astype(np.float64)).sum())


def _sequences(batches: Iterator[pa.RecordBatch], col: int, limit: int = BATCH_TOKENS) -> Iterator[tuple[list[np.ndarray], pa.RecordBatch, int]]:
    """Class sequences of a batch, some `limit` tokens at a time, with the batch slice they come from."""
    for b in batches:
        raws, lo, held, seqs = b.column(col).to_pylist(), 0, 0, []
        for hi, raw in enumerate(raws, 1):
            seqs.append(np.frombuffer(raw, "<u2"))
            held += len(seqs[-1])
            if held >= limit or hi == len(raws):
                yield seqs, b.slice(lo, hi - lo), lo
                lo, held, seqs = hi, 0, []


def baum_welch_round(train: DataFrame, model: Hmm) -> tuple[Hmm, float]:
    """One round over train(classes). Returns the new model and the log10 likelihood of the old one."""
    k, size = len(model.start), len(model.emit)

    def sums(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray]:
        start, moves, emit, ll = np.zeros(k), np.zeros((k, k)), np.zeros((size, k)), 0.0
        for seqs, _, _ in _sequences(batches, 0):
            for grid, lengths, _ in _lanes(seqs):
                got = expected_counts(model, grid, lengths)
                start += got[0]
                moves += got[1]
                emit += got[2]
                ll += got[3]
        at = np.flatnonzero(emit.any(1))
        rows = np.concatenate([emit[at], moves, start[None], np.r_[ll, np.zeros(k - 1)][None]])
        return np.concatenate([at, size + np.arange(k + 2)]), rows

    full = _class_sums(train, sums, k, size + k + 2)
    prior = model.emit * 0.5 * k  # half a token of each class in all, as the base adds
    emit = full[:size] + np.maximum(prior, 1e-9)
    moves = full[size : size + k] + 1.0
    start = full[size + k] + 1.0
    return Hmm(start / start.sum(), moves / moves.sum(1, keepdims=True), emit / emit.sum(0)), float(full[size + k + 1, 0])


def score_sequences(texts: DataFrame, model: Hmm, log_base: np.ndarray, keep: list[str]) -> DataFrame:
    """The kept columns, path_score (exact log10 probability of each class sequence), base (log_base summed) and n_frequent (tokens outside the shared class)."""
    fields = {f.name: f.dataType.simpleString() for f in texts.schema.fields}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for seqs, part, _ in _sequences(batches, 0):
            out, base = np.zeros(len(seqs)), [float(log_base[s].sum()) for s in seqs]
            for grid, lengths, which in _lanes(seqs):
                out[which] = forward(model, grid, lengths)[0]
            yield pa.RecordBatch.from_arrays([*part.columns[1:], pa.array(out), pa.array(base), pa.array([int(np.count_nonzero(s)) for s in seqs], pa.int64())], [*keep, "path_score", "base", "n_frequent"])

    return texts.select("classes", *keep).mapInArrow(run, ", ".join(f"{c} {fields[c]}" for c in keep) + ", path_score double, base double, n_frequent long")


def hmm_scores(docs: DataFrame, train: str | None = None, states: int = STATES, max_classes: int = MAX_CLASSES, rounds: int = ROUNDS) -> DataFrame:
    """doc_id, train, n_tokens, n_known, train_tokens, base_score, score, one row per input row.

    `train` is an SQL predicate on docs for the rows to learn from (all by default; null counts as false).
    Null and empty texts are one end token. A row without an id is not learned from by the query, and counts as held out. With no training row every token is unseen and both scores
    are the uniform one of the smoothed base. Other columns are ignored.
    """
    ship_package(docs.sparkSession)
    docs = docs.select("doc_id", "text", F.coalesce(F.expr(train), F.lit(False)).alias("train") if train else F.lit(True).alias("train"))
    counts = staged(count_tokens(docs.where("train")), "counts")
    vocab = vocabulary(counts, max_classes)
    texts = staged(encode(docs, vocab).sortWithinPartitions("n_tokens"), "encoded")  # texts of like length run side by side
    model = first_guess(vocab, states, latent_clusters(texts.where("train"), vocab, states) if vocab.total else None)
    for _ in range(rounds if vocab.total else 0):
        model, _ = baum_welch_round(texts.where("train"), model)
    log_base = np.log10((vocab.counts + 0.5) / vocab.mass)
    log_base[0] = 0.0

    kept = ["rid", "doc_id", "train", "n_tokens", "n_rare", "n_listed", "listed_base"]
    paths = score_sequences(texts, model, log_base, kept)
    rare = texts.select("rid", F.explode("rare").alias("r")).select("rid", "r.token", F.col("r.n").alias("m"))
    unseen = math.log10(0.5 / vocab.mass)
    rare = rare.join(counts, "token", "left").groupBy("rid").agg(
        F.sum(F.col("m") * F.coalesce(F.log10((F.col("n") + 0.5) / F.lit(vocab.mass)), F.lit(unseen))).alias("rare_base"),
        F.sum(F.when(F.col("n").isNotNull(), F.col("m")).otherwise(0)).alias("rare_known"),
    )
    out = paths.join(rare.withColumnRenamed("rid", "_r"), F.col("rid") == F.col("_r"), "left").na.fill(0, ["rare_base", "rare_known"])
    shared = F.col("listed_base") + F.col("rare_base")
    return out.select(
        "doc_id", "train", "n_tokens", (F.col("n_frequent") + F.col("n_listed") + F.col("rare_known")).cast("long").alias("n_known"), F.lit(vocab.total).cast("long").alias("train_tokens"),
        (F.col("base") + shared).alias("base_score"),
        (F.col("path_score") + shared - F.col("n_rare") * F.lit(math.log10(vocab.shared_mass / vocab.mass))).alias("score"),
    )


def op3_hmm_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text", (fold() != 1).alias("learn"))
    return hmm_scores(docs, "learn").select("doc_id", (~F.col("train")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
