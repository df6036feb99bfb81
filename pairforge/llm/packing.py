"""Packing along a space-filling curve.

Each document's token bag is projected by fixed random signs to four dimensions and quantised;
the Hilbert index of the cell is its sort key, so documents that share words come close together.
Documents are range-sorted by (key, id) and laid end to end; a document's place in that line is a
prefix sum, local sums within each range plus one total per range. Sequences are the line cut every
`size` tokens, so only the very last one is padded. Documents are cut where a sequence ends.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import lru_cache
from unicodedata import is_normalized

import numpy as np
import pyarrow as pa
from pairforge import _tokenizer_assets
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from pairforge.llm.textio import documents
from pairforge.session import ship_package, staged

DIMS, BITS = 4, 8
SIZE = 2048
END_ID = 1
TOKENIZER_FILE = "word_bpe_49k.json"
CACHE_WORDS = 500_000
_PLAIN_END = "\u0250"  # letters below lower-case alike everywhere


def _byte_symbols() -> dict[int, str]:
    """The printable symbol that byte-level tokenizers write for each byte: itself where printable, else the next free code."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(rest)}


_BYTE_SYMBOLS = _byte_symbols()
_ODD = tuple("\x1c\x1d\x1e\x1fΣİ")


class _WordIndex(dict):
    """Word -> row; a word not seen yet gets the next row and is noted as new."""

    def __init__(self):
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, word: str) -> int:
        self[word] = row = len(self)
        self.new.append(word)
        return row


class WordCachedEncoder:
    """Token ids of whole texts, each distinct whitespace-delimited word encoded once.

    Right for tokenizers that lower-case and whose pre-tokenizer keeps white space, runs of letters
    and runs of punctuation apart. So a word of letters with one comma or full stop is its letters'
    ids and the mark's. Texts with the four control characters that Python alone counts as white
    space, or with two letters whose lower case is not one fixed letter, take the tokenizer's own path.
    The cache starts afresh when it holds `cap` words.
    """

    def __init__(self, path: str, cap: int = CACHE_WORDS):
        self.tok = Tokenizer.from_file(path)
        self.cap = cap
        self._reset()

    def _reset(self) -> None:
        self.at = _WordIndex()
        self.flat = np.empty(1 << 16, np.uint16)
        self.used = 0
        self.first = np.zeros(1 << 12, np.int64)
        self.size = np.zeros(1 << 12, np.int64)

    def _store(self, rows: np.ndarray, sizes: np.ndarray, ids: np.ndarray) -> None:
        if self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat[: self.used], np.empty(max(len(ids), self.used), np.uint16)])
        self.flat[self.used : self.used + len(ids)] = ids
        self.first[rows] = self.used + np.cumsum(sizes) - sizes
        self.size[rows] = sizes
        self.used += len(ids)

    def _take(self, rows: np.ndarray) -> np.ndarray:
        n = self.size[rows]
        at = np.repeat(self.first[rows] - (np.cumsum(n) - n), n)
        at += np.arange(len(at))
        return self.flat[at]

    def _letters(self, words: list[str]) -> None:
        """Words of letters alone: one pre-token each, so the model sees them directly, as byte symbols."""
        tokenize, ids, sizes = self.tok.model.tokenize, [], []
        for w in words:
            got = [t.id for t in tokenize(w if w.isascii() else "".join(map(_BYTE_SYMBOLS.__getitem__, w.encode())))]
            ids += got
            sizes.append(len(got))
        self._store(np.fromiter(map(self.at.__getitem__, words), np.int64, len(words)), np.array(sizes, np.int64), np.array(ids, np.uint16))

    def _learn(self) -> None:
        new, self.at.new = self.at.new, []
        letters, whole, base = [], [], []
        for w in new:
            if w.isalpha() and (w.isascii() or max(w) < _PLAIN_END and is_normalized("NFC", w)):
                letters.append(w)
            elif w[-1] in ",." and w[:-1].isalpha():
                base.append(w)
            else:
                whole.append(w)
        stems = [self.at[w[:-1]] for w in base]
        mark = [self.at[w[-1]] for w in base]
        for w in self.at.new:
            (letters if w.isalpha() and (w.isascii() or max(w) < _PLAIN_END and is_normalized("NFC", w)) else whole).append(w)
        self.at.new = []
        if len(self.at) > len(self.first):
            grow = max(len(self.at), 2 * len(self.first)) - len(self.first)
            self.first, self.size = (np.concatenate([x, np.zeros(grow, np.int64)]) for x in (self.first, self.size))
        if letters:
            self._letters(letters)
        if whole:
            e = self.tok.encode(" ".join(whole), add_special_tokens=False)
            lens = np.fromiter(map(len, whole), np.int64, len(whole))
            starts = np.cumsum(lens + 1) - lens - 1
            at = np.array(e.offsets, np.int64).reshape(-1, 2)[:, 0]
            sizes = np.bincount(np.searchsorted(starts, at, "right") - 1, minlength=len(whole))
            self._store(np.fromiter(map(self.at.__getitem__, whole), np.int64, len(whole)), sizes, np.array(e.ids, np.uint16))
        if base:
            parts = np.stack([np.array(stems), np.array(mark)], 1)
            self._store(np.fromiter(map(self.at.__getitem__, base), np.int64, len(base)), self.size[parts].sum(1), self._take(parts.ravel()))

    def encode_many(self, texts: list[str | None]) -> list[np.ndarray]:
        if len(self.at) > self.cap:
            self._reset()
        words: list[str] = []
        ends, odd = [], {}
        for i, t in enumerate(texts):
            if t:
                if any(c in t for c in _ODD):
                    odd[i] = np.array(self.tok.encode(t, add_special_tokens=False).ids, np.uint16)
                else:
                    words += t.lower().split()
            ends.append(len(words))
        rows = np.fromiter(map(self.at.__getitem__, words), np.int64, len(words))
        if self.at.new:
            self._learn()
        ids = self._take(rows)
        tokens = np.r_[0, np.cumsum(self.size[rows])][np.r_[0, ends]]
        return [odd.get(i, ids[tokens[i] : tokens[i + 1]]) for i in range(len(texts))]


@lru_cache(1)
def _encoder(path: str) -> WordCachedEncoder:
    """One per Python worker, so that its tasks share the cache."""
    return WordCachedEncoder(path)


def projection(vocab: int, dims: int = DIMS, seed: int = 20) -> np.ndarray:
    """Fixed random signs per token id."""
    return (np.random.default_rng(seed).integers(0, 2, (vocab, dims)) * 2 - 1).astype(np.float32)


def hilbert_index(cells: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Hilbert curve positions of integer points, one row each, by the transpose form of the curve."""
    x = [c.astype(np.int64) for c in cells.T]
    n = len(x)
    q = 1 << (bits - 1)
    while q > 1:
        p = q - 1
        for i in range(n):
            hit = (x[i] & q) != 0
            t = np.where(hit, 0, (x[0] ^ x[i]) & p)
            x[0] = np.where(hit, x[0] ^ p, x[0] ^ t)
            if i:
                x[i] = x[i] ^ t
        q >>= 1
    for i in range(1, n):
        x[i] = x[i] ^ x[i - 1]
    t = np.zeros_like(x[0])
    q = 1 << (bits - 1)
    while q > 1:
        t = np.where((x[n - 1] & q) != 0, t ^ (q - 1), t)
        q >>= 1
    out = np.zeros_like(x[0])
    x = [v ^ t for v in x]
    for b in range(bits - 1, -1, -1):
        for v in x:
            out = (out << 1) | ((v >> b) & 1)
    return out


def tokenize(docs: DataFrame, tokenizer: str | None = None, end_id: int = END_ID) -> DataFrame:
    """rid, doc_id, n, key, ids (little-endian unsigned 16-bit, the end id last). Null text: the end id alone."""
    ship_package(docs.sparkSession)
    src = docs.select("doc_id", "text")
    kind = src.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = _encoder(tokenizer or _tokenizer_assets.path(TOKENIZER_FILE))
        if enc.tok.get_vocab_size() > 1 << 16:
            raise ValueError("ids are stored as 16 bits")
        signs = projection(enc.tok.get_vocab_size())
        at = TaskContext.get().partitionId() << 40
        for b in batches:
            texts = b.column(1)
            for lo in range(0, b.num_rows, 256):
                ids, means = [], []
                for e in enc.encode_many(texts.slice(lo, 256).to_pylist()):
                    if len(e):
                        u, c = np.unique(e, return_counts=True)
                        means.append(c @ signs[u] / np.sqrt((c.astype(np.float64) ** 2).sum()))
                    else:
                        means.append(np.zeros(DIMS))
                    ids.append(np.append(e, np.uint16(end_id)))
                cell = np.minimum((1 << BITS) - 1, (1 << BITS) / (1 + np.exp(-1.702 * np.array(means)))).astype(np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.arange(at, at + len(ids))), b.column(0).slice(lo, 256), pa.array([len(e) for e in ids], pa.int64()), pa.array(hilbert_index(cell)), pa.array([e.astype("<u2").tobytes() for e in ids], pa.binary())],
                    ["rid", "doc_id", "n", "key", "ids"],
                )
                at += len(ids)

    return src.mapInArrow(run, f"rid long, doc_id {kind}, n long, key long, ids binary")


def _running(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    part, total = TaskContext.get().partitionId(), 0
    for b in batches:
        n = b.column(1).to_numpy()
        c = np.cumsum(n)
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.full(len(n), part, np.int32)), pa.array(total + c - n), b.column(1)], ["rid", "part", "at", "n"])
        total += int(c[-1]) if len(c) else 0


def line_up(tokens: DataFrame) -> DataFrame:
    """rid -> start: places along the curve, gapless from 0 over the whole table."""
    order = ["key", "doc_id", "rid"]
    ranged = tokens.select(*order, "n").repartitionByRange(*order).sortWithinPartitions(*order)
    local = staged(ranged.select("rid", "n").mapInArrow(_running, "rid long, part int, at long, n long"), "line")
    sums = {r["part"]: r["s"] for r in local.groupBy("part").agg(F.sum("n").alias("s")).collect()}  # one row a range
    base, rows = 0, []
    for p in sorted(sums):
        rows.append((p, base))
        base += sums[p]
    offsets = tokens.sparkSession.createDataFrame(rows, "part int, base long")
    return local.join(F.broadcast(offsets), "part").select("rid", (F.col("at") + F.col("base")).alias("place"))


def pack_documents(docs: DataFrame, size: int = SIZE, tokenizer: str | None = None, with_ids: bool = True) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, token_ids.

    token_ids holds the piece's ids (left out without with_ids). Every row of docs is packed, rows
    that repeat an id included; a null or empty text is its end id alone; an empty table gives no
    piece. Sequence ids count from 0 along the curve; every sequence but the last is full.
    """
    tokens = staged(tokenize(docs, tokenizer), "tokens")
    places = line_up(tokens)
    kind = tokens.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"] + ["token_ids"] * with_ids

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows: list[tuple] = []
            docs_at: list[int] = []
            for i, (place, n, raw) in enumerate(zip(b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist())):
                ids = np.frombuffer(raw, "<u2").astype("<u4")
                lo = 0
                while lo < n:
                    seq, off = divmod(place + lo, size)
                    hi = min(n, lo + size - off)
                    piece = ids[lo:hi].tobytes()
                    rows.append((lo, hi - lo, zlib.crc32(piece), n, seq, off, piece))
                    docs_at.append(i)
                    lo = hi
            cols = list(zip(*rows)) if rows else [()] * 7
            arrays = [b.column(0).take(pa.array(docs_at, pa.int64())), *(pa.array(c, pa.int64()) for c in cols[:6])]
            yield pa.RecordBatch.from_arrays(arrays + [pa.array(cols[6], pa.binary())] * with_ids, names)

    out = tokens.select("rid", "doc_id", "n", "ids").join(places.hint("shuffle_hash"), "rid").select("doc_id", "place", "n", "ids")
    schema = f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + ", token_ids binary" * with_ids
    return out.mapInArrow(cut, schema)


def op4_curve_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(documents(spark, sf_dir), with_ids=False)
