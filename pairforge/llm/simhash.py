"""SimHash near-duplicates with a Gray-order hierarchical index.

Fingerprints are 64 majority bits over the hashes of word shingles. Bits are cut into blocks so that two
fingerprints within the radius agree on at least `match` of them; each distinct fingerprint is listed
under every choice of that many blocks. The list of one choice and value is sorted by Gray rank; equal
leading bits then lie together, and each run is one node of a tree whose masked pattern is stored once.
The self-join walks pairs of nodes from the top, adds up differing bits, and drops a pair of nodes with
all below it once they exceed the radius. In a long list it also drops nodes whose fingerprints are joined
already, which gives a spanning forest: fewer edges than fingerprints, and the same components as all
pairs. Lists that would be longer still are split by parts of their free bits of which one must agree,
again and again, so no task holds an unbounded list and no component loses a link.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.llm.textio import documents, fresh, sliced, utf8
from pairforge.operators.components import connected_components
from pairforge.session import drop_staged, release, ship_package, staged

SEED = 42
ALL_PAIRS_UP_TO = 16  # longer lists give a spanning forest
LEVELS = (0, 16, 32, 48, 64)
MAX_PLACES = 2048  # of the sketches that screen pairs before their shingle sets meet
BROADCAST_ROWS = 100_000  # keys of texts to be read again, some 60 bytes each; more of them meet the texts in a shuffle


def simhash64(text: bytes, k: int = 3, distinct: bool = False) -> int:
    """Majority bits over XXH64 of all k-word shingles (repeats count unless distinct) of ASCII-lower-cased text; no words: 0."""
    words = text.lower().split()
    if not words:
        return 0
    if distinct and k == 1:
        words = list(set(words))
    flat = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words])
    starts = [0, *ends[:-1].tolist()]
    stops = (ends - 1).tolist()
    n = max(1, len(words) - k + 1)
    digest = xxhash.xxh64_intdigest
    view = memoryview(flat)
    h = np.fromiter((digest(view[a:b], SEED) for a, b in zip(starts[:n], stops[min(k, len(words)) - 1 :])), np.uint64, n)
    if distinct and k > 1:
        h = np.unique(h)
        n = len(h)
    ones = np.zeros(64, np.int64)
    for i in range(0, n, 1 << 16):
        ones += np.unpackbits(h[i : i + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, k: int = 3, distinct: bool = False) -> DataFrame:
    """One row per document: doc_id, fp (the 64 bits as a signed long). Null text counts as empty."""
    ship_package(docs.sparkSession)
    src = docs.select("doc_id", "text")
    kind = src.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fp = np.array([simhash64(t, k, distinct) for t in utf8(b)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp)], ["doc_id", "fp"])

    return src.mapInArrow(run, f"doc_id {kind}, fp long")


def gray_rank(x: Column) -> Column:
    """Position of a 64-bit pattern in the reflected Gray sequence (prefix XOR of its bits)."""
    for s in (1, 2, 4, 8, 16, 32):
        x = x.bitwiseXOR(F.shiftrightunsigned(x, s))
    return x


def _gray_rank(x: np.ndarray) -> np.ndarray:
    for s in (1, 2, 4, 8, 16, 32):
        x = x ^ (x >> np.uint64(s))
    return x


def cut_bits(parts: int) -> list[tuple[int, int]]:
    """(shift, width) of consecutive blocks of 64 bits, from the top, widths as even as can be."""
    edges = [round(64 * i / parts) for i in range(parts + 1)]
    return [(64 - b, b - a) for a, b in zip(edges, edges[1:])]


class Cover:
    """Lists of fingerprints for a radius. Any two within it agree on some choice of `match` blocks.

    A list's tag holds its choice and the parts it was split by: the bits that no list of the tag has
    fixed yet are cut into radius + 1 parts, of which any two within the radius agree on one.
    """

    def __init__(self, radius: int):
        self.radius = radius
        self.match = 2 if radius <= 2 else 3
        self.blocks = cut_bits(radius + self.match)
        self.choices = list(combinations(range(len(self.blocks)), self.match))
        self._masks: dict[int, np.uint64] = {}

    def path(self, tag: int) -> list[int]:
        """Numbers of the parts that a tag was split by."""
        out, rest = [], tag & 0xFFFFFFFF
        while rest > 1:
            rest, q = divmod(rest, self.radius + 1)
            out.append(q)
        return out[::-1]

    def child(self, tag: int, part: int) -> int:
        return tag >> 32 << 32 | (tag & 0xFFFFFFFF) * (self.radius + 1) + part

    def tags(self) -> list[int]:
        return [c << 32 | 1 for c in range(len(self.choices))]

    def mask(self, tag: int) -> np.uint64:
        """The bits that a list of the tag agrees on."""
        if tag not in self._masks:
            at = tag >> 32 << 32 | 1
            m = np.uint64(sum(((1 << w) - 1) << s for s, w in (self.blocks[b] for b in self.choices[tag >> 32])))
            for q in self.path(tag):
                m |= self.parts(at, m)[q]
                at = self.child(at, q)
            self._masks[tag] = m
        return self._masks[tag]

    def parts(self, tag: int, mask: np.uint64 | None = None) -> list[np.uint64]:
        """The parts that lists of the tag can be split by; none once too few bits are left."""
        fixed = int(self.mask(tag) if mask is None else mask)
        free = [i for i in range(63, -1, -1) if not fixed >> i & 1]
        if len(free) <= self.radius:
            return []
        edges = [round(len(free) * i / (self.radius + 1)) for i in range(self.radius + 2)]
        return [np.uint64(sum(1 << i for i in free[a:b])) for a, b in zip(edges, edges[1:])]

    def first_choice(self, x: np.ndarray) -> np.ndarray:
        """The number of the first choice of agreeing blocks, for differences x."""
        eq = np.stack([x & np.uint64(((1 << w) - 1) << s) for s, w in self.blocks]) == 0
        took = eq & (np.cumsum(eq, 0) <= self.match)
        bits, back = np.unique((took * (1 << np.arange(len(self.blocks)))[:, None]).sum(0), return_inverse=True)
        by_mask = {sum(1 << b for b in blocks): c for c, blocks in enumerate(self.choices)}
        return np.array([by_mask.get(int(m), -1) for m in bits], np.int64)[back]

    def owned(self, tag: np.ndarray, x: np.ndarray) -> np.ndarray:
        """Whether lists of the tags report pairs of differences x: each pair's first choice does, and its first agreeing part of each split."""
        out = self.first_choice(x) == tag >> 32
        for t in np.unique(tag).tolist():
            mine, at = np.flatnonzero((tag == t) & out), t >> 32 << 32 | 1
            for q in self.path(t):
                for p in self.parts(at)[:q]:
                    mine = mine[(x[mine] & p) != 0]
                at = self.child(at, q)
            out[tag == t] = False
            out[mine] = True
        return out


class Tree:
    """Fingerprints sorted by group, then Gray rank, as a hierarchy of patterns.

    A node is a run of equal group and leading bits (0, 16, 32, 48 or 64 of them); its pattern is stored once.
    """

    def __init__(self, group: np.ndarray, fp: np.ndarray):
        new_group = np.r_[True, group[1:] != group[:-1]]
        self.starts, self.pats = [], []
        for bits in LEVELS:
            p = fp >> np.uint64(64 - bits) if bits else np.zeros(len(fp), np.uint64)
            first = np.flatnonzero(new_group | np.r_[True, p[1:] != p[:-1]])
            self.starts.append(first)
            self.pats.append(p[first])
        self.below = [np.searchsorted(self.starts[lv + 1], np.r_[self.starts[lv], len(fp)]) for lv in range(len(LEVELS) - 1)]

    def walk(self, radius: int, chunk: int, drop=None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs of rows i < j of one group within the radius, some at a time. Pairs of nodes go, with all below,
        once their patterns differ in more bits, or if drop(level, a, b) says so."""
        roots = np.arange(len(self.starts[0]))
        last, todo = len(LEVELS) - 1, [(0, roots, roots)]
        while todo:
            lv, a, b = todo.pop()
            if drop is not None and len(a):
                keep = ~drop(lv, a, b)
                a, b = a[keep], b[keep]
            if lv == last:
                keep = a < b
                if keep.any():
                    yield self.starts[last][a[keep]], self.starts[last][b[keep]]
                continue
            na, nb = self.below[lv][a + 1] - self.below[lv][a], self.below[lv][b + 1] - self.below[lv][b]
            size = na * nb
            if len(a) > 1 and size.sum() > chunk:
                h = len(a) // 2
                todo += [(lv, a[h:], b[h:]), (lv, a[:h], b[:h])]
                continue
            at = np.repeat(np.arange(len(a)), size)
            k = np.arange(len(at)) - np.repeat(np.cumsum(size) - size, size)
            ca, cb = self.below[lv][a][at] + k // nb[at], self.below[lv][b][at] + k % nb[at]
            keep = (ca <= cb) & (np.bitwise_count(self.pats[lv + 1][ca] ^ self.pats[lv + 1][cb]) <= radius)
            if keep.any():
                todo.append((lv + 1, ca[keep], cb[keep]))


def tree_pairs(group: np.ndarray, fp: np.ndarray, radius: int, chunk: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs i < j of equal group within the radius. Rows must lie sorted by group, then by Gray rank."""
    found = list(Tree(group, fp).walk(radius, chunk)) if len(group) > 1 else []
    a, b = zip(*found) if found else ((), ())
    return np.concatenate([np.empty(0, np.int64), *a]), np.concatenate([np.empty(0, np.int64), *b])


def _unite(root: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Labels after joining a[i] with b[i], and those of the pairs that joined two components."""
    used_a, used_b = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    while True:
        apart = root[a] != root[b]
        if not apart.any():
            return root, np.concatenate(used_a), np.concatenate(used_b)
        a, b = a[apart], b[apart]
        high, first = np.unique(np.maximum(root[a], root[b]), return_index=True)
        up = np.arange(len(root))
        up[high] = np.minimum(root[a], root[b])[first]
        used_a.append(a[first])
        used_b.append(b[first])
        while (up[up] != up).any():
            up = up[up]
        root = up[root]


def forest(fp: np.ndarray, radius: int, chunk: int = 1 << 16) -> tuple[np.ndarray, np.ndarray]:
    """Edges (by index) of a spanning forest of the graph of fingerprints within the radius, sorted by Gray rank.

    Neighbours on the Gray curve are joined first. The walk over the tree then also drops pairs of nodes
    all of whose fingerprints are joined already, so a dense list costs little more than its length.
    """
    root = np.arange(len(fp))
    out_a, out_b = [], []

    def join(a: np.ndarray, b: np.ndarray) -> None:
        nonlocal root
        root, x, y = _unite(root, a, b)
        out_a.append(x)
        out_b.append(y)

    for step in (1, 2, 3, 4):
        at = np.flatnonzero(np.bitwise_count(fp[step:] ^ fp[: len(fp) - step]) <= radius) if len(fp) > step else np.empty(0, np.int64)
        join(at, at + step)
    tree = Tree(np.zeros(len(fp), np.int64), fp)
    spans: list = []

    def measure() -> None:
        spans[:] = [(np.minimum.reduceat(root, s), np.maximum.reduceat(root, s)) for s in tree.starts]

    def drop(lv: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        low, high = spans[lv]
        return (low[a] == high[a]) & (low[b] == high[b]) & (low[a] == low[b])

    measure()
    for a, b in tree.walk(radius, chunk, drop):
        join(a, b)
        measure()
    return np.concatenate(out_a), np.concatenate(out_b)


def _search(cover: Cover, all_pairs: bool):
    """Sorted (tag, v, fp) -> edges (a, b)."""

    def solve(tag, v, fp):
        start = np.flatnonzero(np.r_[True, (tag[1:] != tag[:-1]) | (v[1:] != v[:-1])])
        size = np.diff(np.r_[start, len(tag)])
        group = np.repeat(np.arange(len(start)), size)
        few = np.ones(len(start), bool) if all_pairs else size <= ALL_PAIRS_UP_TO
        at = np.flatnonzero((few & (size > 1))[group])
        i, j = tree_pairs(group[at], fp[at], cover.radius)
        i, j = at[i], at[j]
        keep = cover.owned(tag[i], fp[i] ^ fp[j]) if len(i) else np.empty(0, bool)
        a, b = [fp[i[keep]]], [fp[j[keep]]]
        for g in np.flatnonzero(~few):
            part = fp[start[g] : start[g] + size[g]]
            x, y = forest(part, cover.radius)
            a.append(part[x])
            b.append(part[y])
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(a).view(np.int64)), pa.array(np.concatenate(b).view(np.int64))], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        rows = 0
        for b in batches:
            if not b.num_rows:
                continue
            held.append([b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2).to_numpy().view(np.uint64)])
            rows += b.num_rows
            if rows < 1 << 17:
                continue
            cols = [np.concatenate(c) for c in zip(*held)]
            last = (cols[0] == cols[0][-1]) & (cols[1] == cols[1][-1])
            cut = int(np.argmax(last))  # the last list may go on in the next batch
            if cut:
                yield solve(*[c[:cut] for c in cols])
            held = [[c[cut:] for c in cols]]
            rows = len(cols[0]) - cut
        if held:
            yield solve(*[np.concatenate(c) for c in zip(*held)])

    return run


def _listing(cover: Cover):
    """fp -> tag, v, fp, g: the lists of each fingerprint, and its Gray rank."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tags = cover.tags()
        masks = np.array([cover.mask(t) for t in tags])
        for b in batches:
            fp = b.column(0).to_numpy().view(np.uint64)
            for lo in range(0, len(fp), 2048):
                x = fp[lo : lo + 2048]
                cols = [np.repeat(tags, len(x)), (x[None, :] & masks[:, None]).ravel().view(np.int64), np.tile(x, len(tags)).view(np.int64), np.tile(_gray_rank(x), len(tags)).view(np.int64)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["tag", "v", "fp", "g"])

    return run


def _splitting(cover: Cover):
    """tag, v, fp, g, hot -> the same; rows of hot lists move to the lists of each part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 4096):
                c = [b.column(i).slice(lo, 4096).to_numpy(zero_copy_only=False) for i in range(5)]
                hot = c[4].astype(bool)
                out = [[x[~hot]] for x in c[:4]]
                for t in np.unique(c[0][hot]).tolist():
                    mine = [x[hot & (c[0] == t)] for x in c[:4]]
                    for q, m in enumerate(cover.parts(t)):
                        out[0].append(np.full(len(mine[0]), cover.child(t, q)))
                        out[1].append((mine[2].view(np.uint64) & (m | cover.mask(t))).view(np.int64))
                        out[2].append(mine[2])
                        out[3].append(mine[3])
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in out], ["tag", "v", "fp", "g"])

    return run


def near_links(fps: DataFrame, radius: int = 2, group_limit: int = 20_000, all_pairs: bool = False) -> DataFrame:
    """fps(fp), distinct -> (a, b): links between different fingerprints within the radius.

    With all_pairs every such pair comes exactly once; without it, pairs enough for the same components.
    Lists likely longer than group_limit are split by parts of their free bits, again and again: each split
    fixes at least one free bit in radius + 1, so few splits bound every list. Which lists are long is judged from one
    fingerprint in 64; only the layout depends on it.
    """
    cover = Cover(radius)
    lists = "tag long, v long, fp long, g long"
    share = 64 if group_limit >= 640 else 1
    sample = fps.select("fp").where(F.pmod(F.xxhash64("fp"), F.lit(share)) == 0).mapInArrow(_listing(cover), lists)
    live = fps.select("fp").mapInArrow(_listing(cover), lists)
    while True:
        hot = sample.groupBy("tag", "v").agg(F.count("*").alias("n")).where(F.col("n") * share > group_limit)
        hot = staged(hot.select("tag", "v", F.lit(True).alias("hot")), "hot")
        tags = [r["tag"] for r in hot.select("tag").distinct().collect()]  # at most as many as there are ways to split
        if not any(cover.parts(t) for t in tags):
            break
        hot = hot.where(F.col("tag").isin([t for t in tags if cover.parts(t)]))
        sample, live = (x.join(hot, ["tag", "v"], "left").select("tag", "v", "fp", "g", F.coalesce("hot", F.lit(False)).alias("hot")).mapInArrow(_splitting(cover), lists) for x in (sample, live))
    dealt = live.repartition("tag", "v").sortWithinPartitions("tag", "v", "g")
    return dealt.select("tag", "v", "fp").mapInArrow(_search(cover, all_pairs), "a long, b long")


def simhash_components(docs: DataFrame, k: int = 3, radius: int = 2, group_limit: int = 20_000) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (least doc_id reachable), one row per input row.

    Null and empty texts have fingerprint zero and link like any other. Rows that repeat a doc_id
    stay and share whatever components they touch by fingerprint. A null doc_id never becomes a
    component_id unless its component has no other. Other columns are ignored.
    """
    prints = staged(fingerprints(docs, k), "simhash")
    reps = staged(prints.groupBy("fp").agg(F.min("doc_id").alias("rep")), "reps")
    links = near_links(reps.select("fp"), radius, group_limit)
    comp = connected_components(links)
    rooted = reps.join(comp.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = rooted.groupBy("root").agg(F.min("rep").alias("component_id"))
    label = rooted.join(least, "root").select("fp", "component_id")
    return prints.join(label, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def _shingles(words: list[bytes], k: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of k-word shingles (of the whole sequence if there are fewer words)."""
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))
    n = max(1, len(words) - k + 1)
    x = np.zeros(n, np.uint64)
    for j in range(min(k, len(words))):
        x = x * np.uint64(0x9E3779B97F4A7C15) + h[j : j + n]
    for s, m in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(s))) * np.uint64(m)
    return np.unique(x ^ (x >> np.uint64(31)))


def _prefix(s: np.ndarray, often: np.ndarray, least: float) -> np.ndarray:
    """The first shingles of a set in one order of all shingles (often-seen ones last, else by hash).

    Sets of Jaccard similarity `least` or more have a common one among these.
    """
    if len(often) and len(s):
        late = often[np.minimum(np.searchsorted(often, s), len(often) - 1)] == s
        s = np.concatenate([s[~late], s[late]])
    return s[: len(s) - math.ceil(least * len(s) - 1e-9) + 1]


def _majority(h: np.ndarray) -> int:
    """Majority bits over 64-bit hashes; none: 0."""
    ones = np.zeros(64, np.int64)
    for i in range(0, len(h), 1 << 16):
        ones += np.unpackbits(h[i : i + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view(np.int64)[0])


def _sketch(s: np.ndarray) -> bytes:
    """How many shingles of a set fall on each of some places (255: or more); twice to four times as many places as an eighth of the set."""
    places = min(MAX_PLACES, max(256, 1 << (len(s) // 8).bit_length()))
    return np.minimum(np.bincount((s & np.uint64(places - 1)).astype(np.int64), minlength=places), 255).astype(np.uint8).tobytes()


def _apart(x: bytes, y: bytes) -> int:
    """A lower bound on the shingles that only one of two sketched sets has."""
    a, b = np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)
    if a.max() == 255 or b.max() == 255:
        return 0
    places = min(len(a), len(b))
    return int(np.abs(a.reshape(-1, places).sum(0, dtype=np.int64) - b.reshape(-1, places).sum(0, dtype=np.int64)).sum())


def _list_shingles(k: int):
    """node, text -> node, s (shingles)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, 64):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([_shingles(t.lower().split(), k).tobytes() for t in utf8(b)], pa.binary())], ["node", "s"])

    return run


def _may_be_similar(least: float):
    """Drops pairs whose sketches are farther apart than sets of the similarity can be."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            _, _, n, x, m, y = (c.to_pylist() for c in b.columns)
            keep = pa.array([_apart(p, q) <= (1 - least) / (1 + least) * (i + j) + 1e-6 for i, p, j, q in zip(n, x, m, y)], pa.bool_())
            yield pa.RecordBatch.from_arrays([b.column(0).filter(keep), b.column(1).filter(keep)], ["a", "b"])

    return run


def _often_seen(keyed: DataFrame, k: int, share: int = 64, at_least: int = 4, most: int = 100_000) -> np.ndarray:
    """Shingles of many texts, judged from one text in `share`, sorted. Only the layout of lists depends on them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            for t in utf8(b):
                yield pa.RecordBatch.from_arrays([pa.array(_shingles(t.lower().split(), k).view(np.int64))], ["g"])

    seen = keyed.where(F.pmod("k", F.lit(share)) == 0).dropDuplicates(["k"]).select("text").mapInArrow(run, "g long").groupBy("g").count()
    rows = seen.where(F.col("count") >= at_least).orderBy(F.desc("count"), "g").limit(most).collect()
    return np.sort(np.array([r["g"] for r in rows], np.int64).view(np.uint64))


def _text_prints(keyed: DataFrame, k: int, often: np.ndarray, least: float) -> DataFrame:
    """doc_id, k, node (128 bits of the words), fp (SimHash of the distinct shingles), n (their number), q (their sketch), p (prefix), one row per row."""
    kind = keyed.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            node, fp, n, q, p = [], [], [], [], []
            for t in utf8(b):
                words = t.lower().split()
                flat, s = b" ".join(words), _shingles(words, k)
                node.append(xxhash.xxh3_128_digest(flat))
                fp.append(_majority(s))
                n.append(len(s))
                q.append(_sketch(s))
                p.append(_prefix(s, often, least).view(np.int64))
            ends = np.cumsum([0, *map(len, p)]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(p) if p else np.empty(0, np.int64)))
            cols = [b.column(0), b.column(1), pa.array(node, pa.binary()), pa.array(fp, pa.int64()), pa.array(n, pa.int32()), pa.array(q, pa.binary()), lists]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "k", "node", "fp", "n", "q", "p"])

    return keyed.mapInArrow(run, f"doc_id {kind}, k long, node binary, fp long, n int, q binary, p array<long>")


def _check_similarity(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, 64):
            keep = []
            for x, y in zip(b.column(2).to_pylist(), b.column(3).to_pylist()):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(both >= least * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([b.column(i).filter(pa.array(keep, pa.bool_())) for i in (0, 1)], ["a", "b"])

    return run


def _list_pairs(lists: DataFrame, least: float, apart: str = "node") -> DataFrame:
    """(a, b): distinct pairs of a list whose sizes and places in it allow the similarity, and that differ in `apart`."""
    x, y = (lists.select("g", *[F.col(c).alias(f"{v}_{c}") for c in dict.fromkeys(("node", "n", "i", apart))]) for v in "xy")
    both = x.join(y, "g").where((F.col("x_node") < F.col("y_node")) & (F.col(f"x_{apart}") != F.col(f"y_{apart}")))
    both = both.where(F.least("x_n", "y_n") >= least * F.greatest("x_n", "y_n") - 1e-6)
    both = both.where(F.least(F.expr("x_n - x_i"), F.expr("y_n - y_i")) >= least / (1 + least) * F.expr("x_n + y_n") - 1e-6)
    return both.select(F.col("x_node").alias("a"), F.col("y_node").alias("b")).distinct()


def _text_key() -> Column:
    """Tells rows of one id, or of none, apart."""
    return F.xxhash64(F.coalesce("text", F.lit("")))


def _alike(pairs: DataFrame, nodes: DataFrame, keyed: DataFrame, shingle: int, similarity: float) -> DataFrame:
    """The pairs (a, b) of texts that reach the similarity, checked on whole texts, written."""
    for v in "ab":
        pairs = pairs.join(nodes.select(F.col("node").alias(v), F.col("n").alias(f"{v}_n"), F.col("q").alias(f"{v}_q")), v)
    sized = pairs.where(F.least("a_n", "b_n") >= similarity * F.greatest("a_n", "b_n") - 1e-6)
    close = staged(sized.select("a", "b", "a_n", "a_q", "b_n", "b_q").mapInArrow(_may_be_similar(similarity), "a binary, b binary"), "close")
    used = close.select(F.col("a").alias("node")).union(close.select("b")).distinct()
    rows = staged(nodes.join(used, "node", "left_semi").select("node", F.col("r.doc_id").alias("_d"), F.col("r.k").alias("_k")), "used")
    rows_hint = F.broadcast(rows) if rows.count() <= BROADCAST_ROWS else rows.hint("shuffle_hash")
    text = keyed.join(rows_hint, (F.col("k") == F.col("_k")) & F.col("doc_id").eqNullSafe(F.col("_d"))).select("node", "text")
    sets = staged(text.mapInArrow(_list_shingles(shingle), "node binary, s binary").dropDuplicates(["node"]), "shingles")
    both = close.join(sets.withColumnsRenamed({"node": "a", "s": "a_s"}), "a").join(sets.withColumnsRenamed({"node": "b", "s": "b_s"}), "b")
    edges = staged(both.select("a", "b", "a_s", "b_s").mapInArrow(_check_similarity(similarity), "a binary, b binary"), "edges")
    for t in (close, rows, sets):
        drop_staged(t)
    release(keyed.sparkSession)
    return edges


def near_copies(docs: DataFrame, shingle: int = 5, similarity: float = 0.8, radius: int = 3) -> DataFrame:
    """doc_id, k (64 bits of the text), component_id: documents linked by near copies, one row per input row.

    Two texts are near copies if their sets of word shingles have a Jaccard similarity of at least
    `similarity`; components are those of all such pairs. Most are found by SimHash: texts whose fingerprints
    over these shingles lie within `radius`, by the Gray-order index. Fingerprints alone miss copies that
    differ by a block, so each text is also listed under a prefix of its set, of which similar sets share
    one: no pair is missed. Short lists meet in all pairs, longer ones first at the member that most long lists
    share; then their pairs that checked links have not joined yet. Links count only once checked on whole
    texts. Texts of the same words in the same order are always linked.
    """
    ship_package(docs.sparkSession)
    keyed = docs.select("doc_id", _text_key().alias("k"), "text")
    prints = staged(_text_prints(keyed, shingle, _often_seen(keyed, shingle), similarity), "prints")
    nodes = staged(prints.groupBy("node").agg(F.min(F.struct("doc_id", "k")).alias("r"), F.min("doc_id").alias("least"), F.max("fp").alias("fp"), F.max("n").alias("n"), F.max("q").alias("q")), "nodes")

    heads = staged(nodes.groupBy("fp").agg(F.min("node").alias("head")), "heads")
    links = near_links(heads.select("fp"), radius)
    by_print = nodes.join(heads, "fp").where("node <> head").select(F.col("head").alias("a"), F.col("node").alias("b"))
    for v in "ab":
        links = links.join(heads.select(F.col("fp").alias(v), F.col("head").alias(f"{v}_node")), v)
    by_print = by_print.unionByName(links.select(F.least("a_node", "b_node").alias("a"), F.greatest("a_node", "b_node").alias("b")))

    tag = F.xxhash64("node")  # tells whether a shingle has two texts; the rows themselves carry the node
    rows = prints.select("node", "n", F.posexplode("p").alias("i", "g"))
    shared = staged(rows.select("g", tag.alias("t")).groupBy("g").agg(F.min("t").alias("lo"), F.max("t").alias("hi")).where("lo <> hi").select("g"), "shared")
    rows = staged(rows.join(shared, "g", "left_semi").groupBy("g", "node").agg(F.min("n").alias("n"), F.min("i").alias("i")), "rows")
    release(docs.sparkSession)
    lists = staged(rows.join(staged(rows.groupBy("g").agg(F.count("*").alias("c")), "sizes"), "g"), "lists")
    drop_staged(rows)
    few, many = lists.where(F.col("c") <= ALL_PAIRS_UP_TO), lists.where(F.col("c") > ALL_PAIRS_UP_TO)
    lead = many.join(staged(many.groupBy("node").agg(F.sum("c").alias("w")), "weights"), "node").groupBy("g").agg(F.max(F.struct("w", "node", "n")).alias("m"))
    star = many.join(staged(lead, "lead"), "g").where("node <> m.node").where(F.least("n", "m.n") >= similarity * F.greatest("n", "m.n") - 1e-6)
    star = star.select(F.least("node", "m.node").alias("a"), F.greatest("node", "m.node").alias("b"))
    pairs = staged(_list_pairs(few, similarity).unionByName(star).unionByName(by_print).distinct(), "pairs")

    edges = _alike(pairs, nodes, keyed, shingle, similarity)
    drop_staged(pairs)
    comp = connected_components(edges)
    rest = many.join(comp, "node", "left").withColumn("root", F.coalesce("root", "node"))
    apart = rest.groupBy("g").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("g")
    rest = staged(rest.join(apart, "g", "left_semi"), "rest")
    drop_staged(lists)
    if rest.take(1):
        pairs = staged(_list_pairs(rest, similarity, "root"), "pairs")
        more = _alike(pairs, nodes, keyed, shingle, similarity)
        drop_staged(pairs)
        if more.take(1):
            comp = connected_components(edges.unionByName(more))
    rooted = nodes.select("node", "least").join(comp, "node", "left").withColumn("root", F.coalesce("root", "node"))
    label = rooted.select("node", "root").join(staged(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "roots"), "root")
    return prints.select("doc_id", "k", "node").join(label, "node").select("doc_id", "k", "component_id")


def keep_one_per_component(docs: DataFrame, components: DataFrame | None = None) -> DataFrame:
    """The documents whose id is the least of their component (near_copies by default), whole; of rows that repeat that id the one of least text hash stays.

    Rows without an id stay unless their component has one; of those with the same text one stays.
    """
    comp = near_copies(docs) if components is None else components
    by_text = "k" in comp.columns
    keep, key = fresh(docs, "keep"), fresh(docs, "key")
    kept = comp.where("doc_id = component_id or component_id is null").select(F.col("doc_id").alias(keep), *[F.col("k").alias(key)] * by_text)
    on = F.col("doc_id").eqNullSafe(F.col(keep))
    out = docs.join(staged(kept.distinct(), "keep").hint("shuffle_hash"), on & (_text_key() == F.col(key)) if by_text else on, "left_semi")
    twice = docs.groupBy("doc_id").count().where("count > 1")
    if not twice.take(1):
        return out
    out = out.withColumn(key, _text_key())
    first = staged(out.where("doc_id is not null").groupBy("doc_id").agg(F.min(key).alias(key)).select(F.col("doc_id").alias(keep), F.col(key).alias(keep + "_")), "first")
    out = out.join(first, (F.col("doc_id") == F.col(keep)) & (F.col(key) > F.col(keep + "_")), "left_anti")
    return out.dropDuplicates(["doc_id", key]).drop(key)


def op10_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_components(documents(spark, sf_dir))
