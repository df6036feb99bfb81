"""Media columns with content-defined chunk storage.

A text becomes the samples of an 8-bit mono sound file. Its payload is cut where a rolling gear hash
of the last bytes hits a mask, so equal runs of bytes give equal chunks wherever they stand. Chunk
digests meet in Spark joins: a digest that occurs twice or more has one owner and one row in the chunk
table; chunks that occur once stay with their document's row, in order. Reading back joins the ordered
chunk list of each document with the chunk table, once per distinct list, and checks the digests.

Bytes move only where a chunk is shared. The flags that tell a writer which chunks are shared are
broadcast while they are small (their size is checked), and joined by id beyond that.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.llm.textio import documents, sliced, utf8
from pairforge.session import ship_package, staged

UNIT = 192
RATE = 8000
MIN_CHUNK, MAX_CHUNK, MASK_BITS = 256, 16384, 10
BROADCAST_ROWS = 200_000
_GEAR = np.random.default_rng(64).integers(0, 1 << 32, 256, dtype=np.uint32)


def payload_of(text: bytes) -> bytes:
    """Padded with blanks to a positive multiple of UNIT."""
    n = max(UNIT, -(-len(text) // UNIT) * UNIT)
    return text + b" " * (n - len(text))


def header(n: int) -> bytes:
    """RIFF/WAVE header of n unsigned 8-bit mono samples (n is even, so no pad byte)."""
    return b"RIFF" + struct.pack("<I", 36 + n) + b"WAVEfmt " + struct.pack("<IHHIIHH", 16, 1, 1, RATE, RATE, 1, 8) + b"data" + struct.pack("<I", n)


def samples_of(media: bytes) -> bytes:
    """The samples of a file made by header(); raises on any other."""
    n = struct.unpack("<I", media[40:44])[0]
    if media[:44] != header(n) or len(media) != 44 + n:
        raise ValueError("not a file of this kind")
    return media[44:]


def gear_cuts(data: bytes) -> list[int]:
    """Ends of the chunks of data, the last being its length.

    The hash at a place covers the 32 bytes up to it. A cut falls where its leading MASK_BITS are zero,
    at least MIN_CHUNK and at most MAX_CHUNK bytes after the last one.
    """
    n = len(data)
    if n <= MIN_CHUNK:
        return [n]
    h = _GEAR[np.frombuffer(data, np.uint8)]
    for s in (1, 2, 4, 8, 16):
        g = h.copy()
        g[s:] += h[:-s] << np.uint32(s)
        h = g
    at = (np.flatnonzero(h < np.uint32(1 << (32 - MASK_BITS))) + 1).tolist()
    cuts, last = [], 0
    for c in [*at, n]:
        while c - last > MAX_CHUNK:
            last += MAX_CHUNK
            cuts.append(last)
        if c - last >= MIN_CHUNK and c < n:
            cuts.append(c)
            last = c
    return [*cuts, n] if not cuts or cuts[-1] != n else cuts


def _digest(chunk: bytes) -> bytes:
    return hashlib.blake2b(chunk, digest_size=16).digest()


def sample_features(samples: bytes) -> str:
    """Measures of a sound: samples, mean, spread, zero crossings about the mean, greatest step, busiest value."""
    x = np.frombuffer(samples, np.uint8)
    mean = float(x.mean())
    side = x > mean
    step = int(np.abs(np.diff(x.astype(np.int16))).max()) if len(x) > 1 else 0
    return f"n={len(x)};mean={mean:.4f};std={float(x.std()):.4f};crossings={int(np.count_nonzero(side[1:] != side[:-1]))};step={step};mode={int(np.bincount(x).argmax())}"


_CHUNKS = pa.list_(pa.struct([("digest", pa.binary()), ("length", pa.int32())]))
_MARKED = "array<struct<digest: binary, length: int, shared: boolean>>"


def _keyed(docs: DataFrame) -> DataFrame:
    """doc_id, text and 128 hash bits of the text, which name its chunk list."""
    text = F.coalesce("text", F.lit(""))
    return docs.select("doc_id", text.alias("text"), F.xxhash64(text).alias("h1"), F.xxhash64(F.lit(7), text).alias("h2"))


def chunk_lists(docs: DataFrame) -> DataFrame:
    """doc_id, h1, h2, chunks (ordered digests and lengths of the payload's chunks), one row per input row."""
    src = _keyed(docs).select("doc_id", "h1", "h2", "text")
    kind = src.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            lists = []
            for t in utf8(b):
                data, a, got = payload_of(t), 0, []
                for c in gear_cuts(data):
                    got.append({"digest": _digest(data[a:c]), "length": c - a})
                    a = c
                lists.append(got)
            yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(lists, _CHUNKS)], ["doc_id", "h1", "h2", "chunks"])

    return src.mapInArrow(run, f"doc_id {kind}, h1 long, h2 long, chunks array<struct<digest: binary, length: int>>")


def _flags(members: DataFrame) -> DataFrame:
    """h1, h2, owner, marks: lists that several rows share, or that hold chunks of several lists.

    marks: the positions of chunks that occur elsewhere too, and whether this list is the one to give the bytes.
    """
    lists = members.groupBy("h1", "h2").agg(F.min("doc_id").alias("owner"), F.count("*").alias("rows"), F.first("chunks").alias("chunks"))
    each = lists.select("h1", "h2", F.posexplode("chunks").alias("pos", "c")).select("h1", "h2", "pos", F.col("c.digest").alias("digest"))
    many = each.groupBy("digest").agg(F.count("*").alias("n"), F.min(F.struct("h1", "h2", "pos")).alias("giver")).where("n > 1")
    marked = each.join(many.select("digest", "giver"), "digest").groupBy("h1", "h2").agg(
        F.map_from_entries(F.collect_list(F.struct("pos", F.struct("h1", "h2", "pos") == F.col("giver")))).alias("marks")
    )
    return lists.select("h1", "h2", "owner", "rows").join(marked, ["h1", "h2"], "left").where("rows > 1 or marks is not null").select("h1", "h2", "owner", "marks", F.lit(True).alias("flagged"))


def _write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    marked = pa.list_(pa.struct([("digest", pa.binary()), ("length", pa.int32()), ("shared", pa.bool_())]))
    given_type = pa.list_(pa.struct([("digest", pa.binary()), ("bytes", pa.binary())]))
    for b in sliced(batches):
        col = dict(zip(b.schema.names, b.columns))
        n_bytes, heads, lists, own, given = [], [], [], [], []
        for t, marks in zip(utf8(b), col["marks"].to_pylist()):
            data, marks, a = payload_of(t), dict(marks or ()), 0
            chunks, mine, gives = [], [], []
            for i, c in enumerate(gear_cuts(data)):
                d = _digest(data[a:c])
                chunks.append({"digest": d, "length": c - a, "shared": i in marks})
                if i not in marks:
                    mine.append(data[a:c])
                elif marks[i]:
                    gives.append({"digest": d, "bytes": data[a:c]})
                a = c
            n_bytes.append(len(t))
            heads.append(header(len(data)))
            lists.append(chunks)
            own.append(b"".join(mine))
            given.append(gives)
        yield pa.RecordBatch.from_arrays(
            [col["doc_id"], col["h1"], col["h2"], pa.array(n_bytes, pa.int64()), pa.array(heads, pa.binary()), pa.array(lists, marked), pa.array(own, pa.binary()), pa.array(given, given_type), col["flagged"]],
            ["doc_id", "h1", "h2", "n_bytes", "head", "chunks", "own", "given", "flagged"],
        )


def _read_back(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rebuild each media file from its ordered list, check every digest, and measure its samples."""
    for b in sliced(batches):
        col = dict(zip(b.schema.names, b.columns))
        rows = []
        for head, chunks, own, fetched in zip(*(col[c].to_pylist() for c in ("head", "chunks", "own", "fetched"))):
            at, parts, far = 0, [], {f["digest"]: f["bytes"] for f in fetched or ()}
            for c in chunks:
                if c["shared"]:
                    part = far[c["digest"]]
                else:
                    part = own[at : at + c["length"]]
                    at += c["length"]
                if len(part) != c["length"] or _digest(part) != c["digest"]:
                    raise ValueError("a stored chunk does not match its digest")
                parts.append(part)
            media = b"".join([head, *parts])
            payload = samples_of(media)
            rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(media), hashlib.sha256(media).hexdigest(), sample_features(payload), len(chunks), media))
        c = list(zip(*rows)) or [()] * 8
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
        extra = [pa.array(v, k) for v, k in zip(c, kinds)]
        names = ["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "n_chunks", "media"]
        yield pa.RecordBatch.from_arrays([col["doc_id"], col["h1"], col["h2"], col["n_bytes"], *extra], ["doc_id", "h1", "h2", "n_bytes", *names])


_OUT = "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, n_chunks long, media binary"


def _drop_media(run, keep: bool):
    def thin(batches):
        for b in run(batches):
            yield b if keep else b.drop_columns(["media"])

    return thin


class ChunkStore:
    """A written store.

    files: one row per distinct list with its header, ordered marked list and unshared bytes, split by `flagged`;
    shared: one row per chunk that several lists hold; borrowers: doc_id and list name of all rows of flagged lists.
    """

    def __init__(self, files: DataFrame, borrowers: DataFrame):
        self.files = files
        self.borrowers = borrowers

    @property
    def shared(self) -> DataFrame:
        given = self.files.where("flagged").select(F.explode("given").alias("g")).select("g.digest", "g.bytes")
        return given.dropDuplicates(["digest"])

    def read(self, with_media: bool = True) -> DataFrame:
        """doc_id, n_bytes, measures of the stored payload and file, and the media bytes themselves on demand; one row per document row."""
        kind = self.files.schema["doc_id"].dataType.simpleString()
        schema = f"doc_id {kind}, h1 long, h2 long, n_bytes long, {_OUT if with_media else _OUT.rpartition(',')[0]}"
        run = _drop_media(_read_back, with_media)
        cols = ["doc_id", "h1", "h2", "n_bytes", "head", "chunks", "own"]
        none = F.lit(None).cast("array<struct<digest: binary, bytes: binary>>").alias("fetched")
        alone = self.files.where("not flagged").select(*cols, none).mapInArrow(run, schema)
        mixed = self.files.where("flagged").select(*cols).dropDuplicates(["h1", "h2"])
        wants = mixed.select("h1", "h2", F.explode(F.array_distinct(F.transform(F.filter("chunks", lambda c: c["shared"]), lambda c: c["digest"]))).alias("digest"))
        fetched = wants.join(self.shared, "digest").groupBy("h1", "h2").agg(F.collect_list(F.struct("digest", "bytes")).alias("fetched"))
        built = mixed.join(fetched, ["h1", "h2"], "left").mapInArrow(run, schema)
        back = self.borrowers.join(built.drop("doc_id"), ["h1", "h2"]).select(*alone.columns)
        return alone.unionByName(back).drop("h1", "h2")


def store_documents(docs: DataFrame, broadcast_rows: int = BROADCAST_ROWS) -> ChunkStore:
    """Store each text (null: empty) as a chunked sound file. Rows of equal text share one file.

    Other columns are ignored; ids may repeat or be null; an empty table makes an empty store.
    """
    ship_package(docs.sparkSession)
    members = staged(chunk_lists(docs), "members")
    flags = staged(_flags(members), "flags")
    size = flags.agg(F.coalesce(F.sum(F.greatest(F.size("marks"), F.lit(0)) + 2), F.lit(0)).alias("n")).first()["n"]
    mine = F.broadcast(flags) if size <= broadcast_rows else flags.hint("shuffle_hash")
    rows = _keyed(docs).join(mine, ["h1", "h2"], "left").where("flagged is null or doc_id <=> owner")
    rows = rows.select("doc_id", "h1", "h2", "text", "marks", F.coalesce("flagged", F.lit(False)).alias("flagged"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    written = rows.mapInArrow(_write, f"doc_id {kind}, h1 long, h2 long, n_bytes long, head binary, chunks {_MARKED}, own binary, given array<struct<digest: binary, bytes: binary>>, flagged boolean")
    files = staged(written, "files", ["flagged"])
    borrowers = members.select("doc_id", "h1", "h2").join(flags.select("h1", "h2"), ["h1", "h2"])
    return ChunkStore(files, borrowers)


def op1_chunked_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return store_documents(documents(spark, sf_dir)).read(with_media=False)
