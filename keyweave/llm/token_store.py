"""Token ids as binary shards: every document is its own zstandard frame under one shared dictionary.

A dictionary is trained on serialized id arrays of a bounded sample of documents. Documents
are encoded where they lie; only compressed frames move, to the ranges of ascending doc_id in
which shards are packed. A shard is one file:

    "KWTS" | frame of document 1 | ... | frame of document k | index | trailer

The index is k records (doc_id, offset, frame bytes, ids) of four little-endian 64-bit
integers (plus one flag bit for a null doc_id, see ``NULL_ID``); the 56-byte trailer holds the
SHA-256 of the dictionary, the index's offset, k and a closing "KWTS0001", so one document is
read with three short reads. Spark's own writer commits the files, so a lost executor or a
second attempt leaves no partial shard.

Defined results: null text counts as empty and still gets the end id; null doc_ids come first;
equal doc_ids lie in order of their ids' bytes; an empty table gives an empty store; a
document larger than a shard has a shard of its own.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from keyweave.llm._shared import map_arrow, shared_dir, text_of

MAGIC, CLOSING = b"KWTS", b"KWTS0001"
RECORD = np.dtype("<i8")
NULL_ID = -(2**63)
#: The dictionary: documents it is trained on at most, ids of each used, and its size in bytes.
SAMPLE_DOCS, SAMPLE_IDS, DICT_BYTES = 600, 2_000, 64 << 10
SHARD_BYTES = 8 << 20
#: Compressed bytes that one range of doc_ids is meant to hold, and ranges at most.
RANGE_CHARS, MAX_RANGES = 24 << 20, 20_000
LEVEL = 3

#: Texts of these characters only are split here, as the byte-level rule splits them; the library splits all others.
_LETTERS = "A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff"
_SIMPLE = re.compile(f"[\\t\\n\\x0b\\x0c\\r -~{_LETTERS}]*")
_PIECE = re.compile(f"'(?:[stmd]|re|ve|ll)| ?[{_LETTERS}]+| ?[0-9]+| ?[^\\t\\n\\x0b\\x0c\\r {_LETTERS}0-9]+|[\\t\\n\\x0b\\x0c\\r ]+(?![^\\t\\n\\x0b\\x0c\\r ])|[\\t\\n\\x0b\\x0c\\r ]+")
#: Pieces in each of the two generations that a worker remembers.
MEMORY = 350_000


class Encoder:
    """Ids of whole texts by the tokenizers library, which is asked once for each piece in a bounded memory.

    A piece is what the byte-level rule splits off, and no merge reaches over its borders.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        # the same model for pieces that come parted by line feeds
        self.pieces = Tokenizer.from_file(path)
        self.pieces.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.Split("\n", "isolated"), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        self.mark = self.tokenizer.encode("\n", add_special_tokens=False).ids
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def _learn(self, new: list[str]) -> None:
        solid = [p for p in new if not p.isspace()]
        for start in range(0, len(solid), 50_000):
            part = solid[start : start + 50_000]
            ids = np.asarray(self.pieces.encode_batch_fast(["\n".join(part) + "\n"], add_special_tokens=False)[0].ids, "<u4")
            ends = np.flatnonzero(ids == self.mark[0])
            if len(self.mark) != 1 or len(ends) != len(part):
                raise ValueError("the vocabulary has no id of its own for a line feed")
            raw, at = ids.tobytes(), 0
            for p, e in zip(part, (4 * ends).tolist(), strict=True):
                self.young[p] = raw[at:e]
                at = e + 4
        for p in new:
            if p.isspace():
                self.young[p] = self._whole(p)

    def _whole(self, text: str) -> bytes:
        return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def encode(self, texts: list[str], end: bytes) -> list[bytes]:
        """Little-endian 32-bit ids of each text, the end id appended."""
        split = [_PIECE.findall(t) if _SIMPLE.fullmatch(t) and not any(s in t for s in self.special) else None for t in texts]
        young, old = self.young, self.old
        wanted: set[str] = set()
        for pieces in split:
            wanted.update(pieces or ())
        wanted.difference_update(young)
        new = []
        for p in wanted:
            if (got := old.get(p)) is None:
                new.append(p)
            else:
                young[p] = got
        self._learn(new)
        out = [self._whole(t) + end if pieces is None else b"".join(map(young.__getitem__, pieces)) + end for t, pieces in zip(texts, split, strict=True)]
        if len(young) > MEMORY:
            self.old, self.young = young, {}
        return out


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def train_dictionary(docs: DataFrame, path: str, end_id: int) -> bytes:
    """Dictionary from the first documents by hash of doc_id, at most SAMPLE_DOCS; b"" where they are too few to train on."""
    ids = docs.select("doc_id").where("doc_id is not null").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(SAMPLE_DOCS)
    rows = docs.join(F.broadcast(ids), "doc_id").select(F.substring("text", 1, 4 * SAMPLE_IDS).alias("t"), "doc_id").orderBy("doc_id", "t").limit(2 * SAMPLE_DOCS).collect()
    samples = [x[: 4 * SAMPLE_IDS] for x in encoder(path).encode([r["t"] for r in rows], struct.pack("<I", end_id))]
    try:
        return zstandard.train_dictionary(DICT_BYTES, samples).as_bytes() if len(samples) >= 20 else b""
    except zstandard.ZstdError:
        return b""


def _compressor(dictionary: bytes):
    d = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
    return zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_content_size=True, write_checksum=False)


def _decompressor(dictionary: bytes):
    return zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)


def pack_shard(rows: list[tuple[int, bytes, int]], dictionary: bytes) -> bytes:
    """Bytes of one shard from (doc_id, frame, number of ids) in order."""
    index = np.empty((len(rows), 4), RECORD)
    at = len(MAGIC)
    for k, (doc, frame, n) in enumerate(rows):
        index[k] = doc, at, len(frame), n
        at += len(frame)
    return b"".join([MAGIC, *[r[1] for r in rows], index.tobytes(), hashlib.sha256(dictionary).digest(), struct.pack("<qq", at, len(rows)), CLOSING])


def shard_index(shard: memoryview) -> tuple[np.ndarray, bytes]:
    """(index records, dictionary hash) of a shard's bytes; a line end after the trailer is ignored."""
    end = len(shard) - (bytes(shard[-1:]) == b"\n")
    if bytes(shard[end - 8 : end]) != CLOSING:
        raise ValueError("not a whole shard")
    at, k = struct.unpack("<qq", shard[end - 24 : end - 8])
    return np.frombuffer(shard, RECORD, 4 * k, at).reshape(k, 4), bytes(shard[end - 56 : end - 24])


def read_document(shard: bytes, dictionary: bytes, doc_id: int) -> np.ndarray | None:
    """Ids of one document, from the index and its frame alone."""
    index, digest = shard_index(memoryview(shard))
    if digest != hashlib.sha256(dictionary).digest():
        raise ValueError("another dictionary is needed")
    k = int(np.searchsorted(index[:, 0], doc_id))
    if k >= len(index) or index[k, 0] != doc_id:
        return None
    _, at, size, _ = index[k]
    return np.frombuffer(_decompressor(dictionary).decompress(shard[at : at + size]), "<u4")


def write_store(docs: DataFrame, path: str, out: str, end_id: int, doc_id: str = "doc_id", text: str = "text") -> bytes:
    """Encode ``docs`` into shards under ``out`` and return the dictionary (also written there)."""
    docs = docs.select(F.col(doc_id).cast("long").alias("doc_id"), text_of(text).alias("text"))
    spark = docs.sparkSession
    dictionary = train_dictionary(docs, path, end_id)
    spark.createDataFrame([(bytearray(dictionary),)], "dictionary binary").coalesce(1).write.parquet(f"{out}/dictionary")
    end = struct.pack("<I", end_id)
    size = docs.agg(F.count("*").alias("k")).first()
    ranges = max(1, min(MAX_RANGES, size["k"] * 3_000 // RANGE_CHARS))
    cuts = docs.agg(F.percentile_approx("doc_id", [i / ranges for i in range(1, ranges)], max(10_000, 10 * ranges))).first()[0] if ranges > 1 else []
    edges = np.unique(np.asarray(cuts or [], np.int64))

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e, z = encoder(path), _compressor(dictionary)
        for b in batches:
            for start in range(0, b.num_rows, 1000):
                part = b.slice(start, 1000)
                ids = e.encode(part.column(1).to_pylist(), end)
                doc = part.column(0).fill_null(NULL_ID).to_numpy()
                # the range of an id is the number of cuts not above it; null ids lie in the first
                bucket = pa.array(np.searchsorted(edges, doc, "right").astype(np.int64))
                yield pa.RecordBatch.from_arrays(
                    [bucket, part.column(0), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array([zlib.crc32(x) for x in ids], pa.int64()), pa.array([z.compress(x) for x in ids], pa.binary())],
                    names=["bucket", "doc_id", "n", "crc", "frame"],
                )

    frames = map_arrow(docs, encode, "bucket long, doc_id long, n long, crc long, frame binary")
    placed = frames.repartition(len(edges) + 1, "bucket").sortWithinPartitions("bucket", F.col("doc_id").asc_nulls_first(), "n", "crc", "frame")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple[int, bytes, int]] = []
        held, now, seq = 0, None, 0

        def shard() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([now * 1_000_000 + seq], pa.int64()), pa.array([pack_shard(rows, dictionary)], pa.binary())], names=["shard", "payload"])

        for b in batches:
            for bk, doc, n, frame in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
                if rows and (bk != now or held + len(frame) > SHARD_BYTES):
                    yield shard()
                    seq, rows, held = (seq + 1 if bk == now else 0), [], 0
                elif bk != now:
                    seq = 0
                now = bk
                rows.append((NULL_ID if doc is None else doc, frame, n))
                held += len(frame)
        if rows:
            yield shard()

    packed = map_arrow(placed.select("bucket", "doc_id", "n", "frame"), pack, "shard long, payload binary")
    packed.select("shard", F.col("payload").cast("string").alias("value")).write.partitionBy("shard").text(f"{out}/shards")
    return dictionary


def read_store(spark: SparkSession, out: str) -> DataFrame:
    """(doc_id, shard, offset, frame_bytes, shard_start, n_tokens, ids_crc32) of every document, decompressed from the shards."""
    dictionary = bytes(spark.read.parquet(f"{out}/dictionary").first()[0])
    digest = hashlib.sha256(dictionary).digest()

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        z = _decompressor(dictionary)
        for b in batches:
            for path, content in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                shard = memoryview(content.as_buffer())
                index, used = shard_index(shard)
                if used != digest:
                    raise ValueError(f"{path} was written with another dictionary")
                k = int(re.search(r"shard=(\d+)/", path)[1])
                crc = []
                for _, at, size, n in index.tolist():
                    ids = z.decompress(shard[at : at + size])
                    if len(ids) != 4 * n:
                        raise ValueError(f"{path}: a frame is damaged")
                    crc.append(zlib.crc32(ids))
                start = np.concatenate([[0], np.cumsum(index[:, 3])[:-1]]).astype(np.int64)
                ids = index[:, 0]
                arrays = [pa.array(ids, pa.int64(), mask=ids == NULL_ID), pa.array(np.full(len(ids), k, np.int64)), *[pa.array(np.ascontiguousarray(x)) for x in (index[:, 1], index[:, 2], start, index[:, 3])], pa.array(crc, pa.int64())]
                yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "shard", "offset", "frame_bytes", "shard_start", "n_tokens", "ids_crc32"])

    schema = "doc_id long, shard long, offset long, frame_bytes long, shard_start long, n_tokens long, ids_crc32 long"
    if not _exists(spark, f"{out}/shards"):
        return spark.createDataFrame([], schema)
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "part-*").load(f"{out}/shards")
    return map_arrow(files.select("path", "content"), read, schema)


def _exists(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark._jsc.hadoopConfiguration())
    return fs.exists(p) and any("shard=" in x.getPath().getName() for x in fs.listStatus(p))


def store_and_index(docs: DataFrame, path: str, end_id: int = 2, doc_id: str = "doc_id", text: str = "text", out: str | None = None) -> DataFrame:
    """Write the store, read it back, and give (doc_id, start, n_tokens, ids_crc32, shard, offset, frame_bytes).

    What is read back is kept as the store's offset index; starts come from the shards' totals,
    of which there is one row per shard.
    """
    spark = docs.sparkSession
    out = out or shared_dir(spark, "token-store")
    write_store(docs, path, out, end_id, doc_id, text)
    rows = read_store(spark, out)
    rows.write.parquet(f"{out}/index")
    rows = spark.read.schema(rows.schema).parquet(f"{out}/index")
    totals = rows.groupBy("shard").agg(F.sum("n_tokens").alias("total"))
    before = F.coalesce(F.sum("total").over(W.orderBy("shard").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    starts = totals.select("shard", before.alias("before"))
    return rows.join(starts, "shard").select("doc_id", (F.col("before") + F.col("shard_start")).alias("start"), "n_tokens", "ids_crc32", "shard", "offset", "frame_bytes")
