"""Exact removal of repeated word windows through super-k-mer partitioning.

A window is k words in a row of one text. Consecutive windows that share a minimiser (the m-word
run of least hash in them) travel as one packed string, a super-k-mer, to the bucket of that
minimiser, where sorting the windows counts them exactly. Three steps keep the traffic down:

1. Minimisers alone are counted. A window can repeat only if its minimiser occurs in two
   super-k-mers or twice in one, so the others need not travel. Which do is told to the workers by a bit table
   of bounded size (``BLOOM_BITS`` at most); false positives cost traffic, never results.
2. Equal packed strings are one row with their first place: their later copies are repeats
   as a whole. This is a map-side combine, so a passage in a third of all texts stays small.
3. The distinct packed strings of a bucket are read in minimiser order, and the windows of a
   bounded run of them are sorted. A minimiser with very many distinct strings (``HOT``) sends
   its windows one by one, by their own hash, so no key is bound to one task.

Repeats come back as word ranges for each text and are cut out of the whole texts.

Defined results: null or empty text has no word; a text shorter than k words loses nothing; of
equal windows the one of the smallest (doc_id, start) stays; null ids come before all others and
rows of equal id are ordered by a digest of their text; equal (id, text) rows are one row repeated,
of which each gets the same result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyweave.llm import _vector as V
from keyweave.llm._graph import bit_table, known
from keyweave.llm._shared import map_arrow, text_of, written

K, M = 20, 6
#: The bit table's size at most; packed strings of one minimiser from which its windows go singly; windows sorted at once.
BLOOM_BITS, HOT, RUN_WINDOWS = 1 << 28, 20_000, 400_000
NULL_ID = -(2**63)


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` neighbours, by doubling."""
    span, out = 1, x
    while span * 2 <= width:
        out = np.minimum(out[:-span], out[span:])
        span *= 2
    if span < width:
        rest = width - span
        out = np.minimum(out[:-rest], out[rest:])
    return out


def super_kmers(data: np.ndarray, offsets: np.ndarray, k: int, m: int):
    """(minimiser, row, first window's word in the row, windows, byte start, byte end, is the minimiser in it twice) of all super-k-mers in order."""
    starts, ends, first = V.words(data, offsets)
    none = np.zeros(0, np.int64)
    if len(starts) < k:
        return np.zeros(0, np.uint64), none, none, none, none, none, none.astype(bool)
    h = V.EXACT.ranges(data, starts, ends)
    total = h[: len(h) - m + 1] * V.GRAM_KEYS[0]
    for j in range(1, m):
        total += h[j : len(h) - m + 1 + j] * V.GRAM_KEYS[j]
    total = V.mix(total)
    least = sliding_min(total, k - m + 1)  # one for each run of k words, over row borders too
    counts = np.maximum(np.diff(first) - (k - 1), 0)
    bounds = np.concatenate([[0], np.cumsum(counts)])
    n = int(bounds[-1])
    if not n:
        return np.zeros(0, np.uint64), none, none, none, none, none, none.astype(bool)
    word = np.repeat(first[:-1] - bounds[:-1], counts) + np.arange(n)  # each window's first word
    value = least[word]
    new = np.ones(n, bool)
    new[1:] = value[1:] != value[:-1]
    new[bounds[:-1][counts > 0]] = True
    at = np.flatnonzero(new)
    windows = np.diff(np.append(at, n))
    row = np.searchsorted(bounds, at, "right") - 1
    w = word[at]
    often = np.zeros(len(least), np.int8)
    for j in range(k - m + 1):
        often += total[j : j + len(least)] == least
    twice = (np.maximum.reduceat(often[word], at) > 1) | (windows > k - m + 1)
    return value[at], row, w - first[row], windows, starts[w], ends[w + windows + k - 2], twice


def _text_key(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """A 63-bit digest of each row's text."""
    return (V.EXACT2.ranges(data, offsets[:-1], offsets[1:]) >> np.uint64(1)).astype(np.int64)


def _as_int64(x: np.ndarray) -> pa.Array:
    return pa.array(np.ascontiguousarray(x).view(np.int64))


def _ids(batch: pa.RecordBatch) -> np.ndarray:
    return batch.column(0).cast(pa.int64()).fill_null(NULL_ID).to_numpy(zero_copy_only=False)


def _minimiser_counts(rows: DataFrame, k: int, m: int) -> DataFrame:
    """(minimiser, number of super-k-mers), each batch's own counts first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for _, _, data, offsets in V.steps(b, 1):
                found = super_kmers(data, offsets, k, m)
                value, n = np.unique(np.concatenate([found[0], found[0][found[-1]]]), return_counts=True)
                if len(value):
                    yield pa.RecordBatch.from_arrays([_as_int64(value), pa.array(np.minimum(n, 2).astype(np.int8))], names=["minimiser", "n"])

    # one row for each step's minimiser; "twice" is all that matters here
    return map_arrow(rows, run, "minimiser long, n byte").groupBy("minimiser").agg(F.sum("n").alias("n"))


def _places(rows: DataFrame, table, k: int, m: int, chosen=None) -> DataFrame:
    """(minimiser, d1, d2, packed, doc_id, text_key, start, words) of the super-k-mers that may hold repeats.

    ``packed`` has one blank between words and is left out where ``chosen`` - a bit table of digests - picks the rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = _ids(b)
            for first_row, end_row, data, offsets in V.steps(b, 1):
                value, row, start, windows, low, high, _ = super_kmers(data, offsets, k, m)
                keep = np.flatnonzero(known(table.value, value)) if len(value) else np.zeros(0, np.int64)
                if not len(keep):
                    continue
                raw = data.tobytes()
                packed = [b" ".join(raw[a:z].split()) for a, z in zip(low[keep].tolist(), high[keep].tolist(), strict=True)]
                digest = np.frombuffer(b"".join([hashlib.blake2b(x, digest_size=16).digest() for x in packed]), np.int64).reshape(-1, 2)
                key = _text_key(data, offsets)
                arrays = [
                    _as_int64(value[keep]), pa.array(np.ascontiguousarray(digest[:, 0])), pa.array(np.ascontiguousarray(digest[:, 1])), pa.nulls(len(keep), pa.binary()) if chosen else pa.array(packed, pa.binary()),
                    pa.array(ids[first_row:end_row][row[keep]]), pa.array(key[row[keep]]), pa.array(start[keep].astype(np.int32)), pa.array((windows[keep] + k - 1).astype(np.int32)),
                ]
                out = pa.RecordBatch.from_arrays(arrays, names=["minimiser", "d1", "d2", "packed", "doc_id", "text_key", "start", "words"])
                yield out.filter(pa.array(known(chosen.value, arrays[1].to_numpy().view(np.uint64)))) if chosen else out

    return map_arrow(rows, run, "minimiser long, d1 long, d2 long, packed binary, doc_id long, text_key long, start int, words int")


def _window_digests(words: np.ndarray, words2: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    a, bounds = V.grams(words, first, k)
    b, _ = V.grams(words2, first, k)
    return a, b, bounds


def _later_windows(part: list[tuple[bytes, int, int, int]], k: int) -> tuple[np.ndarray, np.ndarray]:
    """(string, window in it) of the windows of ``part`` that start earlier elsewhere. A string is (packed, doc_id, text_key, start) of its first place."""
    raw = b"".join(p[0] for p in part)
    data = np.frombuffer(raw, np.uint8)
    offsets = np.concatenate([[0], np.cumsum([len(p[0]) for p in part])]).astype(np.int64)
    starts, ends, first = V.words(data, offsets)
    a, b, bounds = _window_digests(V.EXACT.ranges(data, starts, ends), V.EXACT2.ranges(data, starts, ends), first, k)
    string = np.repeat(np.arange(len(part)), np.diff(bounds))
    window = np.arange(len(a)) - bounds[string]
    doc, key, at = (np.array([p[i] for p in part], np.int64) for i in (1, 2, 3))
    order = np.lexsort((at[string] + window, key[string], doc[string], b, a))
    later = np.zeros(len(a), bool)
    later[1:] = (a[order][1:] == a[order][:-1]) & (b[order][1:] == b[order][:-1])
    hit = np.sort(order[later])
    return string[hit], window[hit]


def repeated_ranges(rows: DataFrame, k: int = K, m: int = M) -> DataFrame:
    """(doc_id, text_key, low, high): word ranges (high exclusive) covered by windows that start earlier elsewhere, of rows(doc_id, text)."""
    spark = rows.sparkSession
    counts = _minimiser_counts(rows, k, m)
    table = spark.sparkContext.broadcast(bit_table(written(counts.where("n > 1").select("minimiser"), "minimisers"), BLOOM_BITS))
    place = F.struct("doc_id", "text_key", "start")
    firsts = _places(rows, table, k, m).groupBy("d1", "d2").agg(F.min(place).alias("f"), F.first("minimiser").alias("minimiser"), F.first("packed").alias("packed"), F.count("*").alias("n"))
    firsts = written(firsts.select("minimiser", "packed", "f.*", "n", "d1", "d2"), "first-places")
    strings = firsts.select("minimiser", "packed", "doc_id", "text_key", "start")
    hot = firsts.groupBy("minimiser").count().where(F.col("count") > HOT).select("minimiser")
    if not hot.isEmpty():
        hot_table = spark.sparkContext.broadcast(bit_table(hot))

        def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            """Strings of hot minimisers become single windows under their own hash. Which are hot depends on the minimiser alone."""
            for b in batches:
                is_hot = known(hot_table.value, b.column(0).to_numpy().view(np.uint64))
                yield b.filter(pa.array(~is_hot))
                out = []
                for _, packed, doc, key, start in zip(*(c.to_pylist() for c in b.filter(pa.array(is_hot)).columns), strict=True):
                    w = packed.split(b" ")
                    for j in range(len(w) - k + 1):
                        one = b" ".join(w[j : j + k])
                        out.append((int.from_bytes(hashlib.blake2b(one, digest_size=8).digest(), "little", signed=True), one, doc, key, start + j))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), b.schema, strict=True)], names=b.schema.names)

        strings = map_arrow(strings, split, "minimiser long, packed binary, doc_id long, text_key long, start int")
    sorted_strings = strings.repartition("minimiser").sortWithinPartitions("minimiser")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part: list[tuple[bytes, int, int, int]] = []
        held, now = 0, None

        def ranges() -> pa.RecordBatch | None:
            string, window = _later_windows(part, k)
            if not len(string):
                return None
            doc, key, at = (np.array([p[i] for p in part], np.int64) for i in (1, 2, 3))
            return _runs(doc[string], key[string], at[string] + window, k)

        for b in batches:
            for mini, packed, doc, key, start in zip(*(b.column(i).to_pylist() for i in range(5)), strict=True):
                if mini != now and held > RUN_WINDOWS:
                    if (r := ranges()) is not None:
                        yield r
                    part, held = [], 0
                now = mini
                part.append((packed, doc, key, start))
                held += packed.count(b" ") + 2 - k
        if part and (r := ranges()) is not None:
            yield r

    schema = "doc_id long, text_key long, low int, high int"
    inner = map_arrow(sorted_strings, count, schema)
    # every later copy of a whole string is a repeat; copies join their string's first place, a hot string is split by the join's skew handling
    again = firsts.where("n > 1").select("d1", "d2", F.struct("doc_id", "text_key", "start").alias("f"))
    copied = spark.sparkContext.broadcast(bit_table(again.select("d1")))
    copies = _places(rows, table, k, m, copied).drop("packed", "minimiser").join(again, ["d1", "d2"]).where(place != F.col("f"))
    outer = copies.select("doc_id", "text_key", F.col("start").alias("low"), (F.col("start") + F.col("words")).cast("int").alias("high"))
    return inner.unionByName(outer)


def _runs(doc: np.ndarray, key: np.ndarray, word: np.ndarray, k: int) -> pa.RecordBatch:
    """Windows as few ranges: neighbouring windows of one text become one."""
    order = np.lexsort((word, key, doc))
    doc, key, word = doc[order], key[order], word[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (key[1:] != key[:-1]) | (word[1:] > word[:-1] + k)
    at = np.flatnonzero(new)
    last = np.append(at[1:], len(doc)) - 1
    return pa.RecordBatch.from_arrays([pa.array(doc[at]), pa.array(key[at]), pa.array(word[at].astype(np.int32)), pa.array((word[last] + k).astype(np.int32))], names=["doc_id", "text_key", "low", "high"])


def deduplicate(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", k: int = K, m: int = M) -> DataFrame:
    """(doc_id, n_words, n_removed, kept): kept words of every row joined by one blank."""
    return _apply(docs, doc_id, text, k, m, digest=False)


def digest(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", k: int = K, m: int = M) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256)."""
    return _apply(docs, doc_id, text, k, m, digest=True)


def _apply(docs: DataFrame, doc_id: str, text: str, k: int, m: int, digest: bool) -> DataFrame:
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), text_of(text).alias("text"))
    ranges = repeated_ranges(rows, k, m)
    marks = ranges.groupBy("doc_id", "text_key").agg(F.sort_array(F.collect_set(F.struct("low", "high"))).alias("cut"))
    marks = written(marks.select(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key"), "cut"), "cuts")
    marked = rows.sparkSession.sparkContext.broadcast(bit_table(marks.select("_key")))
    name = "kept_sha256" if digest else "kept"
    schema = f"doc_id long, n_words long, n_removed long, {name} string"

    def result(ids: pa.Array, texts: pa.Array, cuts) -> pa.RecordBatch:
        out: list[list] = [[], [], []]
        for t, c in zip(texts, cuts, strict=True):
            w = t.as_py().encode().split()
            kept, at = [], 0
            for low, high in c or ():
                kept.extend(w[at : max(at, low)])
                at = max(at, high)
            kept.extend(w[at:])
            joined = b" ".join(kept)
            out[0].append(len(w))
            out[1].append(len(w) - len(kept))
            out[2].append(hashlib.sha256(joined).hexdigest() if digest else joined.decode())
        return pa.RecordBatch.from_arrays([ids, pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.string())], names=["doc_id", "n_words", "n_removed", name])

    def keys(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        key = np.concatenate([_text_key(data, offsets) for _, _, data, offsets in V.steps(b, 1)])
        return key, known(marked.value, key.view(np.uint64))

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                b = b.filter(pa.array(~keys(b)[1]))
                yield result(b.column(0), b.column(1), [None] * b.num_rows)

    def perhaps_cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                key, hit = keys(b)
                out = pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(_ids(b)), pa.array(key)], names=["doc_id", "text", "_id", "_key"])
                yield out.filter(pa.array(hit))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield result(b.column(0), b.column(1), [[(r["low"], r["high"]) for r in c.as_py() or ()] for c in b.column(2)])

    # texts without a mark pass as they lie; only the others move to their marks
    some = map_arrow(rows, perhaps_cut, "doc_id long, text string, _id long, _key long").join(marks.hint("shuffle_hash"), ["_id", "_key"], "left")
    return map_arrow(rows, whole, schema).unionByName(map_arrow(some.select("doc_id", "text", "cut"), cut, schema))
