"""Benchmark decontamination by q-gram lemma filtering.

Benchmark items are cut into overlapping segments with an edit budget each. A text region
within e edits of a segment of n bytes shares at least n - q + 1 - q*e of its q-grams, all on
diagonals that differ by at most e. So shared q-grams of all texts are counted in overlapping
diagonal bands, bands that reach the bound are retained, and a banded bit-parallel alignment
of the segment against the region verifies them and gives the edits.

Shorter passages are followed along their diagonal: shared q-grams of an item and a text on one
diagonal are joined over places where single bytes differ. Every passage of PASSAGE bytes or
more that text and item share byte for byte is found wherever it is cut, and so is one in which
at most EDIT_RATE of the bytes are replaced while its shared q-grams leave no gap of more than
two q-grams. Passages with inserted or missing bytes are found for certain by whole segments only.

Items come to the workers in blocks of bounded size, one pass over the texts for each block.

Defined results: null and empty texts and items match nothing; items without an id are reported
with a null item_id, each text once, unless the same text also has an id; items shorter than q bytes
(no q-gram can speak for them) match texts that are them, white space around aside; ASCII case does not count; repeated rows are each
reported; a text that holds an item several times gets one row for it, spanning its regions.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyweave.llm import _vector as V
from keyweave.llm._shared import map_arrow, text_of

Q = 8
#: Bytes of a segment, step between segments, and edits per byte that still count as a copy.
SEGMENT, STEP, EDIT_RATE = 96, 48, 0.1
#: Bytes from which a shared passage is reported wherever it lies in its item.
PASSAGE = 50
#: Benchmark bytes of one block; the block is what workers get.
BLOCK_BYTES = 4 << 20
TABLE_BITS = 22

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def cut(item: bytes) -> list[tuple[int, bytes]]:
    """(offset, bytes) of an item's segments; the last one ends with the item."""
    if len(item) <= SEGMENT + STEP // 2:
        return [(0, item)] if len(item) >= Q else []
    at = list(range(0, len(item) - SEGMENT, STEP)) + [len(item) - SEGMENT]
    return [(a, item[a : a + SEGMENT]) for a in at]


def budget(n: int) -> tuple[int, int]:
    """(edits, q-grams that must be shared), edits lowered until the lemma asks for at least two (one where n allows no more)."""
    e = int(n * EDIT_RATE)
    while e and n - Q + 1 - Q * e < 2:
        e -= 1
    return e, max(1, n - Q + 1 - Q * e)


def _gram_values(data: np.ndarray) -> np.ndarray:
    """Each eight bytes in a row as one integer."""
    g = data.astype(np.uint64)
    for half in (1, 2, 4):
        g = g[: len(g) - half] | (g[half:] << np.uint64(8 * half))
    return g


def _slot(g: np.ndarray) -> np.ndarray:
    return ((g * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - TABLE_BITS)).astype(np.int64)


def align(segment: bytes, region: bytes, most: int) -> tuple[int, int] | None:
    """(edits, end in region) of the best place of ``segment`` in ``region`` if within ``most`` edits: bit-parallel columns."""
    m = len(segment)
    peq: dict[int, int] = {}
    for i, c in enumerate(segment):
        peq[c] = peq.get(c, 0) | 1 << i
    full, top = (1 << m) - 1, 1 << (m - 1)
    pv, mv, score, best = full, 0, m, None
    for j, c in enumerate(region):
        eq = peq.get(c, 0)
        xv = eq | mv
        xh = (((eq & pv) + pv) ^ pv) | eq
        ph, mh = mv | ~(xh | pv) & full, pv & xh
        if ph & top:
            score += 1
        elif mh & top:
            score -= 1
        ph, mh = ph << 1 & full, mh << 1 & full
        pv, mv = mh | ~(xv | ph) & full, ph & xv
        if score <= most and (best is None or score < best[0]):
            best = (score, j + 1)
    return best


class Index:
    """Q-grams of one block of segments."""

    def __init__(self, items: list[tuple[int, str]]):
        self.segments: list[tuple[int, int, bytes, int, int]] = []
        self.bodies: list[tuple[int, bytes, list[int]]] = []
        values, seg, pos, own = [], [], [], []
        whose: list[int] = []
        self.short: dict[bytes, list] = {}
        for j, (item, text) in enumerate(items):
            if item is None:
                item = None, j  # no id, so a key of its own
            body = _LOWER[np.frombuffer(text.encode(), np.uint8)].tobytes()
            if 0 < len(body) < Q and body.strip():
                self.short.setdefault(body.strip(), []).append(item)
            mine: list[int] = []
            covered = 0  # grams before it belong to an earlier segment of the item
            for at, piece in cut(body):
                g = _gram_values(np.frombuffer(piece, np.uint8))
                values.append(g)
                seg.append(np.full(len(g), len(self.segments), np.int64))
                pos.append(np.arange(len(g)))
                own.append(at + pos[-1] >= covered)
                covered = at + len(g)
                whose.append(len(self.bodies))
                mine.append(len(self.segments))
                self.segments.append((item, at, piece, *budget(len(piece))))
            self.bodies.append((item, body, mine))
        if not values:
            values, seg, pos, own = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, bool)]
        v = np.concatenate(values)
        order = np.argsort(v, kind="stable")
        v, self.seg, self.pos, self.own = v[order], np.concatenate(seg)[order], np.concatenate(pos)[order], np.concatenate(own)[order]
        self.whose, self.at = np.array(whose or [0], np.int64), np.array([s[1] for s in self.segments] or [0], np.int64)
        self.longest = max((len(b) for _, b, _ in self.bodies), default=0)
        self.gram, self.first = np.unique(v, return_index=True)
        self.count = np.diff(np.append(self.first, len(v)))
        self.seen = np.zeros(1 << TABLE_BITS, bool)
        self.seen[_slot(self.gram)] = True
        self.edits = np.array([s[3] for s in self.segments] or [0])
        self.need = np.array([s[4] for s in self.segments] or [1])

    def hits(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place in data, place in the index) of every shared q-gram."""
        none = np.zeros(0, np.int64), np.zeros(0, np.int64)
        if len(data) < Q or not len(self.gram):
            return none
        g = _gram_values(data)
        at = np.flatnonzero(self.seen[_slot(g)])
        k = np.minimum(np.searchsorted(self.gram, g[at]), len(self.gram) - 1)
        ok = self.gram[k] == g[at]
        at, k = at[ok], k[ok]
        row = np.searchsorted(offsets, at, "right")
        ok = at + Q <= offsets[row]  # a gram must not run into the next text
        at, k = at[ok], k[ok]
        if not len(at):
            return none
        times = self.count[k]
        ends = np.cumsum(times)
        return np.repeat(at, times), np.repeat(self.first[k] - (ends - times), times) + np.arange(ends[-1])

    def bands(self, data: np.ndarray, place: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(segment, lowest diagonal) of every overlapping band that reaches its segment's bound."""
        if not len(place):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        s = self.seg[which]
        diagonal = place - self.pos[which] + SEGMENT * 2
        width = self.edits[s] + 1
        band = diagonal // width
        big = np.int64(len(data) + 4 * SEGMENT)
        # a band starts at every multiple of the width and is two widths wide; one gram place counts once in it
        key = np.concatenate([s * big + band, s * big + band - 1])
        mark = np.concatenate([place, place])
        order = np.lexsort((mark, key))
        key, mark = key[order], mark[order]
        fresh = np.ones(len(key), bool)
        fresh[1:] = (key[1:] != key[:-1]) | (mark[1:] != mark[:-1])
        key, n = np.unique(key[fresh], return_counts=True)
        good = n >= self.need[key // big]
        key = key[good]
        s = key // big
        return s, (key % big) * (self.edits[s] + 1) - SEGMENT * 2

    def passages(self, data: np.ndarray, offsets: np.ndarray, place: np.ndarray, which: np.ndarray) -> Iterator[tuple[int, int, int, int, int]]:
        """(body, diagonal, first byte, end byte, differing bytes) of passages of PASSAGE bytes or more along one diagonal."""
        mine = self.own[which]
        place, which = place[mine], which[mine]
        if not len(place):
            return
        s = self.seg[which]
        body, diagonal = self.whose[s], place - self.pos[which] - self.at[s]
        key = body * np.int64(len(data) + self.longest + 1) + diagonal + self.longest
        order = np.lexsort((place, key))
        key, place, body, diagonal = key[order], place[order], body[order], diagonal[order]
        row = np.searchsorted(offsets, place, "right")
        near = (key[1:] == key[:-1]) & (row[1:] == row[:-1])
        step = np.diff(place)

        def chains(most: int) -> Iterator[tuple[int, int, int, int]]:
            edge = np.flatnonzero(~(near & (step <= most)))
            first, last = np.append(0, edge + 1), np.append(edge, len(place) - 1)
            long = np.flatnonzero(place[last] + Q - place[first] >= PASSAGE)
            for a, z in zip(first[long].tolist(), last[long].tolist(), strict=True):
                yield int(body[a]), int(diagonal[a]), int(place[a]), int(place[z]) + Q

        for b, d, low, high in chains(1):  # grams at every place: the same bytes
            yield b, d, low, high, 0
        for b, d, low, high in chains(3 * Q):
            differ = np.frombuffer(self.bodies[b][1], np.uint8)[low - d : high - d] != data[low:high]
            total = np.append(0, np.cumsum(differ))
            over = total - EDIT_RATE * np.arange(len(total))
            # the longest part that ends last among those of PASSAGE bytes within the rate
            ends = np.flatnonzero(over[PASSAGE:] <= np.maximum.accumulate(over)[: len(over) - PASSAGE] + 1e-9) + PASSAGE
            if total[-1] and len(ends):
                z = int(ends[-1])
                a = int(np.flatnonzero(over[: z - PASSAGE + 1] >= over[z] - 1e-9)[0])
                yield b, d, low + a, low + z, int(total[z] - total[a])

    def matches(self, data: np.ndarray, offsets: np.ndarray) -> dict[tuple[int, int], list[int]]:
        """{(row, item): [first byte, end byte, fewest edits, segments found or touched by a passage]} within the step's bytes."""
        found: dict[tuple[int, int], list] = {}
        lowered = _LOWER[data]
        place, which = self.hits(lowered, offsets)
        for s, d in zip(*(x.tolist() for x in self.bands(lowered, place, which)), strict=True):
            item, _, piece, e, _ = self.segments[s]
            mid = min(max(d + e + 1, 0) + len(piece) // 2, len(data) - 1)
            row = int(np.searchsorted(offsets, mid, "right")) - 1
            low, high = max(int(offsets[row]), d - e), min(int(offsets[row + 1]), d + 2 * (e + 1) + len(piece) + e)
            region = lowered[low:high].tobytes()
            exact = region.find(piece)
            got = (0, exact + len(piece)) if exact >= 0 else align(piece, region, e)
            if got is None:
                continue
            end = low + got[1]
            start = max(low, end - len(piece))
            if got[0]:
                # with bytes missing or added the region begins elsewhere: the same alignment read backwards ends there
                back = align(piece[::-1], region[: got[1]][::-1], got[0])
                start = end - back[1] if back else start
            f = found.setdefault((row, item), [start, end, got[0], set()])
            f[0], f[1], f[2] = min(f[0], start), max(f[1], end), min(f[2], got[0])
            f[3].add(s)
        for b, d, low, high, edits in self.passages(lowered, offsets, place, which):
            item, _, mine = self.bodies[b]
            row = int(np.searchsorted(offsets, low, "right")) - 1
            f = found.setdefault((row, item), [low, high, edits, set()])
            f[0], f[1], f[2] = min(f[0], low), max(f[1], high), min(f[2], edits)
            f[3].update(s for s in mine if self.segments[s][1] < high - d and self.segments[s][1] + len(self.segments[s][2]) > low - d)
        for row in range(len(offsets) - 1) if self.short else ():
            low, high = int(offsets[row]), int(offsets[row + 1])
            text = lowered[low:high].tobytes()
            for item in self.short.get(text.strip(), ()):
                at = low + len(text) - len(text.lstrip())
                found.setdefault((row, item), [at, at + len(text.strip()), 0, set()])
        return found


def blocks(benchmark: DataFrame, item_id: str = "item_id", text: str = "text") -> Iterator[list[tuple[int, str]]]:
    """Items in blocks of at most BLOCK_BYTES, streamed to the driver one partition at a time."""
    block, held = [], 0
    items = benchmark.select(F.col(item_id).alias("i"), F.col(text).alias("t")).where("t is not null")
    named = items.where("i is not null")
    unnamed = items.where("i is null").distinct().join(named.select("t").distinct(), "t", "left_anti").select("i", "t")
    for r in named.unionByName(unnamed).toLocalIterator():
        size = len(r["t"].encode())
        if block and held + size > BLOCK_BYTES:
            yield block
            block, held = [], 0
        block.append((r["i"], r["t"]))
        held += size
    if block:
        yield block


def find_contamination(docs: DataFrame, benchmark: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, item_id, start, end, edits, segments): text regions (code points, end exclusive) that hold parts of items."""
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), text_of(text).alias("text"))
    schema = "doc_id long, item_id long, start long, end long, edits long, segments long"
    parts = []
    for items in blocks(benchmark):

        def run(batches: Iterator[pa.RecordBatch], items=items) -> Iterator[pa.RecordBatch]:
            index = Index(items)
            for b in batches:
                out: list[tuple] = []
                for first, _, data, offsets in V.steps(b, 1):
                    for (row, item), (start, end, edits, segs) in index.matches(data, offsets).items():
                        origin = int(offsets[row])
                        chars = lambda a, z: len(data[a:z].tobytes().decode(errors="ignore"))  # noqa: B023, E731
                        at = chars(origin, start)
                        out.append((b.column(0)[first + row].as_py(), None if isinstance(item, tuple) else item, at, at + chars(start, end), edits, len(segs)))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*out, strict=True)], names=["doc_id", "item_id", "start", "end", "edits", "segments"])

        parts.append(map_arrow(rows, run, schema))
    return reduce(DataFrame.unionByName, parts) if parts else docs.sparkSession.createDataFrame([], schema)


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs`` without rows whose own text holds parts of benchmark items, whatever other rows of their id hold."""
    left, body = docs, "_body"
    while body in docs.columns:
        body += "_"
    for items in blocks(benchmark):

        def run(batches: Iterator[pa.RecordBatch], items=items) -> Iterator[pa.RecordBatch]:
            index = Index(items)
            for b in batches:
                keep = np.ones(b.num_rows, bool)
                for first, _, data, offsets in V.steps(b, b.num_columns - 1):
                    for row, _ in index.matches(data, offsets):
                        keep[first + row] = False
                yield b.filter(pa.array(keep)).select(b.schema.names[:-1])

        left = map_arrow(left.withColumn(body, text_of("text")), run, docs.schema)
    return left
