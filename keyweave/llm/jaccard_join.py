"""Exact Jaccard self-join of word-shingle sets through a token-group matrix.

1. Each text's shingle set is hashed; texts of equal sets become one representative.
2. Similar representatives are partitioned into groups: sets that share an extreme hash meet a
   few leaders of that hash, and sets that truly reach the threshold with a leader form one group
   (a signature sorts out hopeless pairs first; groups only save work, they decide nothing).
   Large groups are stored as blocks of bounded size.
3. The matrix holds, for each block, the union of its members' tokens - of those that come
   first in one global order, rare ones first, since sets over the threshold must share some of
   them. Each set, as a query, meets the blocks of other groups with which it shares enough such
   tokens at places that still allow the needed overlap.
4. Every block that is met is stored with its whole token union. A query goes to the union first;
   only where their overlap allows a link is the block opened: its members are read, sent to the
   query and verified exactly.

Tokens that only one group has are dropped before the matrix is joined, so a large group of
near copies meets itself nowhere. The order comes from counts in a table of fixed size
(``CELL_BITS``); any order gives the same links, a good one gives fewer candidates.

Defined results: texts without words have no shingle and no link; a text with fewer words than a
shingle is one shingle, linked with its equals; rows of one doc_id are one node, and every text
among them can link it; each text without an id is a node of its own, which never gives a
component its name unless there is no other; repeated rows are kept.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyweave.llm import _vector as V
from keyweave.llm._graph import bit_table, components, known
from keyweave.llm._shared import discard, map_arrow, release, small_batches, text_of, written

CELL_BITS = 18
#: Members of a block, leaders of an extreme hash, signature bins, and the share of equal bins worth a verification.
BLOCK, SIGNATURE_BINS, SIGNATURE_SHARE = 32, 32, 0.7
#: First tokens that a query and a block must share at least, where the threshold lets one ask for so many.
SHARED_FIRST = 3
#: Bytes of sets that go out in one batch.
SET_BYTES = 4 << 20
NO_ID = 2**63 - 1

_BIN_STARTS = (np.arange(SIGNATURE_BINS, dtype=np.uint64) << np.uint64(64 - 5)).astype(np.uint64)


def _ceil(a, b):
    return -(-a // b)


def sets_of(batch: pa.RecordBatch, k: int) -> Iterator[tuple[int, np.ndarray]]:
    """(row, sorted distinct shingle hashes) of each row's text in the second column."""
    for first_row, end_row, data, offsets in V.steps(batch, 1):
        starts, ends, first = V.words(data, offsets)
        h = V.FOLDED.ranges(data, starts, ends)
        g, bounds = V.grams(h, first, k)
        words = np.diff(first)
        for r in range(end_row - first_row):
            if words[r] >= k:
                yield first_row + r, np.unique(g[bounds[r] : bounds[r + 1]])
            elif words[r]:
                whole = h[first[r] : first[r + 1]] * V.GRAM_KEYS[40 : 40 + words[r]]
                yield first_row + r, V.mix(np.array([whole.sum(dtype=np.uint64) + np.uint64(words[r])], np.uint64))
            else:
                yield first_row + r, np.zeros(0, np.uint64)


def _long(x) -> np.ndarray:
    return np.asarray(x, np.uint64).view(np.int64)


def _ids(batch: pa.RecordBatch) -> np.ndarray:
    return batch.column(0).cast(pa.int64()).fill_null(NO_ID).to_numpy(zero_copy_only=False)


def _cell(tokens: np.ndarray) -> np.ndarray:
    return (tokens >> np.uint64(64 - CELL_BITS)).astype(np.int64)


def _digest(tokens: np.ndarray) -> int:
    return int(np.frombuffer(hashlib.blake2b(tokens.tobytes(), digest_size=16).digest(), np.int64)[0])


def _node(doc: int, digest: int) -> int:
    """One long for (id, digest). Sets that should share one are both verified, so no result hangs on it."""
    return int(V.mix(np.array([doc], np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) ^ np.array([digest], np.int64).view(np.uint64)).view(np.int64)[0])


def _graph_node(doc: str) -> Column:
    """Node of a text in the graph of links: its id, or d1 where it has none."""
    return F.when(F.col(doc) == NO_ID, F.col("d1")).otherwise(F.col(doc))


def _digests(rows: DataFrame, k: int) -> DataFrame:
    """(id, n, d1, d2, cells): a set's size and 128-bit digest; at each partition's end a row of cell counts instead."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(1 << CELL_BITS, np.int64)
        names, kind = ["id", "n", "d1", "d2", "cells"], pa.list_(pa.int64())
        for b in batches:
            ids, n, d = _ids(b), [], []
            for _, s in sets_of(b, k):
                n.append(len(s))
                d.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest())
                np.add.at(cells, _cell(s), 1)
            two = np.frombuffer(b"".join(d), np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(n, pa.int32()), pa.array(np.ascontiguousarray(two[:, 0])), pa.array(np.ascontiguousarray(two[:, 1])), pa.nulls(len(n), kind)], names=names)
        if cells.any():
            yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, pa.int32()), pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.array([cells], kind)], names=names)

    return map_arrow(rows, run, "id long, n int, d1 long, d2 long, cells array<long>")


def _profiles(rows: DataFrame, counts, k: int, num: int, den: int, least: int, shared: int) -> DataFrame:
    """(h, id, d1, n, spread, signature, keys, prefix) of texts whose sets have at least ``least`` shingles; h stands for (id, d1)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = counts.value
        weight = np.log(np.maximum(cells, 1)).astype(np.float32)
        for b in batches:
            ids, out = _ids(b), [[] for _ in range(8)]
            for r, s in sets_of(b, k):
                n = len(s)
                if n < least:
                    continue
                c = _cell(s)
                order = np.lexsort((s, cells[c]))[: n - _ceil(num * n, den) + shared]
                at = np.searchsorted(s, _BIN_STARTS)
                high = np.append(s, np.uint64(0))[at]
                in_bin = (high >> np.uint64(59)) == np.arange(SIGNATURE_BINS, dtype=np.uint64)
                signature = np.where(in_bin & (at < n), high, np.uint64(0)).astype(np.uint16)
                middle = s[min(int(at[SIGNATURE_BINS // 2]), n - 1)]
                d1 = _digest(s)
                values = (_node(ids[r], d1), ids[r], d1, n, -float(weight[c].mean()), signature.tobytes(), _long([s[0], s[-1], middle]), _long(s[order]))
                for o, v in zip(out, values, strict=True):
                    o.append(v)
            longs = pa.list_(pa.int64())
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.float32(), pa.binary(), longs, longs)
            yield pa.RecordBatch.from_arrays([pa.array(o, t) for o, t in zip(out, kinds, strict=True)], names=["h", "id", "d1", "n", "spread", "signature", "keys", "prefix"])

    return map_arrow(rows, run, "h long, id long, d1 long, n int, spread float, signature binary, keys array<long>, prefix array<long>")


def _leader_pairs(profiles: DataFrame, num: int, den: int) -> DataFrame:
    """(q, block): a set and a leader of one of its extreme hashes that may be over the threshold with it; both by h."""
    met = profiles.select("h", "n", "spread", "signature", F.posexplode("keys").alias("i", "key"))
    who = F.struct("h", "n", "signature")
    leaders = (
        met.groupBy("i", "key")
        .agg(
            F.count("*").alias("members"),
            F.min_by(who, F.struct("spread", "h")).alias("l0"),
            F.min_by(who, F.xxhash64("h", F.lit(1))).alias("l1"),
            F.min_by(who, F.xxhash64("h", F.lit(2))).alias("l2"),
        )
        .where("members > 1")
        .select("i", "key", F.explode(F.array_distinct(F.array("l0", "l1", "l2"))).alias("l"))
    )
    low, high = F.least(F.col("n"), F.col("l.n")), F.greatest(F.col("n"), F.col("l.n"))
    pairs = met.join(leaders, ["i", "key"]).where((F.col("h") != F.col("l.h")) & (low * den >= high * num))
    pairs = pairs.select("h", F.col("l.h").alias("leader"), "signature", F.col("l.signature").alias("other"))

    def alike(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x, y = (np.frombuffer(b"".join(b.column(i).to_pylist()), np.uint16).reshape(-1, SIGNATURE_BINS) for i in (2, 3))
            ok = pa.array((x == y).mean(axis=1) >= SIGNATURE_SHARE)
            yield pa.RecordBatch.from_arrays([b.column(0).filter(ok), b.column(1).filter(ok)], names=["q", "block"])

    # of a pair that is met from both sides one is enough
    return map_arrow(pairs, alike, "q long, block long").select(F.greatest("q", "block").alias("q"), F.least("q", "block").alias("block")).distinct()


def _sets(rows: DataFrame, wanted: DataFrame, k: int) -> DataFrame:
    """(h, id, tokens) of texts whose h is in ``wanted``, id being the node, and of few others: a bit table tells the workers which to pass by."""
    table = rows.sparkSession.sparkContext.broadcast(bit_table(wanted))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, out, held = _ids(b), [[], [], []], 0
            for r, s in sets_of(b, k):
                d1 = _digest(s)
                h = _node(ids[r], d1)
                if known(table.value, np.array([h], np.int64).view(np.uint64))[0]:
                    for o, v in zip(out, (h, d1 if ids[r] == NO_ID else ids[r], s.tobytes()), strict=True):
                        o.append(v)
                    held += 8 * len(s)
                    if held > SET_BYTES:
                        yield pa.RecordBatch.from_arrays([pa.array(o, t) for o, t in zip(out, kinds, strict=True)], names=["h", "id", "tokens"])
                        out, held = [[], [], []], 0
            yield pa.RecordBatch.from_arrays([pa.array(o, t) for o, t in zip(out, kinds, strict=True)], names=["h", "id", "tokens"])

    kinds = (pa.int64(), pa.int64(), pa.binary())
    return map_arrow(rows, run, "h long, id long, tokens binary")


def verify(query: np.ndarray, members: list[tuple[int, np.ndarray]], num: int, den: int) -> list[int]:
    """Members over the threshold with the query."""
    n, out = len(query), []
    for member, tokens in members:
        low, high = (query, tokens) if n <= len(tokens) else (tokens, query)
        if den * len(low) < num * len(high):
            continue
        at = np.minimum(np.searchsorted(high, low), len(high) - 1)
        both = int((high[at] == low).sum())
        if den * both >= num * (n + len(tokens) - both):
            out.append(member)
    return out


def qualifies(query: np.ndarray, union: np.ndarray, smallest: int, num: int, den: int) -> bool:
    """May a set of a group with this token union, none smaller than ``smallest``, reach the threshold with the query?"""
    n = len(query)
    at = np.minimum(np.searchsorted(union, query), len(union) - 1)
    return int((union[at] == query).sum()) >= _ceil(num * (n + max(smallest, _ceil(num * n, den))), num + den)


def _verified(opened: DataFrame, num: int, den: int) -> DataFrame:
    """(a, b): links by id from opened(q_id, q_tokens, members)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: tuple[list, list] = ([], [])
            for q, tokens, members in zip(b.column(0).to_pylist(), b.column(1), b.column(2), strict=True):
                found = [(m["id"].as_py(), np.frombuffer(m["tokens"].as_buffer(), np.uint64)) for m in members.values]
                for hit in verify(np.frombuffer(tokens.as_buffer(), np.uint64), found, num, den):
                    out[0].append(q)
                    out[1].append(hit)
            yield pa.RecordBatch.from_arrays([pa.array(o, pa.int64()) for o in out], names=["a", "b"])

    return map_arrow(opened.select("q_id", "q_tokens", "members"), run, "a long, b long")


def _queries(rows: DataFrame, pairs: DataFrame, k: int) -> DataFrame:
    return _sets(rows, pairs.select("q").distinct(), k).withColumnsRenamed({"h": "q", "id": "q_id", "tokens": "q_tokens"})


def _leader_links(rows: DataFrame, pairs: DataFrame, k: int, num: int, den: int) -> DataFrame:
    """Verified links of pairs(q, block) in which a block is the one set of a leader."""
    leaders = _sets(rows, pairs.select("block").distinct(), k).select(F.col("h").alias("block"), F.array(F.struct("id", "tokens")).alias("members"))
    return _verified(pairs.join(_queries(rows, pairs, k), "q").join(leaders, "block"), num, den)


def _group_links(rows: DataFrame, pairs: DataFrame, blocks: DataFrame, k: int, num: int, den: int) -> DataFrame:
    """Verified links of pairs(q, block) of different groups, from blocks(block, h).

    Every block is stored with its token union. A query first meets the union alone; only where
    its overlap with it allows a link is the block opened, and its members travel.
    """
    sets = _sets(rows, blocks.select("h").distinct(), k).join(blocks, "h").groupBy("block").agg(F.collect_list(F.struct("id", "tokens")).alias("members"))

    def united(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            unions, smallest = [], []
            for members in b.column(1):
                some = [np.frombuffer(m["tokens"].as_buffer(), np.uint64) for m in members.values]
                unions.append(np.unique(np.concatenate(some)).tobytes())
                smallest.append(min(map(len, some)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(smallest, pa.int32()), pa.array(unions, pa.binary()), b.column(1)], names=["block", "smallest", "tokens", "members"])

    groups = written(map_arrow(sets, united, "block long, smallest int, tokens binary, members array<struct<id:bigint,tokens:binary>>"), "token-groups")
    del sets
    release(rows.sparkSession)
    met = pairs.join(_queries(rows, pairs, k), "q").join(groups.select("block", "smallest", "tokens"), "block").select("block", "q_id", "q_tokens", "smallest", "tokens")

    def bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            tokens = ((np.frombuffer(x.as_buffer(), np.uint64) for x in b.column(c)) for c in (2, 4))
            ok = pa.array([qualifies(q, u, n, num, den) for q, u, n in zip(*tokens, b.column(3).to_pylist(), strict=True)], pa.bool_())
            yield pa.RecordBatch.from_arrays([b.column(c).filter(ok) for c in range(3)], names=["block", "q_id", "q_tokens"])

    open_ = map_arrow(met, bounded, "block long, q_id long, q_tokens binary")
    links = written(_verified(open_.join(groups.select("block", "members"), "block"), num, den), "cross-links")
    discard(groups)
    return links


def _candidates(profiles: DataFrame, groups: DataFrame, num: int, den: int, shared: int) -> tuple[DataFrame, DataFrame]:
    """(q, block) pairs of different groups worth opening, and the stored table of the blocks' members.

    Of the tokens two sets share, in the global order, the j-th leaves at least need - j more in
    either set; so the first ``shared`` of them stand within need - shared + 1 of the ends.
    """
    def grouped(sets: DataFrame) -> DataFrame:
        return sets.join(groups, sets["id"] == groups["node"], "left").withColumn("gid", F.coalesce("component", "id")).drop("node", "component")

    # an id may have many sets, so they are counted, not the nodes
    sizes = grouped(profiles.select("id")).groupBy("gid").agg(F.count("*").alias("size")).where(F.col("size") > BLOCK)
    member = (
        grouped(profiles).join(sizes, "gid", "left")
        .withColumn("block", F.xxhash64("gid", F.pmod(F.xxhash64("h"), F.ceil(F.coalesce("size", F.lit(1)) / BLOCK))))
    )
    member = written(member.select("h", "n", "gid", "block", "prefix"), "members")
    tokens = member.select("h", "n", "gid", "block", F.posexplode("prefix").alias("pos", "token"))
    # a token of one group alone can link nothing
    mixed = tokens.groupBy("token").agg(F.min("gid").alias("low"), F.max("gid").alias("high")).where("low < high").select("token")
    # dealt by token once: the semi-join, the matrix and its join with the queries all stay in place
    tokens = tokens.join(mixed, "token", "left_semi")
    matrix = tokens.groupBy("token", "gid", "block").agg(F.min("n").alias("min_n"), F.max("n").alias("max_n"), F.max(F.col("n") - F.col("pos")).alias("rest"))
    q = tokens.select("token", F.col("h").alias("q"), F.col("n").alias("qn"), F.col("gid").alias("qg"), (F.col("n") - F.col("pos")).alias("left"))
    smallest = F.greatest(F.col("min_n"), F.ceil(F.col("qn") * num / den))
    need = F.ceil((F.col("qn") + smallest) * num / F.lit(num + den))
    fits: Column = (F.col("qg") < F.col("gid")) & (F.col("max_n") * den >= F.col("qn") * num) & (F.col("qn") * den >= F.col("min_n") * num)
    pairs = q.join(matrix, "token").where(fits & (F.col("left") > need - shared) & (F.col("rest") > need - shared)).groupBy("q", "block").count().where(F.col("count") >= shared).select("q", "block")
    return pairs, member


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", k: int = 3, num: int = 90, den: int = 100) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row: links are sets with den * both >= num * either."""
    rows = docs.select(F.col(doc_id).cast("long").alias("id"), text_of(text).alias("text"))
    spark = docs.sparkSession
    with small_batches(spark, 1_000):
        return _near_duplicates(rows, k, num, den)


def _near_duplicates(rows: DataFrame, k: int, num: int, den: int) -> DataFrame:
    spark = rows.sparkSession
    least = next(n for n in range(1, den + 2) if den * n >= num * (n + 1))  # smaller sets can only link with equals
    shared = max(1, min(SHARED_FIRST, _ceil(num * (2 * least + 1), num + den)))
    first = written(_digests(rows, k), "digests")
    digests = first.where("cells is null").select("id", "n", "d1", "d2")
    counted = first.where("cells is not null").select(F.posexplode("cells").alias("cell", "c")).groupBy("cell").agg(F.sum("c").alias("c")).toArrow()
    cells = np.zeros(1 << CELL_BITS, np.int64)
    cells[counted["cell"].to_numpy()] = counted["c"].to_numpy()
    same = digests.where("n > 0").groupBy("n", "d1", "d2").agg(F.min("id").alias("rep"))
    reps = written(same, "representatives")
    ids = reps.where(F.col("n") >= least).select(F.col("rep").alias("id"), "d1")
    profiles = _profiles(rows, spark.sparkContext.broadcast(cells), k, num, den, least, shared)
    profiles = written(profiles.join(ids, ["id", "d1"]).dropDuplicates(["id", "d1"]).withColumn("id", _graph_node("id")), "profiles")

    leaders = written(_leader_pairs(profiles, num, den), "leader-pairs")
    with small_batches(spark):
        near = written(_leader_links(rows, leaders, k, num, den), "leader-links")
    release(spark)
    groups = written(components(near), "groups")
    pairs, held = _candidates(profiles, groups, num, den, shared)
    discard(profiles, leaders, groups)
    release(spark)
    pairs = written(pairs, "candidates")
    members = written(held.select("block", "h").join(pairs.select("block").distinct(), "block", "left_semi"), "block-members")
    discard(held)
    release(spark)
    with small_batches(spark):
        links = _group_links(rows, pairs, members, k, num, den)
    discard(pairs, members)
    release(spark)
    # an id with several texts ties their representatives together
    owned = digests.where((F.col("n") > 0) & (F.col("id") != NO_ID))
    several = owned.groupBy("id").agg(F.min("d1").alias("low"), F.max("d1").alias("high")).where("low < high").select("id")
    nodes = reps.withColumn("node", _graph_node("rep"))
    ties = owned.join(several, "id", "left_semi").distinct().join(nodes, ["n", "d1", "d2"]).select(F.col("id").alias("a"), F.col("node").alias("b"))
    found = written(components(near.unionByName(links).unionByName(ties)), "components")

    names = nodes.join(found, "node").groupBy("component").agg(F.min("rep").alias("name"))
    named = nodes.join(found, "node", "left").join(names, "component", "left").select("n", "d1", "d2", F.coalesce("name", "rep").alias("c"))
    out = digests.join(named, ["n", "d1", "d2"], "left").withColumn("c", F.coalesce("c", "id"))
    back = lambda c: F.when(F.col(c) != NO_ID, F.col(c))
    return out.select(back("id").alias("doc_id"), F.col("n").cast("long").alias("n_shingles"), back("c").alias("component_id"))


def one_of_each(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """``docs`` with one document of each group of near duplicates: the one of least id; rows without an id stay."""
    c = near_duplicates(docs, k=k, num=num, den=den).where("doc_id <> component_id").select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(c, docs["doc_id"] == c["_gone"], "left_anti")
