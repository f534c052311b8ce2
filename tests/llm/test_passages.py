"""Benchmark passages that hold no whole segment, and what a hit takes with it."""

import random

import numpy as np

from keyweave.llm import decontaminate


def prose(rng, n, letters="abcdefghij klmnop"):
    return "".join(rng.choice(letters) for _ in range(n))


def found(index, *texts):
    data = np.frombuffer("".join(texts).encode(), np.uint8)
    return index.matches(data, np.cumsum([0, *map(len, texts)]))


def test_short_passages_at_any_offset():
    rng = random.Random(3)
    items = [(i, prose(rng, rng.randrange(60, 700))) for i in range(40)]
    index = decontaminate.Index(items)
    for trial in range(600):
        i, item = items[trial % 40]
        n = rng.randrange(decontaminate.PASSAGE, 61)
        at = rng.randrange(len(item) - n + 1)
        piece = item[at : at + n].upper() if trial % 2 else item[at : at + n]
        before = prose(rng, rng.randrange(200), "qrstuvwxyz ")
        got = found(index, "other text ", before + piece + prose(rng, 90, "qrstuvwxyz "))
        assert set(got) == {(1, i)}
        start, end, edits, segments = got[1, i]
        assert start <= 11 + len(before) and end >= 11 + len(before) + n and edits == 0 and segments


def test_replaced_bytes_and_borders():
    rng = random.Random(4)
    item = prose(rng, 400)
    index = decontaminate.Index([(7, item)])
    for at in range(0, 330, 7):
        piece = item[at : at + 70]
        assert found(index, "QRS " + piece[:34] + "#" + piece[35:] + " TUV")[0, 7][2] == 1
        assert not found(index, "QRS " + piece[:30] + "########" + piece[38:] + " TUV")
        # a passage that two texts share between them is in neither
        assert not found(index, "QRS " + piece[:35], piece[35:] + " TUV")


def test_clean_judges_each_row(spark):
    item = "the seventh bridge over the river was built of oak and iron in a single dry summer"
    rows = [(None, "x " + item, 1), (None, "a clean text", 2), (None, None, 3), (4, item, 4), (4, "another clean text", 5), (5, "", 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_chars long")
    left = decontaminate.clean(docs, spark.createDataFrame([(1, item)], "item_id long, text string"))
    assert left.columns == docs.columns and sorted(r["n_chars"] for r in left.collect()) == [2, 3, 5, 6]


def test_items_without_id(spark):
    rng = random.Random(6)
    first, second, third = (prose(rng, 90) for _ in range(3))
    bench = spark.createDataFrame([(None, first), (1, second), (None, second), (None, None), (None, third)], "item_id long, text string")
    docs = spark.createDataFrame([(10, "x " + first), (11, second), (12, "clean"), (13, third + " y"), (14, first + " " + third)], "doc_id long, text string")
    got = sorted((r["doc_id"], r["item_id"]) for r in decontaminate.find_contamination(docs, bench).collect())
    assert got == [(10, None), (11, 1), (13, None), (14, None), (14, None)]
    assert [r["doc_id"] for r in decontaminate.clean(docs, bench).collect()] == [12]


def test_short_items_and_exact_starts(spark):
    """Items under eight bytes match texts that are them; a region with bytes missing or added begins where its copy does."""
    bench = spark.createDataFrame([(1, "Yes"), (2, " no "), (3, "")], "item_id long, text string")
    docs = spark.createDataFrame([(1, "yes"), (2, "\n YES "), (3, "yes, but"), (4, "No"), (5, ""), (6, None)], "doc_id long, text string")
    got = {(r["doc_id"], r["item_id"], r["start"], r["end"]) for r in decontaminate.find_contamination(docs, bench).collect()}
    assert got == {(1, 1, 0, 3), (2, 1, 2, 5), (4, 2, 0, 2)}
    assert {r["doc_id"] for r in decontaminate.clean(docs.withColumn("_body", docs["text"]), bench).collect()} == {3, 5, 6}
    item = "the quick brown fox jumps over a lazy dog beside the quiet river bank at noon"
    for cut_at, head in ((10, "zzz "), (30, "y" * 17 + " ")):
        text = head + item[:cut_at] + item[cut_at + 3 :] + " and then some"
        rows = decontaminate.find_contamination(spark.createDataFrame([(9, text)], "doc_id long, text string"), spark.createDataFrame([(5, item)], "item_id long, text string")).collect()
        assert [(r["start"], r["end"]) for r in rows] == [(len(head), len(head) + len(item) - 3)]
