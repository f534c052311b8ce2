"""Ids, null among them, that carry several texts: every text links."""

from keyweave.llm import jaccard_join


def near(name, change, n=60):
    return " ".join(f"{name}{i}" if i != change else f"other{name}{change}" for i in range(n))


def test_every_text_of_an_id_links(spark):
    texts = "abcdefgh"
    rows = [(100, near(t, 5)) for t in texts] + [(i, near(t, 9)) for i, t in enumerate(texts, 200)]
    rows += [(1, near("z", 5)), (300, near("z", 5)), (300, near("y", 9)), (301, near("y", 30)), (400, near("x", 1))]
    got = jaccard_join.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), k=3, num=80, den=100).collect()
    want = {100: 100, **{i: 100 for i in range(200, 208)}, 1: 1, 300: 1, 301: 1, 400: 400}
    assert len(got) == len(rows) and all(r["component_id"] == want[r["doc_id"]] for r in got)


def test_texts_without_id_are_nodes_of_their_own(spark):
    texts = "abcdefgh"
    rows = [(None, near(t, 5)) for t in texts] + [(i, near(t, 9)) for i, t in enumerate(texts, 200)]
    rows += [(None, near("q", 5)), (None, near("q", 9, 61))]
    got = jaccard_join.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), k=3, num=80, den=100).collect()
    ids = sorted((r["doc_id"], r["component_id"]) for r in got if r["doc_id"] is not None)
    assert ids == [(i, i) for i in range(200, 208)]
    assert sorted((r["component_id"] for r in got if r["doc_id"] is None), key=str) == [*range(200, 208), None, None]
