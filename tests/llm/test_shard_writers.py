"""Two writers of one shard store: nobody's rows or merges are lost."""

from concurrent.futures import ThreadPoolExecutor

from keyweave.llm.sharding import CommitConflict, ShardStore


def store(spark, root):
    return ShardStore(spark, f"file://{root}/store", target_bytes=40_000, fan_in=2, least_bytes=4_000)


def test_appends_beside_appends_and_compaction(spark, tmp_path):
    def rows(k):
        return spark.range(k * 100, k * 100 + 100).selectExpr("id AS doc_id", "cast(id AS string) AS text")

    def append(k):
        store(spark, tmp_path).append(rows(k))

    append(0)
    append(1)
    with ThreadPoolExecutor(4) as pool:
        work = [pool.submit(append, k) for k in range(2, 6)] + [pool.submit(store(spark, tmp_path).compact)]
        for w in work:
            w.result()
    s = store(spark, tmp_path)
    s.compact()
    assert sorted(r["doc_id"] for r in s.read().collect()) == list(range(600))
    assert not s.plan(s.manifest()["shards"])


def test_compaction_after_a_conflict(spark, tmp_path, monkeypatch):
    """An append that is committed during a merge stays, and so does the merge."""
    s, other = store(spark, tmp_path), store(spark, tmp_path)
    for k in range(2):
        s.append(spark.range(k * 10, k * 10 + 10))
    commit, late = s._commit, []

    def conflicted(old, shards, schema):
        if not late:
            late.append(other.append(spark.range(100, 110)))
        return commit(old, shards, schema)

    monkeypatch.setattr(s, "_commit", conflicted)
    m = s.compact()
    assert late and m["version"] > late[0]["version"]
    assert sorted(r["id"] for r in s.read().collect()) == [*range(20), *range(100, 110)]
    assert CommitConflict.__mro__[1] is RuntimeError
