"""The ten registered queries and what SQL can say of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyweave.llm._shared import table


def op1_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyweave import _tokenizer_assets

    from keyweave.llm import token_store as q

    return q.store_and_index(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), end_id=2)


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyweave.llm import secret_scan as q

    return q.digest(q.scan(table(spark, sf_dir, "documents").select("doc_id", "text")))


def op3_bpe_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyweave import _tokenizer_assets

    from keyweave.llm import bpe_automaton as q

    return q.digest(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op4_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyweave.llm import jaccard_join as q

    return q.near_duplicates(table(spark, sf_dir, "documents"), k=3, num=90, den=100)


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyweave.llm import substring_dedup as q

    return q.digest(table(spark, sf_dir, "documents"))


def op6_html_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyweave.llm import html_main_text as q

    return q.extract(table(spark, sf_dir, "pages"))


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyweave.llm import license_scan as q

    return q.scan(table(spark, sf_dir, "documents"))


def op8_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents arrive in four batches by doc_id; what is returned is read back from the last committed manifest."""
    from keyweave.llm import sharding as q
    from keyweave.llm._shared import shared_dir

    docs = table(spark, sf_dir, "documents")
    store = q.ShardStore(spark, shared_dir(spark, "shards"))
    for batch in q.arrivals(docs, "doc_id", 4):
        store.append(batch)
        store.compact()
    store.vacuum()
    return q.digest(store.read())


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyweave.llm import decontaminate as q

    return q.find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keyweave.llm import quality_rules as q

    judged = q.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return judged.select("doc_id", *[F.col("_stat")[c].alias(c) for c in q.BASE_COLUMNS], q.base_failed().alias("base_failed"), F.col("_kept").alias("kept"))


def queries() -> dict:
    return {k: v for k, v in globals().items() if k.startswith("op") and callable(v)}


_WORDS = r"[x FOR x IN regexp_split_to_array({}, '[\x20\x09-\x0D]+') IF x <> '']"

_JACCARD = f"""
WITH RECURSIVE w AS (
  SELECT doc_id, {_WORDS.format("translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} AS ws FROM documents),
g AS (
  SELECT DISTINCT doc_id, array_to_string(ws[p:p + 2], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS p FROM w WHERE len(ws) >= 3)
  UNION ALL SELECT doc_id, array_to_string(ws, ' ') FROM w WHERE len(ws) IN (1, 2)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
both_sides AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM g a JOIN g b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
link AS (SELECT x, y FROM both_sides JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= 90 * (nx.n + ny.n - c)),
near AS (SELECT x, y FROM link UNION ALL SELECT y, x FROM link),
reach AS (SELECT doc_id AS a, doc_id AS b FROM w UNION SELECT reach.a, near.y FROM reach JOIN near ON near.x = reach.b)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, min(reach.b) AS component_id FROM w LEFT JOIN n USING (doc_id) JOIN reach ON reach.a = w.doc_id GROUP BY w.doc_id, n.n"""

_SUBSTRINGS = f"""
WITH w AS (SELECT doc_id, {_WORDS.format("coalesce(text, '')")} AS ws FROM documents),
windows AS (SELECT doc_id, p, array_to_string(ws[p:p + 19], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 18)) AS p FROM w WHERE len(ws) >= 20)),
later AS (SELECT doc_id, p FROM (SELECT doc_id, p, row_number() OVER (PARTITION BY g ORDER BY doc_id, p) AS r FROM windows) WHERE r > 1),
gone AS (SELECT DISTINCT doc_id, p + k AS p FROM later, range(20) t(k)),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY p) AS body, count(*) AS n FROM
  (SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS p FROM w) t ANTI JOIN gone USING (doc_id, p) GROUP BY doc_id)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, (len(ws) - coalesce(kept.n, 0))::BIGINT AS n_removed, sha256(coalesce(body, '')) AS kept_sha256 FROM w LEFT JOIN kept USING (doc_id)"""


def oracle_sql() -> dict[str, str]:
    return {
        "op4_jaccard_join": _JACCARD,
        "op5_substring_dedup": _SUBSTRINGS,
        "op8_sharding": """
            SELECT doc_id, source, n_chars, length(coalesce(text, ''))::BIGINT AS text_chars, md5(coalesce(text, '')) AS text_md5
            FROM documents""",
    }
