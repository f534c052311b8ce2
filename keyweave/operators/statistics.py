"""Sizes, selectivities and the inverted list that planning needs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from keyweave.functions.text import STOP_WORDS, KeywordQuery, joined_text, tokens
from keyweave.plans.cost import Statistics
from keyweave.plans.schema_graph import SchemaGraph
from keyweave.sources.relations import load_graph_relation, scratch_dir


def tuple_set_sizes(masked: dict[str, DataFrame]) -> DataFrame:
    """(relation, kw_mask, n): at most 2**m rows for each relation."""
    parts = [df.groupBy("kw_mask").agg(F.count("*").alias("n")).select(F.lit(name).alias("relation"), "kw_mask", "n") for name, df in masked.items()]
    return reduce(DataFrame.unionByName, parts)


def keyword_counts(masked: DataFrame, query: KeywordQuery) -> DataFrame:
    """(keyword, n, total): rows that contain a keyword, whatever else they contain."""
    counts = [F.sum(F.when(F.col("kw_mask").bitwiseAND(F.lit(1 << i)) > 0, 1).otherwise(0)).alias(f"k{i}") for i in range(query.m)]
    one = masked.agg(F.count("*").alias("total"), *counts)
    pairs = F.explode(F.array(*[F.struct(F.lit(w).alias("keyword"), F.coalesce(f"k{i}", F.lit(0)).cast("long").alias("n")) for i, w in enumerate(query.words)]))
    return one.select("total", pairs.alias("p")).select("p.keyword", "p.n", "total")


def keyword_selectivity(masked: dict[str, DataFrame], graph: SchemaGraph, query: KeywordQuery) -> DataFrame:
    """(relation, keyword, n, total, sel) for the relations with text."""
    parts = [keyword_counts(masked[r], query).select(F.lit(r).alias("relation"), "keyword", "n", "total") for r in graph.text_relations()]
    return reduce(DataFrame.unionByName, parts).withColumn("sel", F.when(F.col("total") > 0, F.col("n") / F.col("total")).otherwise(F.lit(0.0)))


def token_index(spark: SparkSession, path: str, graph: SchemaGraph, relations: list[str] | None = None) -> DataFrame:
    """(relation, token, tid): the inverted list of all text relations; store it partitioned by relation, bucketed by token."""
    parts = []
    for name in relations or graph.text_relations():
        r = graph.relation(name)
        rows = load_graph_relation(spark, path, graph, name)
        parts.append(rows.select(F.lit(name).alias("relation"), F.col(r.key).cast("long").alias("tid"), F.explode(F.array_distinct(tokens(joined_text(r.text)))).alias("token")))
    return reduce(DataFrame.unionByName, parts).select("relation", "token", "tid")


#: Buckets of a stored inverted list, by token hash.
TOKEN_BUCKETS = 64


def _bucket(token) -> Column:
    return F.pmod(F.xxhash64(token), F.lit(TOKEN_BUCKETS)).cast("int")


def build_token_index(spark: SparkSession, path: str, graph: SchemaGraph, out: str) -> None:
    """Store the inverted list partitioned by relation and token hash, sorted by token: a word's lists are read by partition and row-group pruning.

    A token of very many tuples is spread over as many files as its rows fill (partitions are rebalanced by size).
    """
    index = token_index(spark, path, graph).withColumn("bucket", _bucket(F.col("token")))
    index.hint("rebalance", "relation", "bucket").sortWithinPartitions("relation", "bucket", "token").write.partitionBy("relation", "bucket").parquet(out)


def token_lists(index: DataFrame, words) -> DataFrame:
    """(relation, token, tid) of some words from a stored inverted list."""
    words = sorted(set(words))
    buckets = sorted({r[0] for r in index.sparkSession.createDataFrame([(w,) for w in words], "w string").select(_bucket(F.col("w"))).collect()})
    return index.where(F.col("bucket").isin(buckets) & F.col("token").isin(words)).select("relation", "token", "tid")


def token_masks(index: DataFrame, query: KeywordQuery) -> DataFrame:
    """(relation, tid, kw_mask) of the tuples that hold a word of the query."""
    bits = F.create_map(*[F.lit(x) for i, w in enumerate(query.words) for x in (w, 1 << i)])
    return token_lists(index, query.words).groupBy("relation", "tid").agg(F.bit_or(F.try_element_at(bits, F.col("token"))).cast("int").alias("kw_mask"))


def document_frequencies(index: DataFrame) -> DataFrame:
    return index.groupBy("relation", "token").agg(F.count("*").alias("df"))


def stored_frequencies(spark: SparkSession, path: str, graph: SchemaGraph, relation: str) -> DataFrame:
    """(token, df) of one relation, tokenized once and stored: one row for each different token."""
    out = f"{scratch_dir(spark)}/frequencies"
    document_frequencies(token_index(spark, path, graph, [relation])).select("token", "df").write.parquet(out)
    return spark.read.parquet(out)


def selectivity_classes(frequencies: DataFrame, total: int, least_letters: int = 3) -> DataFrame:
    """(token, df, sel, class): fifths of the largest selectivity, words of letters only, stop words left out.

    The frequencies are read twice, for their maximum and for the classes: store them first where they are costly.
    """
    words = frequencies.where(F.col("token").rlike(f"^\\p{{L}}{{{least_letters},}}$") & ~F.col("token").isin(STOP_WORDS))
    top = words.agg(F.max("df")).first()[0]
    sel = F.col("df") / F.lit(total)
    cls = F.greatest(F.lit(1), F.least(F.lit(5), F.ceil(F.col("df") * 5 / F.lit(top))))
    return words.select("token", "df", sel.alias("sel"), cls.cast("int").alias("class"))


def class_words(classes: DataFrame, per_class: int) -> dict[int, list[str]]:
    """The first words of each class, those nearest its upper end first, ties by spelling."""
    from pyspark.sql import Window as W

    ranked = classes.withColumn("_r", F.row_number().over(W.partitionBy("class").orderBy(F.desc("df"), "token"))).where(F.col("_r") <= per_class)
    out: dict[int, list[str]] = {}
    for r in ranked.orderBy("class", "_r").collect():
        out.setdefault(r["class"], []).append(r["token"])
    return out


def edge_selectivity(spark: SparkSession, path: str, graph: SchemaGraph) -> DataFrame:
    """(child, column, parent, join_rows, parent_rows, child_rows, sel) of every foreign key."""
    parts = []
    for e in graph.edges:
        parent = load_graph_relation(spark, path, graph, e.parent).select(F.col(graph.relation(e.parent).key).cast("long").alias("k"))
        child = load_graph_relation(spark, path, graph, e.child).select(F.col(e.child_col).cast("long").alias("k"))
        per_key = parent.groupBy("k").agg(F.count("*").alias("p")).join(child.groupBy("k").agg(F.count("*").alias("c")), "k", "full_outer")
        p, c = F.coalesce("p", F.lit(0)), F.coalesce("c", F.lit(0))
        # rows with null keys are counted in the sizes and match nothing
        one = per_key.agg(F.sum(F.when(F.col("k").isNotNull(), p * c).otherwise(0)).alias("join_rows"), F.sum(p).alias("parent_rows"), F.sum(c).alias("child_rows"))
        parts.append(one.select(F.lit(e.child).alias("child"), F.lit(e.child_col).alias("column"), F.lit(e.parent).alias("parent"), "join_rows", "parent_rows", "child_rows"))
    all_edges = reduce(DataFrame.unionByName, parts)
    return all_edges.withColumn("sel", F.when((F.col("parent_rows") > 0) & (F.col("child_rows") > 0), F.col("join_rows") / F.col("parent_rows") / F.col("child_rows")).otherwise(F.lit(0.0)))


def validate_graph(spark: SparkSession, path: str, graph: SchemaGraph) -> DataFrame:
    """(child, column, orphans, null_refs, duplicate_keys): all zero for a valid foreign key."""
    parts = []
    for e in graph.edges:
        key = graph.relation(e.parent).key
        parent = load_graph_relation(spark, path, graph, e.parent).select(F.col(key).cast("long").alias("k"))
        child = load_graph_relation(spark, path, graph, e.child).select(F.col(e.child_col).cast("long").alias("k"))
        orphans = child.where("k is not null").join(parent, "k", "left_anti").agg(F.count("*").alias("orphans"))
        nulls = child.where("k is null").agg(F.count("*").alias("null_refs"))
        twice = parent.groupBy("k").count().where("count > 1").agg(F.count("*").alias("duplicate_keys"))
        name = (F.lit(e.child).alias("child"), F.lit(e.child_col).alias("column"))
        parts += [one.select(*name, *[(F.col(c) if c in one.columns else F.lit(0).cast("long")).alias(c) for c in ("orphans", "null_refs", "duplicate_keys")]) for one in (orphans, nulls, twice)]
    return reduce(DataFrame.unionByName, parts).groupBy("child", "column").agg(*[F.sum(c).alias(c) for c in ("orphans", "null_refs", "duplicate_keys")])


def infer_edges(spark: SparkSession, path: str, graph: SchemaGraph) -> DataFrame:
    """(child, column, parent, covered): share of a foreign-key column's values found among each relation's keys, a proposal of edges."""
    parts = []
    for r in graph.relations:
        for f in r.fks:
            values = load_graph_relation(spark, path, graph, r.name).select(F.col(f).cast("long").alias("k")).where("k is not null").distinct()
            for p in graph.relations:
                if p.name != r.name:
                    keys = load_graph_relation(spark, path, graph, p.name).select(F.col(p.key).cast("long").alias("k"), F.lit(1).alias("hit"))
                    parts.append(values.join(keys, "k", "left").agg(F.avg(F.coalesce("hit", F.lit(0))).alias("covered")).select(F.lit(r.name).alias("child"), F.lit(f).alias("column"), F.lit(p.name).alias("parent"), "covered"))
    return reduce(DataFrame.unionByName, parts)


def measured(spark: SparkSession, path: str, graph: SchemaGraph, query: KeywordQuery, masked: dict[str, DataFrame], valid_keys: bool = True) -> Statistics:
    """Statistics for planning: one aggregate over the masked relations; a valid foreign key's selectivity is 1 / |parent|."""
    sets = {(r["relation"], r["kw_mask"]): r["n"] for r in tuple_set_sizes(masked).collect()}
    rows = {r.name: sum(n for (rel, _), n in sets.items() if rel == r.name) for r in graph.relations}
    keyword = {
        (r, i): (sum(n for (rel, mask), n in sets.items() if rel == r and mask >> i & 1) / rows[r] if rows[r] else 0.0)
        for r in graph.text_relations() for i in range(query.m)
    }
    if valid_keys:
        edge = {(e.child, e.child_col): 1 / rows[e.parent] if rows[e.parent] else 0.0 for e in graph.edges}
    else:
        edge = {(r["child"], r["column"]): r["sel"] for r in edge_selectivity(spark, path, graph).collect()}
    return Statistics(rows, keyword, edge, sets)
