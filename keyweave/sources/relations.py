"""Relations with fixed schemas, derived link relations, other formats, and sinks."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from keyweave.functions.text import KeywordQuery, with_mask
from keyweave.plans.networks import Network, generate_networks
from keyweave.plans.schema_graph import SchemaGraph

#: Fixed schemas of the stored tables (columns that the search may need).
SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "events": "event_id long, ts timestamp, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
}
LINEITEM_ORDER = [c.strip().split(" ")[0] for c in SCHEMAS["lineitem"].split(",")]


def scratch_dir(spark: SparkSession) -> str:
    """A fresh folder under ``spark.checkpoint.dir``, which driver and executors share; on one machine a temporary one will do."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = "file://" + tempfile.mkdtemp(prefix="keyweave-")
    return f"{base.rstrip('/')}/search-{uuid.uuid4().hex}"


def load_relation(spark: SparkSession, path: str, name: str, fmt: str = "parquet", **options) -> DataFrame:
    """A stored table under its fixed schema. Parquet time columns keep the type they were written with."""
    if fmt == "parquet":
        found = spark.read.parquet(f"{path}/{name}.parquet")
        return found.select(*[F.col(c.strip().split(" ")[0]) for c in SCHEMAS[name].split(",")]) if name in SCHEMAS else found
    reader = spark.read.format(fmt).options(**options)
    if name in SCHEMAS and fmt != "text":
        reader = reader.schema(SCHEMAS[name])
    return reader.load(f"{path}/{name}")


def load_jdbc(spark: SparkSession, url: str, table: str, partition_column: str, lower: int, upper: int, partitions: int, **options) -> DataFrame:
    """A relational table read in parallel ranges of an integer key."""
    return spark.read.jdbc(url, table, column=partition_column, lowerBound=lower, upperBound=upper, numPartitions=partitions, properties=options)


def register_views(spark: SparkSession, path: str) -> None:
    for name in SCHEMAS:
        spark.read.parquet(f"{path}/{name}.parquet").createOrReplaceTempView(name)


#: Order keys of one range and ranges of one span, in ``lineitem_keyed``; ids of one range in ``doclink_table``.
RANGE = 4096


def _before(sizes: DataFrame, key: str, n: str) -> DataFrame:
    """(key, _before): the sum of ``n`` over all lower keys, nulls last. Keys are summed inside spans of RANGE and over spans, so one task sees a 4096th of them."""
    span = F.floor(F.col(key) / RANGE)
    up = W.partitionBy("_span").orderBy(F.col(key).asc_nulls_last()).rowsBetween(W.unboundedPreceding, -1)
    inside = sizes.withColumn("_span", span).withColumn("_inside", F.coalesce(F.sum(n).over(up), F.lit(0)))
    spans = sizes.groupBy(span.alias("_span")).agg(F.sum(n).alias("_total"))
    lower = F.coalesce(F.sum("_total").over(W.orderBy(F.col("_span").asc_nulls_last()).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    spans = spans.select(F.col("_span").alias("_s"), lower.alias("_lower"))
    return inside.join(spans, F.col("_span").eqNullSafe(F.col("_s"))).select(F.col(key).alias("_key"), (F.col("_inside") + F.col("_lower")).alias("_before"))


def lineitem_keyed(lineitem: DataFrame) -> DataFrame:
    """``l_lineid``: row number over all columns in declared order (nulls last), since the table has no key of its own.

    The numbers are dealt in two steps - rank inside ranges of the order key, plus the rows of all
    lower ranges - so no task ever sorts the whole table. Rows without an order key are the last range.
    """
    rows = lineitem.withColumn("_range", F.floor(F.col("l_orderkey") / RANGE))
    before = _before(rows.groupBy("_range").agg(F.count("*").alias("_n")), "_range", "_n")
    ranked = rows.withColumn("_rank", F.row_number().over(W.partitionBy("_range").orderBy(*[F.col(c).asc_nulls_last() for c in LINEITEM_ORDER])))
    return ranked.join(before, F.col("_range").eqNullSafe(F.col("_key"))).withColumn("l_lineid", (F.col("_before") + F.col("_rank")).cast("long")).drop("_range", "_rank", "_before", "_key")


def source_table(documents: DataFrame) -> DataFrame:
    """(src_id, source): dense rank of the distinct sources (few by nature)."""
    return documents.select("source").distinct().select(F.row_number().over(W.orderBy("source")).cast("long").alias("src_id"), "source")


def writes_table(documents: DataFrame) -> DataFrame:
    """(w_id, src_id, doc_id): who wrote which document."""
    return documents.select("doc_id", "source").join(F.broadcast(source_table(documents)), "source").select(F.col("doc_id").alias("w_id"), "src_id", "doc_id")


def doclink_table(documents: DataFrame) -> DataFrame:
    """(link_id, prev_doc, next_doc): each document and its successor by doc_id in the same source.

    Successors are found inside ranges of ids; the last document of a range goes on with the first
    of the source's next range, so a large source is not one task's work. Rows without an id are no documents.
    """
    rows = documents.select("doc_id", "source").where("doc_id is not null").withColumn("_range", F.floor(F.col("doc_id") / RANGE))
    after = F.lead("doc_id").over(W.partitionBy("source", "_range").orderBy("doc_id"))
    firsts = rows.groupBy("source", "_range").agg(F.min("doc_id").alias("_first"))
    following = firsts.select(F.col("source").alias("_s"), F.col("_range").alias("_r"), F.lead("_first").over(W.partitionBy("source").orderBy("_range")).alias("_following"))
    linked = rows.withColumn("_after", after).join(following, F.col("source").eqNullSafe(F.col("_s")) & (F.col("_range") == F.col("_r")))
    linked = linked.withColumn("next_doc", F.coalesce("_after", "_following")).where("next_doc is not null")
    return linked.select(F.col("doc_id").alias("link_id"), F.col("doc_id").alias("prev_doc"), "next_doc")


_derived: dict[tuple, str] = {}


def _once(spark: SparkSession, path: str, table: str, name: str, make) -> DataFrame:
    """A derived relation, stored below ``spark.checkpoint.dir`` by the first who asks for it (and again if its table changed); without that folder it is made anew."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        return make()
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/{table}.parquet")
    changed = at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).getModificationTime()
    key = (spark.sparkContext.applicationId, path, name, changed)
    if key not in _derived:
        out = f"{base.rstrip('/')}/derived-{name}-{uuid.uuid4().hex}"
        make().write.parquet(out)
        _derived[key] = out
    return spark.read.parquet(_derived[key])


def load_graph_relation(spark: SparkSession, path: str, graph: SchemaGraph, name: str) -> DataFrame:
    """A relation of a graph, derived ones included."""
    if graph.name == "documents" and name != "documents":
        derive = {"source": source_table, "writes": writes_table, "doclink": doclink_table}[name]
        return _once(spark, path, "documents", name, lambda: derive(load_relation(spark, path, "documents")))
    if name == "lineitem":
        return _once(spark, path, "lineitem", "lineitem", lambda: lineitem_keyed(load_relation(spark, path, "lineitem")))
    return load_relation(spark, path, name)


def masked_relations(spark: SparkSession, path: str, graph: SchemaGraph, query: KeywordQuery, mode: str = "token", lists: DataFrame | None = None) -> dict[str, DataFrame]:
    """Every relation as (tid, foreign keys, kw_mask). lists: (relation, tid, kw_mask) of the tuples that hold a word; then no text is read."""
    out = {}
    for r in graph.relations:
        rows = load_graph_relation(spark, path, graph, r.name)
        if lists is None or not r.text:
            out[r.name] = with_mask(rows, r.key, r.fks, r.text, query, mode)
            continue
        hits = lists.where(F.col("relation") == r.name).select("tid", F.col("kw_mask").alias("_mask"))
        keys = rows.select(F.col(r.key).cast("long").alias("tid"), *[F.col(f).cast("long").alias(f) for f in r.fks])
        out[r.name] = keys.join(hits, "tid", "left").withColumn("kw_mask", F.coalesce("_mask", F.lit(0))).drop("_mask")
    return out


# -- sinks ------------------------------------------------------------------------------------------


def write_bucketed(rows: DataFrame, column: str, table: str, buckets: int = 32) -> DataFrame:
    """A saved table whose later joins on ``column`` need no shuffle."""
    rows.write.bucketBy(buckets, column).sortBy(column).mode("overwrite").saveAsTable(table)
    return rows.sparkSession.table(table)


def save_catalog(spark: SparkSession, networks: list[Network], path: str) -> None:
    """Networks of one (graph, m, t_max, mode), so that enumeration runs once."""
    rows = [(i, n.size, n.key, [f"{rel}:{mask}" for rel, mask in n.nodes], n.to_json()) for i, n in enumerate(networks)]
    spark.createDataFrame(rows, "network_id int, size int, canon string, labels array<string>, network string").write.mode("overwrite").parquet(path)


def load_catalog(spark: SparkSession, path: str, present: dict[str, set[int]] | None = None) -> list[Network]:
    """Saved networks in their order; with ``present`` (masks with tuples, by relation) only those without an empty tuple set reach the driver."""
    saved = spark.read.parquet(path)
    if present is not None:
        labels = [f"{rel}:{mask}" for rel, masks in sorted(present.items()) for mask in sorted(masks)]
        saved = saved.where(F.size(F.array_except("labels", F.array(*map(F.lit, labels)) if labels else F.array().cast("array<string>"))) == 0)
    return [Network.from_json(r["network"]) for r in saved.select("network_id", "network").orderBy("network_id").collect()]


def _catalog_path(root: str, graph: str, m: int, t_max: int, label_mode: str) -> str:
    return f"{root.rstrip('/')}/{graph}-m{m}-t{t_max}-{label_mode}"


def store_catalog(spark: SparkSession, root: str, graph: SchemaGraph, m: int, t_max: int, label_mode: str = "complete") -> int:
    """Enumerate offline, for any words: the networks of m keywords go to the catalog below ``root``. Gives their number."""
    networks = generate_networks(graph, m, t_max, label_mode)
    save_catalog(spark, networks, _catalog_path(root, graph.name, m, t_max, label_mode))
    return len(networks)


def catalog_networks(spark: SparkSession, root: str, graph: str, m: int, t_max: int, label_mode: str, present: dict[str, set[int]]) -> list[Network]:
    return load_catalog(spark, _catalog_path(root, graph, m, t_max, label_mode), present)


def save_answers(answers: DataFrame, path: str) -> None:
    answers.write.mode("overwrite").partitionBy("size").parquet(path)
