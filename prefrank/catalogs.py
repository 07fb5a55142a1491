"""Relations with categorical attributes, as views on the given tables."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A dimension of at most so many rows is broadcast; larger ones are left to the optimiser.
DIMENSION_ROWS = 1_000_000


@dataclass(frozen=True)
class CatalogSpec:
    name: str
    attributes: tuple[str, ...]


PART = CatalogSpec("part_catalog", ("adj", "brand", "noun", "ptype", "sizeb"))
ORDERS = CatalogSpec("orders_wide", ("nation", "priority", "region", "segment", "status", "yr"))
DOCUMENTS = CatalogSpec("document_catalog", ("lang", "len", "quality", "source", "toxic"))
LINES = CatalogSpec("line_catalog", ("brand", "linestatus", "ptype", "returnflag", "shipyear", "supp_nation"))


def scan(spark: SparkSession, sf_dir: str, table: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return df.select(*columns) if columns else df


def join_broadcast(fact: DataFrame, dim: DataFrame, on: str, fixed: bool = False) -> DataFrame:
    """Inner join that broadcasts a dimension of fixed size (nations, regions) or, by the optimiser's own check, a small one."""
    return fact.join(F.broadcast(dim) if fixed else dim, on)


def bucketise(column: str, width: int) -> Column:
    return F.floor(F.col(column) / width).cast("string")


def catalog(spark: SparkSession, sf_dir: str, spec: CatalogSpec) -> DataFrame:
    """tid and the view's attributes as strings; a null is outside every domain."""
    if spec is PART:
        df = scan(spark, sf_dir, "part")
        words = F.split("p_name", " ")
        return df.select(F.col("p_partkey").alias("tid"), F.get(words, F.lit(0)).alias("adj"), F.col("p_brand").alias("brand"), F.get(words, F.lit(1)).alias("noun"), F.col("p_type").alias("ptype"), bucketise("p_size", 10).alias("sizeb"))
    if spec is DOCUMENTS:
        docs = scan(spark, sf_dir, "documents", "doc_id", "lang", "source", "n_chars")
        labels = scan(spark, sf_dir, "labels", "doc_id", "quality", "toxic")
        length = F.least(F.lit(4), F.floor(F.log10(F.col("n_chars") + 1))).cast("int").cast("string")
        return docs.join(labels, "doc_id").select(F.col("doc_id").alias("tid"), "lang", length.alias("len"), F.col("quality").cast("string").alias("quality"), "source", F.col("toxic").cast("string").alias("toxic"))
    nation = scan(spark, sf_dir, "nation")
    if spec is ORDERS:
        places = nation.join(F.broadcast(scan(spark, sf_dir, "region")), nation.n_regionkey == F.col("r_regionkey"))
        customers = scan(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_mktsegment").join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey"))
        wide = scan(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_orderdate", "o_orderpriority").join(customers, F.col("o_custkey") == F.col("c_custkey"))
        return wide.select(F.col("o_orderkey").alias("tid"), F.col("n_name").alias("nation"), F.col("o_orderpriority").alias("priority"), F.col("r_name").alias("region"), F.col("c_mktsegment").alias("segment"), F.col("o_orderstatus").alias("status"), F.year("o_orderdate").cast("string").alias("yr"))
    if spec is LINES:
        lines = scan(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag", "l_linestatus", "l_shipdate")
        suppliers = scan(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
        wide = lines.join(scan(spark, sf_dir, "part", "p_partkey", "p_brand", "p_type"), F.col("l_partkey") == F.col("p_partkey")).join(suppliers, F.col("l_suppkey") == F.col("s_suppkey"))
        tid = F.md5(F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").cast("binary"))
        return wide.select(tid.alias("tid"), F.col("p_brand").alias("brand"), F.col("l_linestatus").alias("linestatus"), F.col("p_type").alias("ptype"), F.col("l_returnflag").alias("returnflag"), F.year("l_shipdate").cast("string").alias("shipyear"), F.col("n_name").alias("supp_nation"))
    raise ValueError(f"no catalog is named {spec.name}")


def embedding_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(order_id, node_id, pos): each dimension of the vectors orders them all, largest first, ties by id."""
    from pyspark.sql import Window as W

    vectors = scan(spark, sf_dir, "embeddings", "vec_id", "embedding")
    flat = vectors.select(F.col("vec_id").alias("node_id"), F.posexplode("embedding").alias("order_id", "v"))
    rank = F.row_number().over(W.partitionBy("order_id").orderBy(F.desc("v"), "node_id"))
    return flat.select("order_id", "node_id", rank.cast("long").alias("pos"))


def event_choices(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_id, user_id, ts, event_type, item, daypart) of the events table."""
    events = scan(spark, sf_dir, "events", "event_id", "user_id", "ts", "event_type", "props").withColumn("ts", F.col("ts").cast("timestamp"))
    return events.select("event_id", "user_id", "ts", "event_type", F.get_json_object("props", "$.k").alias("item"), daypart("ts").alias("daypart"))


def daypart(ts: str) -> Column:
    h = F.hour(ts)
    return F.when(h < 6, "night").when(h < 12, "morning").when(h < 18, "afternoon").otherwise("evening")
