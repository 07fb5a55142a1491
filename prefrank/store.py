"""Order stores on disk: lists for sorted access, ranks for random access, tuples by signature, and versions that readers
switch to at once.

Of an order only its head is stored, the signatures that it asserts; all others share the bucket's position, which is one
number an order.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from prefrank.order.mixed import buckets_of, heads_of, with_buckets, with_walk
from prefrank.session import materialise, shared_dir

LISTS = "sig_id int, cnt long, pos2 long, walk_pos long, order_id string"
RANKS = "sig_id int, ranks map<string,long>"
TUPLES = "tid {}, sig_id int, twin long"


def write_order_store(heads: DataFrame, path: str) -> None:
    """Lists (order_id, sig_id, cnt, pos2, walk_pos), one folder each, sorted by walk_pos: a prefix is a few row groups."""
    ranged = heads.select("order_id", "sig_id", "cnt", "pos2", "walk_pos").repartitionByRange("order_id", "walk_pos").sortWithinPartitions("order_id", "walk_pos")
    ranged.write.mode("overwrite").partitionBy("order_id").parquet(path)


def prefix_of(lists: DataFrame, reps: list[str], depth: int | None = None, after: int = 0) -> DataFrame:
    """The entries of some lists from beyond `after` to depth: folders are pruned by name, row groups by walk_pos."""
    lists = lists.where(F.col("order_id").isin(reps) & (F.col("walk_pos") > after))
    return lists if depth is None else lists.where(F.col("walk_pos") <= depth)


def write_rank_store(heads: DataFrame, path: str) -> None:
    """One row per signature with its positions in the heads that have it, sorted by sig_id, for lookups by key."""
    ranks = heads.groupBy("sig_id").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("order_id", "pos2")))).alias("ranks"))
    ranks.repartitionByRange("sig_id").sortWithinPartitions("sig_id").write.mode("overwrite").parquet(path)


def write_tuples(tuples: DataFrame, path: str) -> None:
    """Tuples (tid, sig_id, twin), first twins first: a top-k reads the few row groups that hold the first k."""
    tuples.repartitionByRange("twin", "sig_id").sortWithinPartitions("twin", "sig_id").write.mode("overwrite").parquet(path)


@dataclass
class OrderStore:
    """The stored orders over a relation's signatures: what every way to answer reads."""

    spark: SparkSession
    path: str
    n: int

    @classmethod
    def build(cls, orders: DataFrame, sigs: DataFrame, path: str | None = None) -> OrderStore:
        """Writes the orders (class_id, sig_id, rank) over sigs (sig_id, cnt, ...)."""
        spark = orders.sparkSession
        path = path or f"{shared_dir(spark)}/orders-{uuid.uuid4().hex}"
        n = int(sigs.agg(F.sum("cnt")).first()[0] or 0)
        heads = materialise(heads_of(orders, sigs), "heads")
        write_order_store(heads, f"{path}/lists")
        write_rank_store(heads, f"{path}/ranks")
        buckets_of(heads, n).coalesce(1).write.mode("overwrite").parquet(f"{path}/buckets")
        return cls(spark, path, n)

    def prefix(self, reps: list[str], depth: int | None = None, after: int = 0) -> DataFrame:
        """Sorted access."""
        return prefix_of(self.lists, reps, depth, after)

    @cached_property
    def lists(self) -> DataFrame:
        """The folders of all lists, found once: a store is never written again."""
        return self.spark.read.schema(LISTS).parquet(f"{self.path}/lists")

    @cached_property
    def heads(self) -> DataFrame:
        return self.lists.select("order_id", "sig_id", "cnt", "pos2", "walk_pos")

    @cached_property
    def ranks(self) -> DataFrame:
        """Random access: (sig_id, ranks)."""
        return self.spark.read.schema(RANKS).parquet(f"{self.path}/ranks")

    @cached_property
    def buckets(self) -> DataFrame:
        """(order_id, n_head, bucket2, entries): an order's asserted tuples and signatures, and the doubled position of all others."""
        return self.spark.read.schema("order_id string, n_head long, bucket2 long, entries long").parquet(f"{self.path}/buckets")

    @cached_property
    def bucket_rows(self) -> dict[str, tuple[int, int, int]]:
        """The same on the driver: a row an order."""
        return {r["order_id"]: (r["n_head"], r["bucket2"], r["entries"]) for r in self.buckets.collect()}

    @property
    def names(self) -> list[str]:
        return sorted(self.bucket_rows)

    def dense(self, sigs: DataFrame, names: list[str] | None = None) -> DataFrame:
        """(order_id, sig_id, cnt, asserted, pos2) of every signature in the named orders, made when asked for and not stored."""
        own, buckets = self.heads, self.buckets
        if names is not None:
            own, buckets = (x.where(F.col("order_id").isin(names)) for x in (own, buckets))
        return with_buckets(own, buckets, sigs)

    def walked(self, sigs: DataFrame, names: list[str] | None = None) -> DataFrame:
        """The same with walk_pos, buckets shuffled: the literal lists of sorted access."""
        return with_walk(self.dense(sigs, names))


def publish(store: OrderStore, root: str, version: int) -> OrderStore:
    """Write version v=<n> and only then the pointer, so that readers see the old store or the new one, never half."""
    path = f"{root}/v={version}"
    write_order_store(store.heads, f"{path}/lists")
    write_rank_store(store.heads, f"{path}/ranks")
    store.buckets.coalesce(1).write.mode("overwrite").parquet(f"{path}/buckets")
    store.spark.createDataFrame([(version, store.n)], "version int, n long").coalesce(1).write.mode("append").parquet(f"{root}/pointer")
    return OrderStore(store.spark, path, store.n)


def current(spark: SparkSession, root: str) -> OrderStore | None:
    """The latest published store."""
    last = spark.read.schema("version int, n long").parquet(f"{root}/pointer").orderBy(F.desc("version")).first()
    return None if last is None else OrderStore(spark, f"{root}/v={last['version']}", last["n"])


def read_preferences(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    """Raw statements (context array<string>, better, worse, source) from csv, json, orc, parquet or text files.

    csv holds the context's items joined by "&"; text has one statement a line: better > worse | context | source.
    """
    if fmt in ("json", "orc", "parquet"):
        return spark.read.schema("context array<string>, better string, worse string, source string").format(fmt).load(path)
    if fmt == "csv":
        raw = spark.read.schema("context string, better string, worse string, source string").option("header", True).csv(path)
    elif fmt == "text":
        part = lambda k: F.trim(F.regexp_extract("value", r"^([^>]*)>([^|]*)\|([^|]*)(?:\|(.*))?$", k))
        raw = spark.read.text(path).where("value like '%>%'").select(part(3).alias("context"), part(1).alias("better"), part(2).alias("worse"), part(4).alias("source"))
    else:
        raise ValueError(f"no reader for {fmt}")
    return raw.withColumn("context", F.filter(F.split(F.coalesce("context", F.lit("")), "&"), lambda x: x != ""))


def kept_tuples(tuples: DataFrame) -> DataFrame:
    """tuples written once for all queries, and read back."""
    spark = tuples.sparkSession
    path = f"{shared_dir(spark)}/tuples-{uuid.uuid4().hex}"
    write_tuples(tuples, path)
    return spark.read.schema(tuples.schema).parquet(path)


def positions(column: str = "pos2") -> Column:
    """A tuple's doubled position: twins follow one by one in a head and share the bucket's."""
    return F.col(column) + F.when(F.col("asserted"), 2 * F.col("twin")).otherwise(0)
