"""Positions: an ordered head of asserted signatures, then one bucket of all others.

Positions are kept doubled, so that the bucket's, n_head + (n - n_head) / 2, is an integer. A signature holds its first
tuple's position; its twins follow one by one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def heads_of(orders: DataFrame, sigs: DataFrame) -> DataFrame:
    """(order_id, sig_id, cnt, pos2, walk_pos) of the signatures that each order (class_id, sig_id, rank) asserts. In a head,
    sorted access meets a tuple at its position."""
    before = F.coalesce(F.sum("cnt").over(W.partitionBy("class_id").orderBy("rank").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    placed = orders.select("class_id", "sig_id", "rank").join(sigs.select("sig_id", "cnt"), "sig_id").withColumn("walk_pos", (before + 1).cast("long"))
    return placed.select(F.col("class_id").alias("order_id"), "sig_id", "cnt", (2 * F.col("walk_pos")).alias("pos2"), "walk_pos")


def buckets_of(heads: DataFrame, n: int) -> DataFrame:
    """(order_id, n_head, bucket2, entries): how many tuples and signatures a head has, and the doubled position of all others."""
    sizes = heads.groupBy("order_id").agg(F.sum("cnt").cast("long").alias("n_head"), F.count("*").alias("entries"))
    return sizes.select("order_id", "n_head", (2 * F.col("n_head") + (n - F.col("n_head"))).cast("long").alias("bucket2"), "entries")


def with_buckets(heads: DataFrame, buckets: DataFrame, sigs: DataFrame) -> DataFrame:
    """(order_id, sig_id, cnt, asserted, pos2) of every signature in every order: orders times signatures, for what needs them all."""
    every = buckets.select("order_id", "bucket2").join(sigs.select("sig_id", "cnt"))
    joined = every.join(heads.select("order_id", "sig_id", F.col("pos2").alias("head2")), ["order_id", "sig_id"], "left")
    return joined.select("order_id", "sig_id", "cnt", F.col("head2").isNotNull().alias("asserted"), F.coalesce("head2", "bucket2").cast("long").alias("pos2"))


def mixed_order(orders: DataFrame, sigs: DataFrame) -> DataFrame:
    """(order_id, sig_id, cnt, asserted, pos2) of every signature in every order (class_id, sig_id, rank)."""
    heads = heads_of(orders, sigs)
    n = sigs.agg(F.sum("cnt")).first()[0] or 0
    return with_buckets(heads, buckets_of(heads, n), sigs)


def with_walk(mixed: DataFrame, seed: str = "walk") -> DataFrame:
    """Adds walk_pos, the place in which sorted access meets a signature's first tuple: the head in order, the bucket shuffled."""
    w = W.partitionBy("order_id").orderBy(F.desc("asserted"), F.when(F.col("asserted"), F.col("pos2")), F.md5(F.concat_ws(":", F.lit(seed), "order_id", "sig_id").cast("binary")), "sig_id")
    return mixed.withColumn("walk_pos", (F.coalesce(F.sum("cnt").over(w.rowsBetween(W.unboundedPreceding, -1)), F.lit(0)) + 1).cast("long"))


def expand(mixed: DataFrame, tuples: DataFrame) -> DataFrame:
    """(order_id, tid, pos2) of tuples (tid, sig_id, twin)."""
    return mixed.join(tuples, "sig_id").select("order_id", "tid", (F.col("pos2") + F.when(F.col("asserted"), 2 * F.col("twin")).otherwise(0)).alias("pos2"))


def position_score2(pos2, n):
    """Twice the score n - position + 1."""
    return 2 * n - pos2 + 2
