"""The agreement of an order with a class, from its evidenced pairs alone.

Pairs without evidence count no_evidence (one half) whichever way they stand, so the objective is that much for every pair
plus, for every evidenced pair, eff - no_evidence in the direction in which the order has it. With one half, an order and
its reverse sum to n(n-1)/2.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def agree(orders: DataFrame, edges: DataFrame, counts: DataFrame, no_evidence: float = 0.5) -> DataFrame:
    """(class_id, n, agree) of orders (class_id, sig_id, rank), edges with eff, and counts (sig_id, cnt)."""
    sized = orders.join(counts, "sig_id")
    totals = sized.groupBy("class_id").agg(F.sum("cnt").alias("n"))
    at = lambda end: sized.select("class_id", F.col("sig_id").alias(end), F.col("rank").alias(f"r_{end}"), F.col("cnt").alias(f"c_{end}"))
    placed = edges.join(at("src"), ["class_id", "src"]).join(at("dst"), ["class_id", "dst"])
    gain = F.col("c_src") * F.col("c_dst") * (F.when(F.col("r_src") < F.col("r_dst"), F.col("eff")).otherwise(1 - F.col("eff")) - no_evidence)
    gains = placed.groupBy("class_id").agg(F.sum(gain).alias("gain"))
    n = F.col("n")
    return totals.join(gains, "class_id", "left").select("class_id", "n", (n * (n - 1) / 2 * no_evidence + F.coalesce("gain", F.lit(0.0))).alias("agree"))


def agree_dense(orders: DataFrame, edges: DataFrame, counts: DataFrame, no_evidence: float = 0.5) -> DataFrame:
    """The same read literally: a sum over all pairs of a class's tuples, for small classes. Twins are pairs without evidence."""
    sized = orders.join(counts, "sig_id")
    far = sized.select("class_id", F.col("sig_id").alias("s2"), F.col("rank").alias("r2"), F.col("cnt").alias("c2"))
    pairs = sized.join(far, "class_id").where("rank < r2").withColumns({"src": F.least("sig_id", "s2"), "dst": F.greatest("sig_id", "s2")})
    share = F.when(F.col("eff").isNull(), no_evidence).when(F.col("sig_id") == F.col("src"), F.col("eff")).otherwise(1 - F.col("eff"))
    between = pairs.join(edges.select("class_id", "src", "dst", "eff"), ["class_id", "src", "dst"], "left").groupBy("class_id").agg(F.sum(share * F.col("cnt") * F.col("c2")).alias("between"))
    twins = F.sum(F.col("cnt") * (F.col("cnt") - 1) / 2) * no_evidence
    within = sized.groupBy("class_id").agg(F.sum("cnt").alias("n"), twins.alias("within"))
    return within.join(between, "class_id", "left").select("class_id", "n", (F.col("within") + F.coalesce("between", F.lit(0.0))).alias("agree"))


def ranked(nodes: DataFrame, *by) -> DataFrame:
    return nodes.withColumn("rank", F.row_number().over(W.partitionBy("class_id").orderBy(*by)))


def reverse(orders: DataFrame) -> DataFrame:
    last = F.max("rank").over(W.partitionBy("class_id"))
    return orders.withColumn("rank", last - F.col("rank") + 1)


def agree_ratio(orders: DataFrame, best: DataFrame, edges: DataFrame, counts: DataFrame) -> DataFrame:
    """(class_id, ratio) of two orders' agreements."""
    a, b = agree(orders, edges, counts), agree(best, edges, counts).select("class_id", F.col("agree").alias("best"))
    return a.join(b, "class_id").select("class_id", (F.col("agree") / F.col("best")).alias("ratio"))
