"""Measures of orders, clusterings and answers."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def jaccard(a: DataFrame, b: DataFrame, key: str = "tid") -> DataFrame:
    """(both, either, jaccard) of two answers as sets; two empty ones are alike."""
    x, y = a.select(key).distinct().withColumn("__a", F.lit(1)), b.select(key).distinct().withColumn("__b", F.lit(1))
    full = x.join(y, key, "full").agg(F.count("*").alias("either"), F.count(F.when(F.col("__a").isNotNull() & F.col("__b").isNotNull(), 1)).alias("both"))
    return full.select("both", "either", F.when(F.col("either") == 0, 1.0).otherwise(F.col("both") / F.col("either")).alias("jaccard"))


def jaccard_by_query(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    """(qid, jaccard) of two batches of answers (qid, rank, tid) cut at k."""
    x, y = (d.where(F.col("rank") <= k).groupBy("qid").agg(F.collect_set("tid").alias(n)) for d, n in ((a, "x"), (b, "y")))
    joined = x.join(y, "qid", "full").select("qid", F.coalesce("x", F.array().cast("array<bigint>")).alias("x"), F.coalesce("y", F.array().cast("array<bigint>")).alias("y"))
    return joined.select("qid", (F.size(F.array_intersect("x", "y")) / F.greatest(F.lit(1), F.size(F.array_union("x", "y")))).alias("jaccard"))


def storage(store: DataFrame) -> DataFrame:
    """(lists, cells): how many orders a store keeps, and how many positions."""
    return store.agg(F.count_distinct(F.col("order_id")).alias("lists"), F.count("*").alias("cells"))


def share_at_least(values: DataFrame, column: str, level: float) -> DataFrame:
    return values.agg(F.avg((F.col(column) >= level).cast("double")).alias("share"))


def repeat_stats(runs: DataFrame, by: list[str], value: str) -> DataFrame:
    """Mean over repeated runs with the half-width of its 95 % interval (normal)."""
    half = 1.96 * F.stddev_samp(value) / F.sqrt(F.count(value))
    return runs.groupBy(*by).agg(F.avg(value).alias("mean"), F.coalesce(half, F.lit(0.0)).alias("half_width"), F.count(value).alias("runs"))


def bounds_hold(footrule: DataFrame, kendall: DataFrame) -> DataFrame:
    """(i, k, f, t, holds): whether the Kendall distance is at most the footrule and at least half of it; f is doubled."""
    both = footrule.select("i", "k", F.col("d").alias("f")).join(kendall.select("i", "k", F.col("d").alias("t")), ["i", "k"])
    return both.withColumn("holds", (2 * F.col("t") <= F.col("f")) & (F.col("f") <= 4 * F.col("t")))


def triangles(dist: DataFrame) -> DataFrame:
    """(n, broken): how many triples of orders there are, and in how many a side is longer than the other two together."""
    both = dist.select("i", "k", "d").union(dist.select("k", "i", "d")).toDF("a", "b", "d")
    ab, bc, ac = both, both.toDF("b", "c", "e"), both.toDF("a", "c", "f")
    every = ab.join(bc, "b").join(ac, ["a", "c"]).where("a < c")
    return every.agg(F.count("*").alias("n"), F.count(F.when(F.col("d") + F.col("e") < F.col("f"), 1)).alias("broken"))


def cost_ratio(found: float, given: float) -> float:
    """The cost of a clustering over that of the one that made the data; 1 where both are 0."""
    return 1.0 if not given and not found else found / given if given else float("inf")


def grouping_rate(assigned: DataFrame, truth: DataFrame) -> DataFrame:
    """(rate): the share of pairs of orders that the clustering keeps together or apart as the truth (order_id, center) does."""
    own = assigned.select("order_id", "rep_id").join(truth, "order_id")
    cells = own.groupBy("rep_id", "center").agg(F.count("*").alias("c"))
    pairs = lambda c: c * (c - 1) / 2
    same = cells.agg(F.sum(pairs(F.col("c"))).alias("same"))
    by_rep = cells.groupBy("rep_id").agg(F.sum("c").alias("c")).agg(F.sum(pairs(F.col("c"))).alias("reps"))
    by_truth = cells.groupBy("center").agg(F.sum("c").alias("c")).agg(F.sum(pairs(F.col("c"))).alias("truths"), pairs(F.sum("c")).alias("all"))
    return same.crossJoin(by_rep).crossJoin(by_truth).select((1 + (2 * F.col("same") - F.col("reps") - F.col("truths")) / F.col("all")).alias("rate"))


def seconds_of(run: Callable[[], object]) -> float:
    began = time.perf_counter()
    run()
    return time.perf_counter() - began


def timed(run: Callable[[], object], repeats: int = 3) -> float:
    """Median seconds of some runs, after one that warms up."""
    run()
    took = sorted(seconds_of(run) for _ in range(repeats))
    return took[len(took) // 2]
