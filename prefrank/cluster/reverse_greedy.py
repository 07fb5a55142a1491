"""Representatives by reverse greedy: start from all orders and keep removing the one whose loss costs least."""

from __future__ import annotations

from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank.session import materialise

#: Cells of a distance matrix that may go to the driver; the DataFrame form takes over beyond.
MAX_CELLS = 4_000_000


def matrix_of(dist: DataFrame, names: list[str]) -> np.ndarray:
    at = {name: k for k, name in enumerate(names)}
    out = np.zeros((len(names), len(names)))
    for i, k, d in dist.select("i", "k", "d").toPandas().itertuples(index=False):
        out[at[i], at[k]] = out[at[k], at[i]] = d
    return out


def removal_order(d: np.ndarray, keep: int) -> list[int]:
    """Candidates left when `keep` remain. Each order remembers its two nearest candidates, so a removal's cost is the
    sum, over the orders whose nearest it is, of what the second nearest adds."""
    m = len(d)
    left = np.ones(m, bool)
    rows = np.arange(m)
    shown = d.astype(float).copy()
    first = shown.argmin(1)
    near = shown[rows, first]
    masked = shown.copy()
    masked[rows, first] = np.inf
    second = masked.argmin(1)
    far = masked[rows, second]
    while left.sum() > max(1, keep):
        loss = np.bincount(first, weights=far - near, minlength=m)
        out = int(np.where(left, loss, np.inf).argmin())
        left[out] = False
        shown[:, out] = np.inf
        hit = (first == out) | (second == out)
        own = shown[hit]
        first[hit] = own.argmin(1)
        near[hit] = own.min(1)
        own[np.arange(len(own)), first[hit]] = np.inf
        second[hit] = own.argmin(1)
        far[hit] = own.min(1)
    return np.flatnonzero(left).tolist()


def cluster_reverse_greedy(dist: DataFrame, names: list[str], count: int, max_cells: int = MAX_CELLS) -> list[str]:
    """Names of `count` representatives from distances (i, k, d); ties go to the smaller name."""
    names = sorted(names)
    if len(names) ** 2 > max_cells:
        return cluster_reverse_greedy_frames(dist, names, count)
    return [names[k] for k in removal_order(matrix_of(dist, names), count)]


def cluster_reverse_greedy_frames(dist: DataFrame, names: list[str], count: int, batch: int = 1) -> list[str]:
    """The same as rounds of DataFrame work over the matrix; batch > 1 removes that many cheapest candidates a round
    (approximate: their losses are summed as if they did not meet)."""
    spark = dist.sparkSession
    both = dist.select("i", "k", "d").union(dist.select("k", "i", "d")).union(spark.createDataFrame([(n, n, 0) for n in names], "i string, k string, d long"))
    both = materialise(both.toDF("order_id", "rep", "d"), "both")
    left = set(names)
    while len(left) > max(1, count):
        two = both.withColumn("r", F.row_number().over(W.partitionBy("order_id").orderBy("d", "rep"))).where("r <= 2")
        pair = two.groupBy("order_id").agg(F.min_by("rep", "r").alias("rep"), (F.max("d") - F.min("d")).alias("loss"))
        losses = both.select("rep").distinct().join(pair.groupBy("rep").agg(F.sum("loss").alias("loss")), "rep", "left").fillna(0, ["loss"])
        gone = [r["rep"] for r in losses.orderBy("loss", "rep").limit(min(batch, len(left) - count)).collect()]
        left -= set(gone)
        both = materialise(both.where(~F.col("rep").isin(gone)), "both")
    return sorted(left)


def cluster_exhaustive(d: np.ndarray, count: int) -> tuple[list[int], float]:
    """The best `count` representatives among the orders themselves, by trying all; for a dozen orders."""
    best = min(combinations(range(len(d)), count), key=lambda c: (d[:, list(c)].min(1).sum(), c))
    return list(best), float(d[:, list(best)].min(1).sum())
