"""Better representatives for groups that stay as they are."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank.cluster.distance import array_footrule, distance_to_set, pack_orders
from prefrank.order.potential import order_potential
from prefrank.session import local_rows, materialise

CONTINUOUS = ("median", "mean", "majority", "matching")


def assign(packed: DataFrame, reps: list[str]) -> DataFrame:
    """(order_id, rep_id, d) with each order at its nearest of the named representatives."""
    return distance_to_set(packed, packed.where(F.col("order_id").isin(reps)))


def assign_known(dist: DataFrame, names: list[str], reps: DataFrame) -> DataFrame:
    """(x, order_id, rep_id, d): the same from distances (i, k, d) that are known already, for every set x of
    representatives (x, rep_id) at once."""
    own = local_rows(dist.sparkSession, [(n, n, 0) for n in names], "i string, k string, d long")
    cells = dist.select("i", "k", "d").union(dist.select("k", "i", "d")).union(own).toDF("order_id", "rep_id", "d")
    best = cells.join(F.broadcast(reps), "rep_id").groupBy("x", "order_id").agg(F.min(F.struct("d", "rep_id")).alias("at"))
    return best.select("x", "order_id", "at.rep_id", "at.d")


def clustering_cost(assigned: DataFrame) -> int:
    return int(assigned.agg(F.sum("d")).first()[0] or 0)


def refine_discrete(assigned: DataFrame, dist: DataFrame) -> DataFrame:
    """(order_id, rep_id, d): every group's medoid becomes its representative; ties go to the smaller name."""
    both = dist.select("i", "k", "d").union(dist.select("k", "i", "d"))
    own = assigned.select(F.col("order_id").alias("i"), "rep_id")
    other = assigned.select(F.col("order_id").alias("k"), F.col("rep_id").alias("rep_k"))
    within = both.join(own, "i").join(other, "k").where("rep_id = rep_k")
    sums = own.join(within.groupBy("i").agg(F.sum("d").alias("s")), "i", "left").fillna(0, ["s"])
    medoid = sums.groupBy("rep_id").agg(F.min(F.struct("s", "i")).alias("m")).select("rep_id", F.col("m.i").alias("new_rep"))
    moved = own.join(medoid, "rep_id").select(F.col("i").alias("order_id"), F.col("new_rep").alias("rep_id"))
    cells = both.toDF("order_id", "rep_id", "d")
    return moved.join(cells, ["order_id", "rep_id"], "left").fillna(0, ["d"])


def majority_graph(own: DataFrame) -> DataFrame:
    """(rep_id, src, dst, eff), src < dst, of orders (order_id, rep_id, sig_id, pos2): the share of a group's orders that have
    src before dst; an order in which both are tied counts half."""
    near, far = own.select("order_id", "rep_id", F.col("sig_id").alias("src"), "pos2"), own.select("order_id", F.col("sig_id").alias("dst"), F.col("pos2").alias("far2"))
    before = F.when(F.col("pos2") < F.col("far2"), 1.0).when(F.col("pos2") == F.col("far2"), 0.5).otherwise(0.0)
    return near.join(far, "order_id").where("src < dst").groupBy("rep_id", "src", "dst").agg(F.avg(before).alias("eff"))


def refine_continuous(mixed: DataFrame, assigned: DataFrame, method: str = "median", order: Callable[..., DataFrame] = order_potential) -> DataFrame:
    """(order_id, sig_id, cnt, asserted, pos2): a fresh order for every group, named by its representative.

    median and mean sort the signatures by that of their positions in the group; majority makes the group's orders one
    preference graph, a pair's share being that of the orders that agree on it, and gives it to an ordering method (`order`;
    an approximation for the Kendall distance); matching solves the assignment problem
    of the footrule, exact for signatures of one tuple and small groups. A signature that no order of the group
    asserts stays in the bucket.
    """
    if method not in CONTINUOUS:
        raise ValueError(f"method is one of {CONTINUOUS}")
    own = mixed.join(assigned.select("order_id", "rep_id"), "order_id")
    if method in ("median", "mean"):
        score = F.percentile("pos2", F.lit(0.5)) if method == "median" else F.avg("pos2")
        by = own.groupBy("rep_id", "sig_id", "cnt").agg(F.max("asserted").alias("asserted"), score.alias("s"))
    elif method == "majority":
        heads = own.groupBy("rep_id", "sig_id", "cnt").agg(F.max("asserted").alias("asserted"))
        nodes = heads.where("asserted").select(F.col("rep_id").alias("class_id"), "sig_id")
        edges = majority_graph(own).withColumnRenamed("rep_id", "class_id")
        for end in ("src", "dst"):
            edges = edges.join(nodes.withColumnRenamed("sig_id", end), ["class_id", end], "left_semi")
        edges = materialise(edges.where("eff != 0.5"), "majority")
        counts = own.select("sig_id", "cnt").distinct()
        ranks = order(nodes, edges, counts).select(F.col("class_id").alias("rep_id"), "sig_id", F.col("rank").cast("double").alias("s"))
        by = heads.join(ranks, ["rep_id", "sig_id"], "left")
    else:
        by = own.groupBy("rep_id").applyInPandas(_matched, "rep_id string, sig_id int, cnt long, asserted boolean, s double")
    return positioned(by.withColumn("s", F.round("s", 6)))


def positioned(by: DataFrame) -> DataFrame:
    """Mixed orders from a score s to sort by (ascending, ties by sig_id) and whether a signature is in the head."""
    w = W.partitionBy("rep_id").orderBy(F.desc("asserted"), "s", "sig_id").rowsBetween(W.unboundedPreceding, -1)
    whole = W.partitionBy("rep_id")
    before = F.coalesce(F.sum("cnt").over(w), F.lit(0))
    n_head, n = F.sum(F.when(F.col("asserted"), F.col("cnt")).otherwise(0)).over(whole), F.sum("cnt").over(whole)
    pos2 = F.when(F.col("asserted"), 2 * (before + 1)).otherwise(2 * n_head + (n - n_head))
    return by.select(F.col("rep_id").alias("order_id"), "sig_id", "cnt", "asserted", pos2.cast("long").alias("pos2"))


def _matched(own: pd.DataFrame) -> pd.DataFrame:
    """Minimum-cost assignment of signatures to positions, by augmenting paths."""
    table = own.pivot(index="sig_id", columns="order_id", values="pos2")
    ids, g = table.index.to_numpy(), len(table)
    cost = np.abs(table.to_numpy()[:, None, :] - 2 * np.arange(1, g + 1)[None, :, None]).sum(2).astype(float)
    place = assignment(cost)
    first = own.groupby("sig_id").agg(cnt=("cnt", "first"), asserted=("asserted", "max")).loc[ids]
    return pd.DataFrame({"rep_id": own["rep_id"].iloc[0], "sig_id": ids, "cnt": first["cnt"].to_numpy(), "asserted": first["asserted"].to_numpy(), "s": place.astype(float)})


def assignment(cost: np.ndarray) -> np.ndarray:
    """The column of each row in a cheapest perfect matching (potentials and shortest augmenting paths)."""
    n = len(cost)
    u, v, match = np.zeros(n + 1), np.zeros(n + 1), np.zeros(n + 1, int)
    for row in range(1, n + 1):
        match[0], at = row, 0
        best, came, used = np.full(n + 1, np.inf), np.zeros(n + 1, int), np.zeros(n + 1, bool)
        while match[at]:
            used[at] = True
            slack = cost[match[at] - 1] - u[match[at]] - v[1:]
            better = ~used[1:] & (slack < best[1:])
            best[1:][better], came[1:][better] = slack[better], at
            step = int(np.where(used[1:], np.inf, best[1:]).argmin()) + 1
            delta = best[step]
            u[match[used]] += delta
            v[used] -= delta
            best[~used] -= delta
            at = step
        while at:
            match[at] = match[came[at]]
            at = came[at]
    out = np.empty(n, int)
    out[match[1:] - 1] = np.arange(n)
    return out


def refined_assignment(mixed: DataFrame, assigned: DataFrame, fresh: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(assignment, orders) with each group's fresh order where it lowers the group's cost, else with its old one."""
    packed, new = pack_orders(mixed), pack_orders(fresh)
    row = F.struct("pos2", "head", "cnt")
    cells = assigned.join(packed.select("order_id", row.alias("a")), "order_id").join(F.broadcast(new.select(F.col("order_id").alias("rep_id"), row.alias("b"))), "rep_id")
    cells = cells.select("order_id", "rep_id", "d", array_footrule("a", "b").alias("d_new"))
    better = cells.groupBy("rep_id").agg((F.sum("d_new") < F.sum("d")).alias("better"))
    after = cells.join(better, "rep_id").select("order_id", "rep_id", F.when(F.col("better"), F.col("d_new")).otherwise(F.col("d")).alias("d"))
    won = better.where("better").select(F.col("rep_id").alias("order_id"))
    lost = better.where("not better").select(F.col("rep_id").alias("order_id"))
    orders = fresh.join(won, "order_id", "left_semi").unionByName(mixed.join(lost, "order_id", "left_semi").select(fresh.columns))
    return after, orders
