"""Greedy orders by potential: always place next what is preferred most to what is left, net of the reverse."""

from __future__ import annotations

from itertools import permutations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefrank.order.agree import ranked
from prefrank.order.markov import dense
from prefrank.session import materialise


MAX_NODES = 6000  # of a class that one task orders: a matrix of some 300 MB
NOTHING = pd.DataFrame({"class_id": pd.Series(dtype="object"), "sig_id": pd.Series(dtype="int32"), "rank": pd.Series(dtype="int32")})


def by_potential(cnt: np.ndarray, eff: np.ndarray) -> np.ndarray:
    """Positions in the order of placement; ties by position."""
    gain = (eff - eff.T) * cnt[None, :]
    potential, placed, out = gain.sum(1), np.zeros(len(cnt), bool), []
    for _ in range(len(cnt)):
        best = int(np.where(placed, -np.inf, np.round(potential, 9)).argmax())
        out.append(best)
        placed[best] = True
        potential = potential - gain[:, best]
    return np.array(out)


def order_potential(nodes: DataFrame, edges: DataFrame, counts: DataFrame, max_nodes: int = MAX_NODES, batch: int = 16) -> DataFrame:
    """(class_id, sig_id, rank): exact sequential greedy, each class of up to max_nodes signatures in one task.

    A task holds a square matrix of its class, so larger classes go to the batched form instead. (Pairs without evidence
    add nothing to a potential, whatever they count.)
    """
    sizes = materialise(nodes.groupBy("class_id").agg(F.count("*").alias("g")).where(F.col("g") > max_nodes).select("class_id"), "large")
    if sizes.limit(1).count():
        small, large = (order(nodes.join(sizes, "class_id", how), edges.join(sizes, "class_id", how)) for how, order in (("left_anti", lambda a, b: order_potential(a, b, counts, max_nodes, batch)), ("left_semi", lambda a, b: order_potential_batched(a, b, counts, batch))))
        return small.select("class_id", "sig_id", "rank").union(large.select("class_id", "sig_id", "rank"))

    def run(key: tuple, own: pd.DataFrame, pairs: pd.DataFrame) -> pd.DataFrame:
        if not len(own):
            return NOTHING
        ids, cnt, eff, _ = dense(own, pairs)
        return pd.DataFrame({"class_id": key[0], "sig_id": ids[by_potential(cnt, eff)], "rank": np.arange(1, len(ids) + 1)})

    sized = nodes.select("class_id", "sig_id").join(counts, "sig_id")
    return sized.groupBy("class_id").cogroup(edges.select(F.col("class_id").alias("of_class"), "src", "dst", "eff").groupBy("of_class")).applyInPandas(run, "class_id string, sig_id int, rank int")


def order_potential_batched(nodes: DataFrame, edges: DataFrame, counts: DataFrame, batch: int = 16) -> DataFrame:
    """The same for classes too large for a task: each round places the `batch` highest potentials of every class at once."""
    sized = counts.select(F.col("sig_id").alias("far"), F.col("cnt").alias("c_far"))
    both = edges.select("class_id", F.col("src").alias("sig_id"), F.col("dst").alias("far"), (2 * F.col("eff") - 1).alias("g")).union(edges.select("class_id", F.col("dst").alias("sig_id"), F.col("src").alias("far"), (1 - 2 * F.col("eff")).alias("g")))
    gains = materialise(both.join(sized, "far").select("class_id", "sig_id", "far", (F.col("g") * F.col("c_far")).alias("g")), "gains")
    left, placed, turn = materialise(nodes.select("class_id", "sig_id"), "left"), None, 0
    while left.limit(1).count():
        open_ = gains.join(left.withColumnRenamed("sig_id", "far"), ["class_id", "far"], "left_semi").groupBy("class_id", "sig_id").agg(F.sum("g").alias("p"))
        scored = left.join(open_, ["class_id", "sig_id"], "left").fillna(0.0, ["p"])
        top = materialise(ranked(scored, F.desc(F.round("p", 9)), "sig_id").where(F.col("rank") <= batch).withColumn("turn", F.lit(turn)), "heads")
        placed = top if placed is None else placed.union(top)
        left = materialise(left.join(top, ["class_id", "sig_id"], "left_anti"), "left")
        turn += 1
    if placed is None:
        return left.withColumn("rank", F.lit(0))
    return ranked(placed.withColumnRenamed("rank", "inside"), "turn", "inside").select("class_id", "sig_id", "rank")


def order_exhaustive(nodes: DataFrame, edges: DataFrame, counts: DataFrame, max_nodes: int = 8) -> DataFrame:
    """The optimum by trying all orders of small classes."""

    def run(key: tuple, own: pd.DataFrame, pairs: pd.DataFrame) -> pd.DataFrame:
        if not len(own):
            return NOTHING
        ids, cnt, eff, _ = dense(own, pairs)
        if len(ids) > max_nodes:
            raise ValueError(f"class {key[0]} has {len(ids)} nodes; at most {max_nodes} can be tried in all orders")
        weight = eff * np.outer(cnt, cnt)
        best = max(permutations(range(len(ids))), key=lambda o: (sum(weight[a, b] for k, a in enumerate(o) for b in o[k + 1 :]), [-x for x in o]))
        return pd.DataFrame({"class_id": key[0], "sig_id": ids[list(best)], "rank": np.arange(1, len(ids) + 1)})

    sized = nodes.select("class_id", "sig_id").join(counts, "sig_id")
    return sized.groupBy("class_id").cogroup(edges.select(F.col("class_id").alias("of_class"), "src", "dst", "eff").groupBy("of_class")).applyInPandas(run, "class_id string, sig_id int, rank int")
