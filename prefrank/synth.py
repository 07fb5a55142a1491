"""Generated preference graphs, orders and queries with a known truth. All randomness is the md5 of a key."""

from __future__ import annotations

import hashlib

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank.session import seeded_uniform

LEVELS = (0.02, 0.05, 0.1, 0.2, 0.4, 0.6, 0.8, 1.0)


def gen_acyclic(truth: DataFrame, levels: tuple[float, ...] = LEVELS, kinds: tuple[str, ...] = ("general", "strict"), runs: int = 1) -> DataFrame:
    """Edges that respect a hidden order truth(sig_id, rank): (class_id, kind, p_c, run, src, dst, eff).

    A pair has one with probability p_c. It points forward in the hidden order with weight 1 (strict) or between one
    half and 1 (general). One class per kind, level and run.
    """
    a, b = truth.select(F.col("sig_id").alias("u"), F.col("rank").alias("ru")), truth.select(F.col("sig_id").alias("v"), F.col("rank").alias("rv"))
    pairs = a.join(b, F.col("u") < F.col("v"))
    grid = truth.sparkSession.createDataFrame([(kind, p, run) for kind in kinds for p in levels for run in range(runs)], "kind string, p_c double, run int")
    drawn = pairs.crossJoin(F.broadcast(grid)).where(seeded_uniform("pair", F.col("run"), F.col("u"), F.col("v")) < F.col("p_c"))
    w = F.when(F.col("kind") == "strict", 1.0).otherwise(0.5 + 0.5 * seeded_uniform("weight", F.col("run"), F.col("u"), F.col("v")))
    eff = F.when(F.col("ru") < F.col("rv"), w).otherwise(1 - w)
    name = F.concat_ws("/", "kind", F.col("p_c").cast("string"), F.col("run").cast("string"))
    return drawn.select(name.alias("class_id"), "kind", "p_c", "run", F.col("u").alias("src"), F.col("v").alias("dst"), eff.alias("eff"))


def gen_centers(nodes: DataFrame, count: int, seed: str = "centre") -> DataFrame:
    """(center, node_id, pos): random orders of nodes (node_id)."""
    every = nodes.select("node_id").crossJoin(F.broadcast(nodes.sparkSession.range(count).select(F.col("id").cast("int").alias("center"))))
    key = F.md5(F.concat_ws(":", F.lit(seed), "center", "node_id").cast("binary"))
    return every.select("center", "node_id", F.row_number().over(W.partitionBy("center").orderBy(key, "node_id")).cast("long").alias("pos"))


def _draw(*key: object) -> float:
    return int(hashlib.md5(":".join(map(str, key)).encode()).hexdigest()[:8], 16) / 2**32


def perturb(order: list, count: int, kind: str, seed: str) -> list:
    """An order after `count` swaps of two random places, or `count` moves of a random node to a random place."""
    out, n = list(order), len(order)
    for step in range(count):
        i, k = int(_draw(seed, step, "a") * n), int(_draw(seed, step, "b") * n)
        if kind == "swaps":
            out[i], out[k] = out[k], out[i]
        else:
            out.insert(k, out.pop(i))
    return out


def gen_clustered(nodes: DataFrame, orders: int, clusters: int, noise: int, kind: str = "swaps", include_centers: bool = True, seed: str = "gen") -> DataFrame:
    """(order_id, center, node_id, pos): noisy copies of random centres, dealt evenly; the centres themselves come first."""
    if kind not in ("swaps", "shifts"):
        raise ValueError("kind is 'swaps' or 'shifts'")
    centers = gen_centers(nodes, clusters, seed)
    copies = nodes.sparkSession.range(orders).select(F.col("id").cast("int").alias("order_id"), (F.col("id") % clusters).cast("int").alias("center"))
    lists = centers.groupBy("center").agg(F.expr("transform(sort_array(collect_list(struct(pos, node_id))), x -> x.node_id)").alias("nodes"))

    def run(batches):
        for pdf in batches:
            parts = []
            for order_id, center, own in pdf.itertuples(index=False):
                still = include_centers and order_id < clusters
                new = list(own) if still else perturb(list(own), noise, kind, f"{seed}:{order_id}")
                parts.append(pd.DataFrame({"order_id": order_id, "center": center, "node_id": new, "pos": range(1, len(new) + 1)}))
            if parts:
                yield pd.concat(parts)

    wide = copies.join(F.broadcast(lists), "center").select("order_id", "center", "nodes")
    return wide.mapInPandas(run, "order_id int, center int, node_id long, pos long")


def gen_queries(r: DataFrame, attrs: tuple[str, ...], count: int, max_preds: int = 3, seed: str = "query") -> list[dict[str, str]]:
    """Seeded conjunctions of 1 to max_preds equalities that some tuple satisfies: values of tuples drawn by hash."""
    rows = r.orderBy(F.md5(F.concat_ws(":", F.lit(seed), F.col("tid").cast("string")).cast("binary"))).limit(count).collect()
    out = []
    for q, row in enumerate(rows):
        by = sorted((a for a in attrs if row[a] is not None), key=lambda a: _draw(seed, q, a))
        out.append({a: row[a] for a in sorted(by[: 1 + int(_draw(seed, q, "n") * max_preds)])})
    return out


def orders_frame(spark: SparkSession, orders: dict[str, list]) -> DataFrame:
    rows = [(name, int(node), k + 1) for name, nodes in orders.items() for k, node in enumerate(nodes)]
    return spark.createDataFrame(rows, "order_id string, node_id long, pos long")
