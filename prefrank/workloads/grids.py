"""The synthetic experiments at full size: every cell of a grid is a task of its own.

A cell is small (some thousand nodes, a thousand orders) and there are hundreds of them, so what is dealt over the
cluster is the grid: a row of parameters goes to a task, which makes its data, runs all methods on it with the kernels of
the engine, and returns a row a method. The same steps as DataFrame work are in experiments.py; tests hold the two equal.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank import catalogs, measures, synth
from prefrank.cluster.reverse_greedy import removal_order
from prefrank.order.markov import VARIANTS, walk
from prefrank.order.potential import by_potential
from prefrank.session import seeded_uniform

RUNS = 5
CLUSTERS, NOISES = (2, 4, 8, 16), (2, 4, 8, 16, 32, 64, 128)


def dealt(spark: SparkSession, rows: list[tuple], schema: str, run: Callable[[pd.DataFrame], pd.DataFrame], out: str) -> DataFrame:
    """run on every row, each in a task of its own."""
    cells = spark.createDataFrame([(k, *r) for k, r in enumerate(rows)], f"cell long, {schema}").repartition(max(1, len(rows)), "cell")

    def each(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for k in range(len(batch)):
                yield run(batch.iloc[k : k + 1])

    return cells.mapInPandas(each, out)


# orders of a class


def agreement(rank: np.ndarray, eff: np.ndarray, known: np.ndarray) -> float:
    """The sum over pairs of the share that an order (positions by node) goes with; pairs without evidence count one half."""
    before = rank[:, None] < rank[None, :]
    return float(np.where(known, eff, 0.5)[before].sum())


def ordered_by(method: str, eff: np.ndarray, known: np.ndarray, name: str) -> np.ndarray:
    """Positions by node of one method's order."""
    n = len(eff)
    cnt = np.ones(n)
    if method == "random_flip":
        keys = [hashlib.md5(f"flip:{name}:{k + 1}".encode()).hexdigest() for k in range(n)]
        rank = np.empty(n, int)
        rank[sorted(range(n), key=lambda k: (keys[k], k))] = np.arange(n)
        return rank if round(2 * agreement(rank, eff, known) - n * (n - 1) / 2, 6) >= 0 else n - 1 - rank
    order = by_potential(cnt, eff) if method == "potential" else np.lexsort((np.arange(n), -np.round(walk(cnt, eff, known, method, 0.15, 200, 1e-10), 10)))
    rank = np.empty(n, int)
    rank[order] = np.arange(n)
    return rank


def line_truth(spark: SparkSession, sf_dir: str, attrs: tuple[str, ...] = ("brand", "ptype", "shipyear")) -> DataFrame:
    """(sig_id, rank): the signatures of all lines on attrs, in the hidden order of their mean price, dearest first.

    sig_id numbers them from 1 in the order of their values. Prices are summed as decimals, so that no order of summing shows.
    """
    parts = catalogs.scan(spark, sf_dir, "part", "p_partkey", F.col("p_brand").alias("brand"), F.col("p_type").alias("ptype"))
    lines = catalogs.scan(spark, sf_dir, "lineitem", "l_partkey", F.col("l_linestatus").alias("linestatus"), F.year("l_shipdate").cast("string").alias("shipyear"), F.col("l_extendedprice").cast("decimal(18,2)").alias("price"))
    groups = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).groupBy(*attrs).agg((F.sum("price") / F.count("price")).alias("price"))
    named = groups.select(F.row_number().over(W.orderBy(*attrs)).alias("sig_id"), "price")
    return named.select("sig_id", F.row_number().over(W.orderBy(F.desc_nulls_last("price"), "sig_id")).alias("rank"))


def ordering_grid(spark: SparkSession, n: int = 1000, levels: tuple[float, ...] = synth.LEVELS, runs: int = RUNS, methods: tuple[str, ...] = ("random_flip", "potential", *VARIANTS), truth: DataFrame | None = None) -> DataFrame:
    """(method, kind, p_c, n, ratio, half_width, runs): agreement against the hidden order's, averaged over runs.

    The hidden order is that of truth (sig_id from 1 without gaps, rank), whose nodes are all taken, or without one that of the
    numbers of n nodes. Whether a pair has evidence, and how much, are uniform draws by
    run and pair, made by Spark; the general and the strict graphs of all levels share them.
    """
    hidden = np.arange(n)
    if truth is not None:
        hidden = np.array([r["rank"] for r in truth.orderBy("sig_id").collect()]) - 1  # a number a signature
        n = len(hidden)
    nodes = spark.range(1, n + 1)
    pairs = spark.range(runs).withColumnRenamed("id", "run").join(nodes.withColumnRenamed("id", "u")).withColumn("v", F.explode(F.sequence(F.col("u") + 1, F.lit(n + 1)))).where(F.col("v") <= n)
    drawn = pairs.repartition(8 * runs, "run", "u").select("run", "u", "v", seeded_uniform("pair", F.col("run"), F.col("u"), F.col("v")).alias("draw"), seeded_uniform("weight", F.col("run"), F.col("u"), F.col("v")).alias("w"))
    cells = F.explode(F.array(*(F.struct(F.lit(kind).alias("kind"), F.lit(p).alias("p_c")) for kind in ("general", "strict") for p in levels)))
    own = drawn.withColumn("cell", cells).where("draw < cell.p_c").select("run", "cell.kind", "cell.p_c", "u", "v", F.when(F.col("cell.kind") == "strict", 1.0).otherwise(0.5 + 0.5 * F.col("w")).cast("float").alias("w"))

    def run(key: tuple, edges: pd.DataFrame) -> pd.DataFrame:
        number, kind, p_c = key
        eff, known = np.full((n, n), 0.5), np.zeros((n, n), bool)
        u, v, w = edges["u"].to_numpy() - 1, edges["v"].to_numpy() - 1, edges["w"].to_numpy(float)
        w = np.where(hidden[u] < hidden[v], w, 1 - w)
        eff[u, v], eff[v, u] = w, 1 - w
        known[u, v] = known[v, u] = True
        best = agreement(hidden, eff, known)
        rows = [(m, kind, p_c, number, agreement(ordered_by(m, eff, known, f"{kind}/{p_c}/{number}"), eff, known) / best) for m in methods]
        return pd.DataFrame(rows, columns=["method", "kind", "p_c", "run", "ratio"])

    found = own.groupBy("run", "kind", "p_c").applyInPandas(run, "method string, kind string, p_c double, run long, ratio double")
    stats = measures.repeat_stats(found, ["method", "kind", "p_c"], "ratio")
    return stats.select("method", "kind", "p_c", F.lit(n).alias("n"), F.round("mean", 6).alias("ratio"), F.round("half_width", 6).alias("half_width"), "runs")


# clusters of orders


def centers_of(nodes: list[int], count: int, seed: str) -> np.ndarray:
    """Random orders as positions by node: those of synth.gen_centers."""
    out = np.empty((count, len(nodes)), np.int64)
    for c in range(count):
        keys = [hashlib.md5(f"{seed}:{c}:{x}".encode()).hexdigest() for x in nodes]
        out[c, sorted(range(len(nodes)), key=lambda k: (keys[k], nodes[k]))] = np.arange(1, len(nodes) + 1)
    return out


def copies_of(centers: np.ndarray, orders: int, noise: int, kind: str, seed: str, include_centers: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """(positions by order and node, centre of each): those of synth.gen_clustered."""
    out, of = np.empty((orders, centers.shape[1]), np.int64), np.arange(orders) % len(centers)
    for k in range(orders):
        own = np.argsort(centers[of[k]])
        if not (include_centers and k < len(centers)):
            own = np.array(synth.perturb(own.tolist(), noise, kind, f"{seed}:{k}"))
        out[k, own] = np.arange(1, len(own) + 1)
    return out, of


def footrules(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.stack([np.abs(b - row).sum(1) for row in a])


def names_in_order(m: int) -> np.ndarray:
    """Numbers in the order of their names as text, which ties fall by elsewhere."""
    return np.array(sorted(range(m), key=str))


def farthest(pos: np.ndarray, count: int, first: int = 0) -> list[int]:
    by_name = names_in_order(len(pos))
    reps, near = [first], np.abs(pos - pos[first]).sum(1)
    while len(reps) < count:
        open_ = by_name[~np.isin(by_name, reps)]
        reps.append(int(open_[near[open_].argmax()]))
        near = np.minimum(near, np.abs(pos - pos[reps[-1]]).sum(1))
    return reps


def reverse_greedy(d: np.ndarray, count: int) -> list[int]:
    by_name = names_in_order(len(d))
    return by_name[removal_order(d[np.ix_(by_name, by_name)], count)].tolist()


def nearest(d: np.ndarray, reps: list[int]) -> np.ndarray:
    reps = sorted(reps, key=str)
    return np.array(reps)[d[:, reps].argmin(1)]


def medoids(d: np.ndarray, group: np.ndarray) -> np.ndarray:
    out = np.empty_like(group)
    for r in np.unique(group):
        own = np.array(sorted(np.flatnonzero(group == r), key=str))
        out[own] = own[d[np.ix_(own, own)].sum(0).argmin()]
    return out


def median_orders(pos: np.ndarray, group: np.ndarray) -> dict[int, np.ndarray]:
    """For each group, the nodes by their median position."""
    out = {}
    for r in np.unique(group):
        order = np.argsort(np.round(np.median(pos[group == r], axis=0), 6), kind="stable")
        out[int(r)] = np.empty(pos.shape[1], np.int64)
        out[int(r)][order] = np.arange(1, pos.shape[1] + 1)
    return out


def grouping(group: np.ndarray, truth: np.ndarray) -> float:
    pairs = lambda x: float((x * (x - 1) / 2).sum())
    cells = pd.crosstab(group, truth).to_numpy()
    return 1 + (2 * pairs(cells) - pairs(cells.sum(1)) - pairs(cells.sum(0))) / pairs(np.array([len(group)]))


def clustered_by(pos: np.ndarray, count: int, d: np.ndarray) -> dict[str, np.ndarray]:
    """Each method's groups, by the number of their representative."""
    return {"farthest": nearest(d, farthest(pos, count)), "reverse_greedy": nearest(d, reverse_greedy(d, count))}


def clustering_cell(nodes: list[int], orders: int, clusters: int, noise: int, kind: str, include_centers: bool, seed: str) -> list[tuple]:
    """(method, cost, ratio, grouping) of a cell."""
    centers = centers_of(nodes, clusters, seed)
    pos, truth = copies_of(centers, orders, noise, kind, seed, include_centers)
    given = int(np.abs(pos - centers[truth]).sum())
    d = footrules(pos, pos)
    rows = []
    for method, group in clustered_by(pos, clusters, d).items():
        at = np.arange(orders)
        plain = int(d[at, group].sum())
        fresh = median_orders(pos, group)
        moved = sum(min(int(np.abs(pos[group == r] - new).sum()), int(d[group == r, r].sum())) for r, new in fresh.items())
        for name, cost in ((method, plain), (f"{method}-RI", int(d[at, medoids(d, group)].sum())), (f"{method}-median", moved)):
            rows.append((name, cost, measures.cost_ratio(cost, given), grouping(group, truth)))
    return rows


def clustering_grid(spark: SparkSession, sf_dir: str, kind: str, orders: int = 1000, clusters: tuple[int, ...] = CLUSTERS, noises: tuple[int, ...] = NOISES, runs: int = RUNS, include_centers: bool = True) -> DataFrame:
    """(kind, clusters, noise, method, ratio, half_width, grouping, runs): footrule costs against those of the centres that
    made the data, with the nodes of the embeddings table; averaged over runs."""
    nodes = [r["vec_id"] for r in catalogs.scan(spark, sf_dir, "embeddings", "vec_id").orderBy("vec_id").limit(500).collect()]  # n of the experiment
    cells = [(run, c, z) for run in range(runs) for c in clusters for z in noises]

    def run(row: pd.DataFrame) -> pd.DataFrame:
        r = row.iloc[0]
        seed = f"{kind}:{r.clusters}:{r.noise}" + (f":{r.run}" if r.run else "")
        found = clustering_cell(nodes, orders, int(r.clusters), int(r.noise), kind, include_centers, seed)
        return pd.DataFrame([(int(r.run), int(r.clusters), int(r.noise), *x) for x in found], columns=["run", "clusters", "noise", "method", "cost", "ratio", "grouping"])

    found = dealt(spark, cells, "run int, clusters int, noise int", run, "run int, clusters int, noise int, method string, cost long, ratio double, grouping double")
    half = F.coalesce(1.96 * F.stddev_samp("ratio") / F.sqrt(F.count("*")), F.lit(0.0))
    stats = found.groupBy("clusters", "noise", "method").agg(F.round(F.avg("ratio"), 6).alias("ratio"), F.round(half, 6).alias("half_width"), F.round(F.avg("grouping"), 6).alias("grouping"), F.count("*").alias("runs"))
    return stats.select(F.lit(kind).alias("kind"), "clusters", "noise", "method", "ratio", "half_width", "grouping", "runs")


def embedded_grid(spark: SparkSession, sf_dir: str, clusters: tuple[int, ...] = CLUSTERS) -> DataFrame:
    """(clusters, method, cost, per_order): clusterings of the orders that the dimensions of the embeddings give; no truth is known."""
    rows = catalogs.embedding_orders(spark, sf_dir).groupBy("order_id").agg(F.sort_array(F.collect_list(F.struct("node_id", "pos"))).alias("x")).orderBy("order_id").select("x.pos").collect()
    pos = np.array([r["pos"] for r in rows])  # as many rows as dimensions

    def run(row: pd.DataFrame) -> pd.DataFrame:
        count, d, out = int(row.iloc[0].clusters), footrules(pos, pos), []
        for method, group in clustered_by(pos, count, d).items():
            at, fresh = np.arange(len(pos)), median_orders(pos, group)
            costs = {method: d[at, group].sum(), f"{method}-RI": d[at, medoids(d, group)].sum(), f"{method}-median": sum(min(np.abs(pos[group == r] - new).sum(), d[group == r, r].sum()) for r, new in fresh.items())}
            out += [(count, name, int(c), float(c) / len(pos)) for name, c in costs.items()]
        return pd.DataFrame(out, columns=["clusters", "method", "cost", "per_order"])

    return dealt(spark, [(c,) for c in clusters if c <= len(pos)], "clusters int", run, "clusters int, method string, cost long, per_order double")


# answers over clustered orders


def answers_grid(spark: SparkSession, sf_dir: str, orders: int = 1000, noise: int = 64, clusters: tuple[int, ...] = CLUSTERS, ks: tuple[int, ...] = (5, 10, 20, 50, 100), queries: int = 50, runs: int = 1) -> DataFrame:
    """(clusters, orders, k, method, jaccard, share_alike): answers from representatives against those from all orders.

    Orders are noisy copies of random centres over 500 nodes. Each gets a context, one of the value sets of brand, type and
    size in part_catalog, dealt by their hash; queries are seeded conjunctions over the same attributes. A query's predicates weigh the
    orders, and the best k of all nodes are its answer.
    """
    r = catalogs.catalog(spark, sf_dir, catalogs.PART)
    from prefrank import mine

    attrs = ("brand", "ptype", "sizeb")
    sets = mine.itemset_counts(r, attrs, 3).select(F.array_join("items", "&").alias("x"))
    contexts = [set(x["x"].split("&")) for x in sets.orderBy(F.md5(F.col("x").cast("binary"))).limit(orders).collect()]  # a context an order
    asked = [{f"{a}={v}" for a, v in q.items()} for q in synth.gen_queries(r, attrs, queries)]
    sims = np.array([[len(q & x) / np.sqrt(len(q) * len(x)) for x in (contexts[k % len(contexts)] for k in range(orders))] for q in asked])
    nodes = [x["vec_id"] for x in catalogs.scan(spark, sf_dir, "embeddings", "vec_id").orderBy("vec_id").limit(500).collect()]  # n of the experiment

    def best(scores: np.ndarray, k: int) -> set:
        return set(np.lexsort((np.arange(len(scores)), -np.round(scores, 6)))[:k].tolist())

    def run(row: pd.DataFrame) -> pd.DataFrame:
        count, number = int(row.iloc[0].clusters), int(row.iloc[0].run)
        seed = f"answers:{count}:{number}"
        pos, _ = copies_of(centers_of(nodes, count, seed), orders, noise, "swaps", seed)
        d, score = footrules(pos, pos), len(nodes) - pos + 1
        groups = clustered_by(pos, count, d)
        out = []
        full = sims @ score
        for method, group in groups.items():
            for name, reps in ((method, group), (f"{method}-RI", medoids(d, group))):
                few = sims @ score[reps]
                for k in ks:
                    both = [(best(full[q], k), best(few[q], k)) for q in range(len(asked)) if sims[q].any()]
                    j = np.array([len(a & b) / len(a | b) for a, b in both])
                    out.append((count, orders, k, name, number, float(j.mean()), float((j >= 0.8).mean())))
        return pd.DataFrame(out, columns=["clusters", "orders", "k", "method", "run", "jaccard", "share_alike"])

    found = dealt(spark, [(c, x) for c in clusters for x in range(runs)], "clusters int, run int", run, "clusters int, orders int, k int, method string, run int, jaccard double, share_alike double")
    return found.groupBy("clusters", "orders", "k", "method").agg(F.round(F.avg("jaccard"), 6).alias("jaccard"), F.round(F.avg("share_alike"), 6).alias("share_alike"))
