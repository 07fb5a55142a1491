"""The experiments behave as reported."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from prefrank import synth
from prefrank.cluster import refine
from prefrank.cluster.distance import as_mixed, block_matrix, pack_orders
from prefrank.cluster.farthest import cluster_farthest_first
from prefrank.cluster.reverse_greedy import cluster_reverse_greedy
from prefrank.order.agree import agree
from prefrank.order.markov import order_markov
from prefrank.order.potential import order_potential
from prefrank.order.random_flip import order_random_flip
from prefrank.workloads import experiments, grids


def test_walk_and_greedy_stay_near_the_truth_and_a_random_order_does_not(spark, sf):
    rows = experiments.ordering_quality(spark, sf, methods=("random_flip", "potential", "evidence_maxdeg"), levels=(0.05, 1.0)).collect()
    ratio = {(r["method"], r["kind"], r["p_c"]): r["ratio"] for r in rows}
    for kind in ("general", "strict"):
        for method in ("potential", "evidence_maxdeg"):
            assert ratio[method, kind, 0.05] > 0.97 and ratio[method, kind, 1.0] > 0.97
        assert 0.5 <= ratio["random_flip", kind, 1.0] < 0.75 < 0.9 < ratio["random_flip", kind, 0.05]
    assert ratio["evidence_maxdeg", "strict", 1.0] == 1.0


def test_refined_clusterings_cost_what_the_generating_one_does(spark, sf):
    rows = experiments.clustering_quality(spark, sf, orders=60, clusters=(2,), noises=(4, 64)).collect()
    ratio = {(r["method"], r["noise"]): r["ratio"] for r in rows}
    for noise in (4, 64):
        assert ratio["farthest-RI", noise] <= 1.02 and ratio["reverse_greedy-RI", noise] <= 1.02
    assert ratio["reverse_greedy", 4] < ratio["farthest", 4]
    assert ratio["farthest", 64] < ratio["farthest", 4] and ratio["reverse_greedy", 64] > ratio["reverse_greedy", 4]


@pytest.mark.parametrize("kind", ["swaps", "shifts"])
def test_a_clustering_cell_equals_the_engine(spark, kind):
    nodes = list(range(1, 31))
    frame = spark.createDataFrame([(x,) for x in nodes], "node_id long")
    made = synth.gen_clustered(frame, 24, 3, 8, kind, True, "cell").cache()
    centers = grids.centers_of(nodes, 3, "cell")
    pos, truth = grids.copies_of(centers, 24, 8, kind, "cell")
    assert {(r["order_id"], r["node_id"]): r["pos"] for r in made.collect()} == {(o, n): int(pos[o, k]) for o in range(24) for k, n in enumerate(nodes)}
    cells = {m: (cost, group) for m, cost, _, group in grids.clustering_cell(nodes, 24, 3, 8, kind, True, "cell")}
    mixed = as_mixed(made)
    packed = pack_orders(mixed).cache()
    dist = block_matrix(packed).cache()
    assert grids.farthest(pos, 3) == [int(x) for x in cluster_farthest_first(packed, 3)]
    for method, reps in (("farthest", cluster_farthest_first(packed, 3)), ("reverse_greedy", cluster_reverse_greedy(dist, [str(k) for k in range(24)], 3))):
        assigned = refine.assign(packed, reps).cache()
        assert cells[method][0] == refine.clustering_cost(assigned) // 2
        assert cells[f"{method}-RI"][0] == refine.clustering_cost(refine.refine_discrete(assigned, dist)) // 2
        fresh = refine.refine_continuous(mixed, assigned, "median")
        assert cells[f"{method}-median"][0] == refine.clustering_cost(refine.refined_assignment(mixed, assigned, fresh)[0]) // 2


def test_an_ordering_cell_equals_the_engine(spark):
    n = 30
    truth = spark.range(1, n + 1).select(F.col("id").cast("int").alias("sig_id"), F.col("id").alias("rank"))
    drawn = synth.gen_acyclic(truth, (0.4,), ("general", "strict"), 2).cache()
    nodes, counts = drawn.select("class_id").distinct().crossJoin(truth.select("sig_id")), truth.select("sig_id", F.lit(1).cast("long").alias("cnt"))
    best = {r["class_id"]: r["agree"] for r in agree(nodes.join(truth, "sig_id"), drawn, counts).collect()}
    grid = {(r["method"], r["kind"]): r["ratio"] for r in grids.ordering_grid(spark, n, (0.4,), 2, ("random_flip", "potential", "evidence_maxdeg")).collect()}
    for name, order in (("random_flip", order_random_flip), ("potential", order_potential), ("evidence_maxdeg", order_markov)):
        own = agree(order(nodes, drawn, counts), drawn, counts).collect()
        for kind in ("general", "strict"):
            assert grid[name, kind] == pytest.approx(np.mean([r["agree"] / best[r["class_id"]] for r in own if r["class_id"].startswith(kind)]), abs=1e-6)


def test_grids_behave_as_reported(spark, sf):
    rows = grids.clustering_grid(spark, sf, "swaps", 120, (2, 4), (2, 64), 2).collect()
    ratio = {(r["clusters"], r["noise"], r["method"]): r["ratio"] for r in rows}
    assert all(ratio[c, z, f"{m}-RI"] <= 1.02 for c in (2, 4) for z in (2, 64) for m in ("farthest", "reverse_greedy"))
    assert all(ratio[c, 2, "reverse_greedy"] < ratio[c, 2, "farthest"] and ratio[c, 64, "farthest"] < ratio[c, 2, "farthest"] for c in (2, 4))
    answers = {(r["clusters"], r["k"], r["method"]): r["jaccard"] for r in grids.answers_grid(spark, sf, 200, 16, (2,), (5, 20), 10).collect()}
    assert answers[2, 20, "farthest-RI"] == answers[2, 20, "reverse_greedy-RI"] >= answers[2, 20, "farthest"]


def test_approximation_bounds_hold(spark, sf):
    assert all(r["holds"] for r in experiments.approximation_bounds(spark, sf).collect())
