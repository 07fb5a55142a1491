"""Distances and clusterings against their definitions."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from prefrank import measures, synth
from prefrank.cluster import distance, refine
from prefrank.cluster.distance import as_mixed, block_matrix, distance_matrix, footrule_long, pack_orders
from prefrank.cluster.farthest import cluster_farthest_first, seeded_name
from prefrank.cluster.reverse_greedy import cluster_exhaustive, cluster_reverse_greedy, cluster_reverse_greedy_frames, matrix_of, removal_order


@pytest.fixture(scope="module")
def made(spark):
    nodes = spark.range(12).withColumnRenamed("id", "node_id")
    return synth.gen_clustered(nodes, 8, 2, 2, "swaps")


def random_mixed(spark, orders=4, sigs=5):
    rng = np.random.default_rng(1)
    cnt = [int(x) for x in rng.integers(1, 4, sigs)]
    rows, tuples = [], {}
    for o in range(orders):
        perm, head = rng.permutation(sigs), int(rng.integers(1, sigs + 1))
        at, n, n_head = 1, sum(cnt), sum(cnt[s] for s in perm[:head])
        for k, s in enumerate(perm.tolist()):
            if k < head:
                rows.append((str(o), s, cnt[s], True, 2 * at))
                tuples.update({(o, s, t): 2 * (at + t) for t in range(cnt[s])})
                at += cnt[s]
            else:
                rows.append((str(o), s, cnt[s], False, 2 * n_head + n - n_head))
                tuples.update({(o, s, t): 2 * n_head + n - n_head for t in range(cnt[s])})
    return spark.createDataFrame(rows, "order_id string, sig_id int, cnt long, asserted boolean, pos2 long"), tuples, cnt


def test_signature_distances_equal_tuple_distances(spark):
    mixed, tuples, cnt = random_mixed(spark)
    every = [(s, t) for s in range(5) for t in range(cnt[s])]
    foot = {(r["i"], r["k"]): r["d"] for r in distance_matrix(mixed).collect()}
    blocks = {(r["i"], r["k"]): r["d"] for r in block_matrix(pack_orders(mixed), cells=10).collect()}
    half = {(r["i"], r["k"]): r["d"] for r in distance_matrix(mixed, "kendall", 0.5).collect()}
    for i, k in itertools.combinations(range(4), 2):
        assert foot[str(i), str(k)] == sum(abs(tuples[i, s, t] - tuples[k, s, t]) for s, t in every)
        inv = ties = 0
        for a, b in itertools.combinations(every, 2):
            x, y = tuples[(i, *a)] - tuples[(i, *b)], tuples[(k, *a)] - tuples[(k, *b)]
            inv += x * y < 0
            ties += (x == 0) != (y == 0)
        assert half[str(i), str(k)] == inv + ties / 2
    assert foot == blocks


def test_worked_distances(spark):
    orders = synth.orders_frame(spark, {"a": [1, 2, 3], "b": [3, 2, 1], "c": [2, 1, 3]})
    foot = {(r["i"], r["k"]): r["d"] for r in footrule_long(orders).collect()}
    tau = {(r["i"], r["k"]): r["d"] for r in distance_matrix(as_mixed(orders), "kendall").collect()}
    assert foot["a", "b"] == 4 and tau["a", "b"] == 3 and foot["a", "c"] == 2 and tau["a", "c"] == 1
    assert measures.triangles(footrule_long(orders)).first().asDict() == {"n": 3, "broken": 0}


def test_mixed_worked_example(spark):
    rows = [("r", 1, 2), ("r", 2, 4), ("r", 3, 7), ("r", 4, 7), ("r", 5, 7), ("s", 3, 2), ("s", 2, 4), ("s", 1, 7), ("s", 4, 7), ("s", 5, 7)]
    mixed = spark.createDataFrame([(o, s, 1, p < 7, p) for o, s, p in rows], "order_id string, sig_id int, cnt long, asserted boolean, pos2 long")
    assert distance_matrix(mixed).first()["d"] == 10


def test_reverse_greedy_equals_its_definition(spark):
    rng = np.random.default_rng(5)
    x = rng.random((9, 3))
    d = np.abs(x[:, None] - x[None]).sum(2)
    left = list(range(9))
    while len(left) > 3:
        left.remove(min(left, key=lambda c: (round(d[:, [k for k in left if k != c]].min(1).sum(), 9), c)))
    assert removal_order(d, 3) == left
    best, cost = cluster_exhaustive(d, 3)
    assert cost <= d[:, left].min(1).sum() + 1e-12 and len(best) == 3


def test_clusterings_find_the_groups_and_refinement_never_costs(spark, made):
    mixed = as_mixed(made)
    packed, dist = pack_orders(mixed), distance_matrix(mixed)
    names = [str(k) for k in range(8)]
    greedy = cluster_reverse_greedy(dist, names, 2)
    assert greedy == cluster_reverse_greedy_frames(dist, names, 2)
    far = cluster_farthest_first(packed, 2)
    assert far[0] == "0"
    truth = made.select(F.col("order_id").cast("string").alias("order_id"), "center").distinct()
    for reps in (greedy, far):
        assigned = refine.assign(packed, reps)
        before = refine.clustering_cost(assigned)
        refined = refine.refine_discrete(assigned, dist)
        assert refine.clustering_cost(refined) <= before
        assert measures.grouping_rate(assigned, truth).first()[0] == 1.0
        for method in ("median", "mean", "majority", "matching"):
            fresh = refine.refine_continuous(mixed, assigned, method)
            after, orders = refine.refined_assignment(mixed, assigned, fresh)
            assert refine.clustering_cost(after) <= before
            assert orders.groupBy("order_id").count().count() == 2


def test_matching_is_the_best_order_of_one_group(spark):
    orders = synth.orders_frame(spark, {"a": [1, 2, 3, 4, 5], "b": [2, 1, 3, 5, 4], "c": [5, 1, 2, 3, 4]})
    mixed = as_mixed(orders)
    assigned = spark.createDataFrame([(x, "a", 0) for x in "abc"], "order_id string, rep_id string, d long")
    fresh = {r["sig_id"]: r["pos2"] for r in refine.refine_continuous(mixed.withColumn("sig_id", F.col("sig_id").cast("int")), assigned, "matching").collect()}
    given = [{n: k + 1 for k, n in enumerate(o)} for o in ([1, 2, 3, 4, 5], [2, 1, 3, 5, 4], [5, 1, 2, 3, 4])]
    cost = lambda place: sum(abs(place[n] - g[n]) for g in given for n in place)
    assert cost({n: p // 2 for n, p in fresh.items()}) == min(cost(dict(zip(o, range(1, 6)))) for o in itertools.permutations(range(1, 6)))
    assert matrix_of(distance_matrix(mixed), ["a", "b", "c"]).shape == (3, 3)


def test_noise_keeps_orders_whole():
    order = list(range(20))
    for kind in ("swaps", "shifts"):
        assert sorted(synth.perturb(order, 10, kind, "s")) == order != synth.perturb(order, 10, kind, "s")


def test_inversions_equal_all_pairs():
    rng = np.random.default_rng(3)
    for n in (1, 2, 7, 33, 64):
        a, b, cnt = rng.integers(0, 12, n), rng.integers(0, 12, n), rng.integers(1, 5, n).astype(float)
        bucket = rng.random(n) < 0.3
        x, y, w = np.sign(a[:, None] - a), np.sign(b[:, None] - b), np.triu(np.outer(cnt, cnt), 1)
        want = w[(x * y) < 0].sum() + 0.5 * (w[(x == 0) != (y == 0)].sum() + (cnt * (cnt - 1) / 2)[bucket].sum())
        assert distance.inversions(a, bucket, b, np.zeros(n, bool), cnt, 0.5) == pytest.approx(want)


def test_majority_goes_through_an_ordering_method(spark, made):
    from prefrank.order.markov import order_markov

    mixed = as_mixed(made)
    packed = pack_orders(mixed)
    assigned = refine.assign(packed, ["0", "1"])
    for order in (None, order_markov):
        fresh = refine.refine_continuous(mixed, assigned, "majority", *([order] if order else []))
        assert fresh.groupBy("order_id").count().where("count != 12").count() == 0
        after, _ = refine.refined_assignment(mixed, assigned, fresh)
        assert refine.clustering_cost(after) <= refine.clustering_cost(assigned)


def test_batched_and_seeded_forms(spark, made):
    packed = pack_orders(as_mixed(made)).cache()
    names = [str(k) for k in range(8)]
    assert cluster_farthest_first(packed, 3, seed="s")[0] == seeded_name(names, "s")
    dist = block_matrix(packed).cache()
    assert len(cluster_reverse_greedy_frames(dist, names, 3, batch=2)) == 3


def test_no_plan_nests_whole_arrays(spark, made):
    plan = distance_matrix(as_mixed(made))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
