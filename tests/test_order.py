"""Orders: worked cases, brute force, invariants."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from prefrank import prefs
from prefrank.order.agree import agree, agree_dense, agree_ratio, reverse
from prefrank.order.markov import VARIANTS, order_markov
from prefrank.order.mixed import mixed_order, with_walk
from prefrank.order.potential import order_exhaustive, order_potential, order_potential_batched
from prefrank.order.random_flip import order_random_flip
from prefrank.workloads.chain import Chain


@pytest.fixture(scope="module")
def graph(spark):
    rng = np.random.default_rng(3)
    edges = [(c, i, k, float(rng.integers(0, 5)) / 4) for c in ("x", "y") for i in range(1, 7) for k in range(i + 1, 7) if rng.random() < 0.7]
    nodes = spark.createDataFrame([(c, i) for c in ("x", "y") for i in range(1, 7)], "class_id string, sig_id int")
    counts = spark.createDataFrame([(i, int(rng.integers(1, 4))) for i in range(1, 7)], "sig_id int, cnt long")
    return nodes, spark.createDataFrame(edges, "class_id string, src int, dst int, eff double"), counts, edges


def direct_agreement(order, edges, counts):
    """Over all pairs of tuples, one half where there is no evidence."""
    share = {(i, k): e for _, i, k, e in edges} | {(k, i): 1 - e for _, i, k, e in edges}
    tuples = [(s, t) for s in order for t in range(counts[s])]
    return sum(share.get((a[0], b[0]), 0.5) for a, b in itertools.combinations(tuples, 2))


def test_agreement_is_that_of_all_pairs(graph):
    nodes, edges, counts, raw = graph
    order = order_random_flip(nodes, edges, counts)
    cnt = {r["sig_id"]: r["cnt"] for r in counts.collect()}
    got = {r["class_id"]: r["agree"] for r in agree(order, edges, counts).collect()}
    for c in got:
        ranks = [r["sig_id"] for r in order.where(F.col("class_id") == c).orderBy("rank").collect()]
        assert got[c] == pytest.approx(direct_agreement(ranks, [e for e in raw if e[0] == c], cnt))


def test_an_order_and_its_reverse_sum_up(graph):
    nodes, edges, counts, _ = graph
    order = order_random_flip(nodes, edges, counts)
    both = agree(order, edges, counts).join(agree(reverse(order), edges, counts).withColumnRenamed("agree", "back"), ["class_id", "n"])
    for r in both.collect():
        assert r["agree"] + r["back"] == pytest.approx(r["n"] * (r["n"] - 1) / 2)
        assert r["agree"] >= r["back"] - 1e-9


@pytest.mark.parametrize("how", [order_random_flip, order_potential, order_markov])
def test_methods_reach_half_of_the_optimum_and_never_more(graph, how):
    nodes, edges, counts, _ = graph
    best = order_exhaustive(nodes, edges, counts)
    for r in agree_ratio(how(nodes, edges, counts), best, edges, counts).collect():
        assert 0.5 <= r["ratio"] <= 1 + 1e-9


@pytest.mark.parametrize("variant", VARIANTS)
def test_walk_in_the_cluster_equals_walk_in_a_task(graph, variant):
    nodes, edges, counts, _ = graph
    one = order_markov(nodes, edges, counts, variant=variant, max_iter=4, tol=0.0)
    two = order_markov(nodes, edges, counts, variant=variant, max_iter=4, tol=0.0, max_nodes=None)
    a, b = ({(r["class_id"], r["sig_id"]): r["mass"] for r in x.collect()} for x in (one, two))
    assert a.keys() == b.keys() and all(a[k] == pytest.approx(b[k]) for k in a)
    assert sum(v for (c, _), v in a.items() if c == "x") == pytest.approx(1)


def test_batch_of_one_is_the_exact_greedy(graph):
    nodes, edges, counts, _ = graph
    a, b = ({(r["class_id"], r["sig_id"]): r["rank"] for r in x.collect()} for x in (order_potential(nodes, edges, counts), order_potential_batched(nodes, edges, counts, 1)))
    assert a == b


def test_cycle_ties_break_by_name(spark):
    nodes = spark.createDataFrame([("c", 1), ("c", 2), ("c", 3)], "class_id string, sig_id int")
    counts = spark.createDataFrame([(1, 1), (2, 1), (3, 1)], "sig_id int, cnt long")
    edges = spark.createDataFrame([("c", 1, 2, 1.0), ("c", 2, 3, 1.0), ("c", 1, 3, 0.0)], "class_id string, src int, dst int, eff double")
    for how in (order_potential, order_markov):
        assert [r["sig_id"] for r in how(nodes, edges, counts).orderBy("rank").collect()] == [1, 2, 3]
    assert agree(order_potential(nodes, edges, counts), edges, counts).first()["agree"] == 2


def test_bucket_follows_the_head(spark):
    sigs = spark.createDataFrame([(i, 1) for i in range(1, 6)], "sig_id int, cnt long")
    order = spark.createDataFrame([("o", 1, 1), ("o", 2, 2)], "class_id string, sig_id int, rank int")
    rows = {r["sig_id"]: r for r in with_walk(mixed_order(order, sigs)).collect()}
    assert [rows[i]["pos2"] for i in range(1, 6)] == [2, 4, 7, 7, 7]
    assert sorted(rows[i]["walk_pos"] for i in range(1, 6)) == [1, 2, 3, 4, 5] and rows[1]["walk_pos"] == 1


def test_votes_pool_contradict_and_ignore_self_pairs(spark):
    sigs = spark.createDataFrame([(1, "a", 1), (2, "b", 1), (3, "c", 2)], "sig_id int, v string, cnt long")
    stated = prefs.load_preferences(spark.createDataFrame([([], "v=a", "v=b", "s1"), ([], "v=b", "v=a", "s2"), ([], "v=a", "v=c", "s1"), ([], "v=a", "v=c", "s1"), ([], "v=c", "v=c", "s1")], "context array<string>, better string, worse string, source string"))
    edges = {(r["src"], r["dst"]): (r["fwd"], r["back"], r["eff"]) for r in prefs.effective_preference(prefs.match_sides(sigs, stated, ("v",))).collect()}
    assert edges == {(1, 2): (1.0, 1.0, 0.5), (1, 3): (1.0, 0.0, 1.0)}
    assert prefs.conflict_pairs(prefs.effective_preference(prefs.match_sides(sigs, stated, ("v",)))).count() == 1


def test_large_classes_go_to_the_batched_form(spark, sf):
    c = Chain.shared(spark, sf)
    exact = order_potential(c.nodes, c.edges, c.counts)
    mixed = order_potential(c.nodes, c.edges, c.counts, max_nodes=20, batch=1)
    assert sorted(map(tuple, mixed.select("class_id", "sig_id", "rank").collect())) == sorted(map(tuple, exact.select("class_id", "sig_id", "rank").collect()))
    loose = {r["class_id"]: r["agree"] for r in agree(order_potential(c.nodes, c.edges, c.counts, max_nodes=0, batch=8), c.edges, c.counts).collect()}
    for r in agree(exact, c.edges, c.counts).collect():
        assert loose[r["class_id"]] >= 0.9 * r["agree"]


def test_pairs_without_votes_count_as_told(spark, sf):
    c = Chain.shared(spark, sf)
    for share in (0.0, 0.3, 0.5):
        sparse = {r["class_id"]: round(r["agree"], 6) for r in agree(c.orders, c.edges, c.counts, share).collect()}
        assert sparse == {r["class_id"]: round(r["agree"], 6) for r in agree_dense(c.orders, c.edges, c.counts, share).collect()}
    a, b = ({(r["class_id"], r["sig_id"]): r["mass"] for r in order_markov(c.nodes, c.edges, c.counts, variant="maxdeg", no_evidence=x, max_iter=20, max_nodes=n).collect()} for x, n in ((0.1, 2000), (0.1, None)))
    assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-9 for k in a)
