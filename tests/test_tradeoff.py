"""The tradeoff of stored orders: no pair of a small class becomes a row, and all numbers of clusters are asked at once."""

import pytest
from pyspark.sql import functions as F

from prefrank import catalogs, measures, synth
from prefrank.cluster import refine
from prefrank.order.markov import order_markov, order_markov_voted
from prefrank.session import materialise
from prefrank.workloads import experiments
from prefrank.workloads.chain import Chain


@pytest.fixture(scope="module")
def chain(spark, sf):
    return Chain(spark, sf, catalogs.PART, max_context=2, method="markov")


def rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


def test_settled_walks_need_no_edges_of_small_classes(chain):
    got = rows(chain.orders, "class_id", "sig_id", "rank")
    assert "edges" not in chain.__dict__
    assert got == rows(order_markov(chain.nodes, chain.edges, chain.counts), "class_id", "sig_id", "rank")


@pytest.mark.parametrize("variant", ["maxdeg", "evidence_rownorm"])
def test_voted_walks_equal_those_over_edges_for_classes_of_any_size(chain, variant):
    size = chain.nodes.groupBy("class_id").count().orderBy("count", "class_id").collect()
    kept = [size[0]["class_id"], size[len(size) // 2]["class_id"], size[-1]["class_id"]]
    matches = materialise(chain.matches.where(F.col("class_id").isin(kept)), "few")
    edges = chain.edges.where(F.col("class_id").isin(kept))
    want = rows(order_markov(chain.nodes.where(F.col("class_id").isin(kept)), edges, chain.counts, variant, max_iter=6), "class_id", "sig_id", "rank")
    for most in (2000, size[len(size) // 2]["count"]):
        assert rows(order_markov_voted(matches, chain.counts, variant, max_iter=6, max_nodes=most), "class_id", "sig_id", "rank") == want


def test_all_numbers_of_clusters_at_once_equal_one_at_a_time(spark, sf, chain, monkeypatch):
    monkeypatch.setattr(Chain, "shared", classmethod(lambda cls, *a, **k: chain))
    calls, batch = [], experiments.topk_batch
    monkeypatch.setattr(experiments, "topk_batch", lambda *a: calls.append(1) or batch(*a))
    got = {(r["clusters"], r["k"]): (r["jaccard"], r["share_alike"]) for r in experiments.real_tradeoff(spark, sf, clusters=(1, 5), ks=(3, 10), queries=4).collect()}
    assert len(calls) == 1 and set(got) == {(c, k) for c in (1, 5, len(chain.names)) for k in (3, 10)}
    asked = synth.gen_queries(chain.relation, chain.attributes, 4)
    own = chain.store.buckets.select("order_id", F.col("order_id").alias("rep_id"))
    full = materialise(experiments.batch_answers(chain, asked, own, 10), "full")
    reps = chain.representatives(5, "reverse")
    assigned = refine.assign(chain.packed, reps)
    known = refine.assign_known(chain.distances, chain.names, spark.createDataFrame([(0, r) for r in reps], "x int, rep_id string"))
    assert rows(known, "order_id", "rep_id", "d") == rows(assigned, "order_id", "rep_id", "d")
    few = materialise(experiments.batch_answers(chain, asked, assigned, 10), "few")
    for k in (3, 10):
        alike = measures.jaccard_by_query(full, few, k)
        assert got[5, k] == (round(alike.agg(F.avg("jaccard")).first()[0], 6), round(measures.share_at_least(alike, "jaccard", 0.8).first()[0], 6))
        assert got[len(chain.names), k] == (1.0, 1.0)
