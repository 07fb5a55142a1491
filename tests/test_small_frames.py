"""What the tradeoff of stored orders reads: rules come from signatures, the driver's rows need no task, classes are dealt out."""

import pytest
from pyspark.sql import functions as F

from prefrank import catalogs, mine
from prefrank.order import markov
from prefrank.query.topk import topk_batch, topk_signature, weights_frame
from prefrank.session import local_rows
from prefrank.workloads.chain import Chain


@pytest.fixture(scope="module")
def chain(spark, sf):
    return Chain(spark, sf, catalogs.PART, max_context=2, method="markov")


def rows(df):
    return sorted(map(str, df.collect()))


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_rules_are_counted_from_signatures(chain, sf):
    support = mine.support_threshold(chain.relation.count())
    want = mine.rule_confidence(mine.itemset_counts(chain.relation, chain.attributes, 3, support), 2)
    assert rows(chain.rules) == rows(want) and want.count() > 0
    assert not any(x.endswith("part.parquet") for x in chain.rules.inputFiles())


def test_counted_rows_stand_for_their_tuples_nulls_too(spark):
    r = spark.createDataFrame([("x", "1"), ("x", "1"), ("x", None), (None, "1"), (None, None), ("y", "1")], "a string, b string")
    few = r.groupBy("a", "b").agg(F.count("*").alias("cnt"))
    assert rows(mine.itemset_counts(few, ("a", "b"), 2, 2, "cnt")) == rows(mine.itemset_counts(r, ("a", "b"), 2, 2))


def test_rows_of_the_driver_lie_in_the_plan(spark, chain):
    made = local_rows(spark, [(1, "a", ["p", "q"], 0.5), (2, None, [], None)], "k int, s string, l array<string>, w double")
    assert [tuple(r) for r in made.collect()] == [(1, "a", ["p", "q"], 0.5), (2, None, [], None)]
    assert local_rows(spark, [], "k int, l array<string>").collect() == []
    weights = weights_frame(chain.store, [(x, 1) for x in chain.names[:3]])
    assert "LocalRelation" in plan(weights) and "RDD" not in plan(weights)
    assert weights.dtypes == [("order_id", "string"), ("w", "double"), ("bucket2", "bigint")]


def test_queries_that_ask_for_the_same_are_told_apart_by_their_weights(spark, chain):
    row = chain.sigs.orderBy("sig_id").first()
    one, two = {"brand": row["brand"]}, {"ptype": row["ptype"], "brand": row["brand"]}
    lists = {0: (one, chain.names[:2]), 1: (one, chain.names[2:5]), 2: (two, chain.names[:2]), 3: ({}, chain.names[:1]), 4: ({"brand": "none"}, chain.names[:1])}
    # items in any order
    asked = local_rows(spark, [(q, sorted((f"{a}={v}" for a, v in x.items()), reverse=q == 2)) for q, (x, _) in lists.items()], "qid long, items array<string>")
    weights = local_rows(spark, [(q, o, float(k + 1)) for q, (_, names) in lists.items() for k, o in enumerate(names)], "qid long, order_id string, w double")
    got = topk_batch(chain.store, chain.sigs, chain.tuples, asked, weights, 7)
    for q, (x, names) in lists.items():
        want = topk_signature(chain.store, chain.sigs, chain.tuples, x, [(o, float(k + 1)) for k, o in enumerate(names)], 7)
        assert rows(got.where(F.col("qid") == q).select("rank", "tid", "score")) == rows(want)


def test_walks_are_dealt_by_number(spark, chain):
    got = markov.order_markov_voted(chain.matches, chain.counts)
    text = got._jdf.queryExecution().optimizedPlan().toString()
    assert "RepartitionByExpression" in text
