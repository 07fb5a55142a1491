"""Ranked answers: the worked example, agreement of all ways to compute them, the SQL front."""

import pytest

from prefrank import synth
from prefrank.query.plan import parse_conjunctive
from prefrank.query.topk import ta_trace, threshold_at, topk_medrank, topk_medrank_prefix, topk_scan, topk_signature, topk_threshold
from prefrank.workloads import experiments
from prefrank.workloads.chain import Chain


@pytest.fixture(scope="module")
def chain(spark, sf):
    return Chain.shared(spark, sf)


def test_worked_example(spark, sf):
    rows = spark.createDataFrame([(1, "en", "src0", "1"), (2, "en", "src1", "1"), (3, "en", "src0", "0"), (4, "de", "src2", "1"), (5, "de", "src3", "1"), (6, "en", "src1", "0")], "tid long, lang string, source string, quality string")
    got = [(r["tid"], round(r["score"], 4)) for r in experiments.narrow_context(spark, sf, rows).orderBy("rank").collect()]
    assert got == [(1, 8.5355), (2, 8.1213)]


def test_worked_example_on_documents(spark):
    got = [(r["tid"], round(r["score"], 4)) for r in experiments.narrow_context(spark, "/root/testdata/sf0.01").orderBy("rank").collect()]
    assert got == [(1, 672.6503), (61, 670.9432), (81, 669.2361), (121, 667.5290), (261, 665.8219), (140, 665.4285), (321, 664.1148), (200, 663.7214), (361, 662.4077), (520, 662.0143)]


def rows_of(df, *columns):
    return [tuple(r[c] for c in columns) for r in df.orderBy("rank").collect()]


def test_every_way_gives_the_scan(chain):
    assigned = chain.assignment(3)
    given = chain.store, chain.sigs, chain.tuples
    for query in [*synth.gen_queries(chain.relation, chain.attributes, 2), {"lang": "xx"}, {}]:
        lists = chain.lists(query, assigned)
        for k in (1, 7, 500):
            want = rows_of(topk_scan(*given, query, lists, k), "tid", "score")
            assert len(want) == min(k, chain.relation.where(" and ".join(f"{a} = '{v}'" for a, v in query.items()) or "true").count())
            best, trace = topk_threshold(*given, query, lists, k, start=4)
            assert rows_of(best, "tid", "score") == want
            assert trace.depth <= chain.n and trace.sorted_accesses <= trace.depth * max(1, len(lists))
            assert rows_of(topk_signature(*given, query, lists, k), "tid", "score") == want


def test_threshold_merge_reads_prefixes_and_halts_where_the_threshold_says(chain):
    query = {"lang": "en"}
    lists = chain.lists(query, chain.assignment(4))
    best, trace = topk_threshold(chain.store, chain.sigs, chain.tuples, query, lists, 3, start=4, growth=2)
    assert trace.threshold == threshold_at(chain.store, lists, trace.depth) and min(r["score"] for r in best.collect()) >= trace.threshold
    prefix = chain.store.prefix([x for x, _ in lists], trace.depth)
    assert trace.sorted_accesses == prefix.agg({"cnt": "sum"}).first()[0] - sum(max(0, r["walk_pos"] + r["cnt"] - 1 - trace.depth) for r in prefix.collect())
    plan = prefix._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "order_id" in plan.split("PartitionFilters")[1] and "LessThanOrEqual(walk_pos" in plan
    plan = ta_trace(chain.store, chain.sigs, chain.tuples, query, lists, 3)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan


def test_walked_medians_are_those_of_the_whole_lists(chain):
    for query in ({"lang": "en"}, {"quality": "1", "toxic": "0"}):
        lists = chain.lists(query, chain.assignment(4)) or chain.all_lists(query)
        for k in (1, 12):
            want = rows_of(topk_medrank(chain.store, chain.sigs, chain.tuples, query, lists, k), "tid", "median")
            assert rows_of(topk_medrank_prefix(chain.store, chain.sigs, chain.tuples, query, lists, k, start=3)[0], "tid", "median") == want


def test_no_context_falls_back_as_told(chain):
    given = chain.store, chain.sigs, chain.tuples
    every = [(x, 1.0) for x in chain.store.names]
    query = {"toxic": "1"}
    want = rows_of(topk_scan(*given, query, every, 5), "tid", "score")
    for way in (topk_scan, topk_signature, lambda *a, **k: topk_threshold(*a, **k)[0]):
        assert rows_of(way(*given, query, [], 5, on_no_context="uniform"), "tid", "score") == want
        plain = rows_of(way(*given, query, [], 5), "tid", "score")
        assert [x[1] for x in plain] == [0.0] * len(plain) and [x[0] for x in plain] == sorted(x[0] for x in plain)


def test_online_plans_sort_no_tuples(chain):
    lists = chain.lists({"lang": "en"}, chain.assignment(3))
    plan = topk_signature(chain.store, chain.sigs, chain.tuples, {"lang": "en"}, lists, 5)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Window") <= 1 and "LessThan(twin,5)" in plan


def test_all_orders_for_themselves_lose_nothing(chain):
    query = {"lang": "en"}
    own = chain.assignment(len(chain.names))
    assert sorted(chain.lists(query, own)) == sorted(chain.all_lists(query))


def test_pages_medians_and_bad_arguments(chain):
    lists = chain.all_lists({"lang": "en"})
    scan = lambda k, o=0: [r["tid"] for r in topk_scan(chain.store, chain.sigs, chain.tuples, {"lang": "en"}, lists, k, o).orderBy("rank").collect()]
    assert scan(10)[5:] == scan(5, 5)
    assert topk_medrank(chain.store, chain.sigs, chain.tuples, {"lang": "en"}, lists, 5, weighted=True).count() == 5
    with pytest.raises(ValueError):
        scan(0)


def test_sql_front():
    assert parse_conjunctive("SELECT * FROM r WHERE a = 'x and y' AND b = 3") == ("r", {"a": "x and y", "b": "3"})
    assert parse_conjunctive("select a from r") == ("r", {})
    assert parse_conjunctive("select a from r where a = 'x' and a = 'y'") == ("r", None)
    assert parse_conjunctive("select a from r where a = 'it''s'") == ("r", {"a": "it's"})
    for bad in ("select * from r where a < 3", "select * from r where a = 1 or b = 2", "delete from r", "select * from r, s where a = 1"):
        with pytest.raises(ValueError):
            parse_conjunctive(bad)
