"""Every query with SQL equals it; streams equal their batch; plans are what they should be."""

import os

import duckdb
import pytest
from pyspark.sql import functions as F

from prefrank import catalogs, ops, registry, store
from prefrank.stream import votes
from prefrank.workloads.chain import Chain


@pytest.fixture(scope="module")
def sql(sf):
    con = duckdb.connect()
    for f in os.listdir(sf):
        con.sql(f"create view {f.removesuffix('.parquet')} as select * from read_parquet('{sf}/{f}')")
    return con




@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_its_sql(spark, sf, sql, name):
    got = registry.queries()[name](spark, sf)
    want = sql.sql(registry.oracle_sql()[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    place = [want.columns.index(c) for c in columns]
    key = lambda row: tuple((x is None, str(x)) for x in row)
    a = sorted((tuple(r) for r in got.select(columns).collect()), key=key)
    b = sorted((tuple(row[k] for k in place) for row in want.fetchall()), key=key)
    assert [[None if x is None else float(x) if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x) for x in row] for row in a] == [[None if x is None else float(x) if not isinstance(x, (str, bool)) else str(x) for x in row] for row in b]


def test_filters_reach_the_scan(spark, sf):
    plan = ops.REGISTRY["select_above"][0](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [" in plan and "p_retailprice" in plan.split("PushedFilters")[1] and "p_type" not in plan.split("ReadSchema")[1]


def test_top_k_is_a_heap_and_not_a_sort(spark, sf):
    plan = registry.queries()["answer_page"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "TakeOrderedAndProject" in plan


def test_late_votes_are_dropped_and_resent_ones_counted_once(spark, tmp_path):
    def batch(k, rows):
        made = spark.createDataFrame(rows, "event_id bigint, ts string, user_id bigint, event_type string, value double, props string")
        made.withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.parquet(str(tmp_path / f"in/{k}"))

    batch(1, [(1, "2024-01-01 00:10:00", 1, "view", 0.0, '{"k": 1}'), (2, "2024-01-01 09:00:00", 1, "purchase", 0.0, '{"k": 2}'), (2, "2024-01-01 09:00:00", 1, "purchase", 0.0, '{"k": 2}')])
    batch(2, [(3, "2024-01-01 00:20:00", 1, "view", 0.0, '{"k": 1}'), (4, "2024-01-01 20:00:00", 1, "view", 0.0, '{"k": 3}')])
    batch(3, [(5, "2024-01-02 20:00:00", 1, "view", 0.0, '{"k": 3}')])
    raw = spark.readStream.schema(votes.EVENTS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    got = votes.run_to_table(votes.tumbling_votes(votes.deduplicated(votes.choices(raw)), delay=None)).select(F.date_format("start", "dd HH").alias("at"), "votes").collect()
    found = {r["at"]: r["votes"] for r in got}
    assert found.get("01 09") == 1 and found.get("01 20") == 1 and found.get("01 00", 0) <= 2


def test_pairs_from_views_and_purchases(spark, sf):
    pairs = votes.views_to_purchases(catalogs.event_choices(spark, sf))
    eff = votes.running_eff(pairs)
    assert eff.where("a >= b or eff < 0 or eff > 1").count() == 0
    assert eff.agg(F.sum(F.col("fwd") + F.col("back"))).first()[0] == pairs.count()


def test_refresh_touches_only_what_votes_touch(spark, sf):
    c = Chain.shared(spark, sf)
    new = spark.createDataFrame([("lang=en", 1, 2, 5.0, 0.0)], "class_id string, src int, dst int, fwd double, back double")
    after = votes.apply_votes(c.edges, new)
    fresh = votes.refresh_touched(c.orders, new, lambda t: registry.order_potential(c.nodes.join(t, "class_id", "left_semi"), after, c.counts))
    changed = fresh.exceptAll(c.orders.select(fresh.columns)).select("class_id").distinct().collect()
    assert {r["class_id"] for r in changed} <= {"lang=en"} and fresh.count() == c.orders.count()


def test_stores_switch_versions(spark, sf, tmp_path):
    c = Chain.shared(spark, sf)
    store.publish(c.store, str(tmp_path / "s"), 1)
    store.publish(c.store, str(tmp_path / "s"), 2)
    now = store.current(spark, str(tmp_path / "s"))
    assert now.path.endswith("v=2") and now.n == c.n and now.names == c.names
    assert now.ranks.count() == c.store.ranks.count() and now.heads.count() == c.store.heads.count()
    assert now.dense(c.sigs).count() == c.mixed.count()


def test_statements_from_every_format(spark, tmp_path):
    raw = spark.createDataFrame([(["lang=en"], "a=1", "a=2", "s")], "context array<string>, better string, worse string, source string")
    for fmt in ("json", "orc", "parquet"):
        raw.write.format(fmt).save(str(tmp_path / fmt))
    raw.withColumn("context", F.array_join("context", "&")).write.option("header", True).csv(str(tmp_path / "csv"))
    (tmp_path / "text").write_text("a=1 > a=2 | lang=en | s\n# nothing\n")
    for fmt in ("json", "orc", "parquet", "csv", "text"):
        assert [tuple(r) for r in store.read_preferences(spark, str(tmp_path / fmt), fmt).collect()] == [(["lang=en"], "a=1", "a=2", "s")]


def test_a_stream_goes_on_where_it_stopped(spark, sf):
    import uuid

    raw = spark.read.schema(votes.EVENTS).parquet(f"{sf}/events.parquet")
    where, name = f"{votes.shared_dir(spark)}/resume-{uuid.uuid4().hex}", uuid.uuid4().hex
    stream = lambda: votes.choices(spark.readStream.schema(votes.EVENTS).option("recursiveFileLookup", True).parquet(where)).select("event_id", "item")
    raw.where("event_id % 2 = 0").write.parquet(f"{where}/1")
    assert votes.run_to_table(stream(), name=name).count() == raw.where("event_id % 2 = 0").count()
    raw.where("event_id % 2 = 1").write.parquet(f"{where}/2")
    after = votes.run_to_table(stream(), name=name)
    assert after.count() == after.distinct().count() == raw.count()


def test_late_rows_are_counted(spark, sf):
    kept = votes.run_to_table(votes.tumbling_votes(votes.choices(votes.replayed(spark, sf, files=4, late_share=0.2))))
    n = spark.read.parquet(f"{sf}/events.parquet").count()
    assert kept.dropped_late > 0 and kept.agg(F.sum("votes")).first()[0] < n


def test_live_orders_equal_those_of_all_choices_at_once(spark, sf):
    choices = votes.session_choices(votes.choices(spark.read.schema(votes.EVENTS).parquet(f"{sf}/events.parquet")), delay=None)
    live = votes.live_orders(votes.session_choices(votes.choices(votes.replayed(spark, sf, files=3, late_share=0.0, ended=True))), registry.order_potential)
    none = spark.createDataFrame([], "class_id string, src int, dst int, fwd double, back double")
    edges = votes.apply_votes(none, votes.votes_of(choices))
    nodes = edges.select("class_id", F.explode(F.array("src", "dst")).alias("sig_id")).distinct()
    whole = registry.order_potential(nodes, edges, nodes.select("sig_id", F.lit(1).cast("long").alias("cnt")).distinct())
    assert sorted(map(tuple, live.collect())) == sorted(map(tuple, whole.select("class_id", "sig_id", "rank").collect()))


def test_twins_are_numbered_in_ranges(spark):
    from prefrank import prefs

    r = spark.range(5000).select(F.col("id").alias("tid"), F.when(F.col("id") % 7 == 0, "a").otherwise("b").alias("x"))
    sigs = prefs.signatures(r, ("x",))
    got = {t["tid"]: t["twin"] for t in prefs.signature_of_tuples(r, sigs, ("x",)).collect()}
    for value in (0, 1):
        own = [t for t in range(5000) if (t % 7 == 0) == bool(value)]
        assert [got[t] for t in own] == list(range(len(own)))
