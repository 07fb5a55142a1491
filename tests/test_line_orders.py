"""The ordering experiments rank the signatures of the given lines."""

import duckdb
import pytest
from pyspark.sql import functions as F

from prefrank import synth
from prefrank.order.agree import agree
from prefrank.order.markov import order_markov
from prefrank.order.potential import order_potential
from prefrank.workloads import experiments, grids


@pytest.mark.parametrize("attrs", [("brand", "ptype", "shipyear"), ("brand", "linestatus", "ptype", "shipyear")])
def test_the_hidden_order_is_that_of_the_lines_mean_prices(spark, sf, attrs):
    got = sorted(map(tuple, grids.line_truth(spark, sf, attrs).collect()))
    keys = ", ".join(attrs)
    lines = f"(select p_brand as brand, p_type as ptype, l_linestatus as linestatus, year(l_shipdate) as shipyear, l_extendedprice::decimal(18, 2) as price from '{sf}/lineitem.parquet' join '{sf}/part.parquet' on l_partkey = p_partkey)"
    numbered = f"(select row_number() over (order by {keys}) as sig_id, round(sum(price)::double / count(*), 6) as price from {lines} group by {keys})"
    assert got == sorted(duckdb.sql(f"select sig_id, row_number() over (order by price desc, sig_id) from {numbered}").fetchall())


def test_a_cell_with_a_given_hidden_order_equals_the_engine(spark):
    n = 30
    truth = spark.range(1, n + 1).select(F.col("id").cast("int").alias("sig_id"), ((F.col("id") * 7) % 31).cast("int").alias("rank"))
    drawn = synth.gen_acyclic(truth, (0.4,), ("general", "strict"), 2).cache()
    nodes, counts = drawn.select("class_id").distinct().crossJoin(truth.select("sig_id")), truth.select("sig_id", F.lit(1).cast("long").alias("cnt"))
    best = {r["class_id"]: r["agree"] for r in agree(nodes.join(truth, "sig_id"), drawn, counts).collect()}
    grid = {(r["method"], r["kind"]): (r["ratio"], r["n"]) for r in grids.ordering_grid(spark, levels=(0.4,), runs=2, methods=("potential", "evidence_maxdeg"), truth=truth).collect()}
    for name, order in (("potential", order_potential), ("evidence_maxdeg", order_markov)):
        own = agree(order(nodes, drawn, counts), drawn, counts).collect()
        for kind in ("general", "strict"):
            ratios = [r["agree"] / best[r["class_id"]] for r in own if r["class_id"].startswith(kind)]
            assert grid[name, kind] == (pytest.approx(sum(ratios) / len(ratios), abs=1e-6), n)


def test_the_registered_experiments_take_every_signature_of_the_lines(spark, sf):
    count = lambda *keys: duckdb.sql(f"select count(*) from (select distinct {', '.join(keys)} from '{sf}/lineitem.parquet' join '{sf}/part.parquet' on l_partkey = p_partkey)").fetchall()[0][0]
    keys = ("p_brand", "p_type", "year(l_shipdate)")
    for name, want in (("experiment_ordering_quality", count(*keys)), ("experiment_ordering_size", count(*keys, "l_linestatus"))):
        assert {r["n"] for r in experiments.QUERIES[name](spark, sf).select("n").distinct().collect()} == {want}
