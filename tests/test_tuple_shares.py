"""Shares of tuples are worked out once a pair of signatures, however many pairs of tuples have them."""

from pyspark.sql import functions as F

from prefrank import prefs


def test_shares_are_rounded_before_tuples_meet(spark):
    rows = [(t, "1", ("y", "x")[t % 2]) for t in range(12)]
    stated = spark.createDataFrame([("a=1", "b=x", "b=y", 2.0), ("a=1", "b=y", "b=x", 1.0)], "class_id string, better string, worse string, weight double")
    r = spark.createDataFrame(rows, "tid long, a string, b string")
    got = prefs.effective_preference_tuples(r, stated, ("a", "b"), digits=3)
    assert got.columns == prefs.effective_preference_tuples(r, stated, ("a", "b")).columns
    assert {(x["src"] % 2, x["eff"]) for x in got.collect()} == {(0, 0.333), (1, 0.667)} and got.count() == 36
    text = got.select("src", "dst", "eff")._jdf.queryExecution().optimizedPlan().toString()
    assert "round(" not in text and " / " not in text
    assert all(x["eff"] == round(x["fwd"] / (x["fwd"] + x["back"]), 3) for x in got.where(F.col("src") < 4).collect())
