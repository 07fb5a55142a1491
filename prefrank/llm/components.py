"""Connected components by alternating star contraction, entirely in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefrank.llm.common import discard, materialise


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of edges(a, b); component is its smallest reachable node. Null ends are ignored.

    Each round hangs every node's larger neighbours, then its smaller ones, on its smallest neighbour. The rounds grow
    with the logarithm of the nodes, and a node of many edges is only ever summed, never gathered. No node but the
    smallest keeps more than one parent, so the edges end as stars.
    """
    arcs = edges.select(F.greatest("a", "b").alias("child"), F.least("a", "b").alias("parent")).where("child != parent").distinct()
    arcs = materialise(arcs, "arcs")
    while True:
        both = arcs.union(arcs.select("parent", "child")).toDF("node", "near")
        least = both.groupBy("node").agg(F.least("node", F.min("near")).alias("least"))
        large = both.join(least, "node").where("near > node").select(F.col("near").alias("child"), F.col("least").alias("parent")).distinct()
        least = large.groupBy("child").agg(F.min("parent").alias("least"))
        small = large.join(least, "child")
        small = small.select("child", F.col("least").alias("parent")).union(small.select(F.col("parent").alias("child"), F.col("least").alias("parent")))
        after = materialise(small.where("child != parent").distinct(), "arcs")
        settled = sizes(after) == sizes(arcs)
        discard(arcs)
        if settled:
            break
        arcs = after
    return after.toDF("node", "component").union(after.select("parent", "parent").distinct())


def sizes(arcs: DataFrame) -> tuple:
    """Tells two sets of arcs apart: their number and a sum of their hashes."""
    return tuple(arcs.agg(F.count("*"), F.sum(F.xxhash64("child", "parent").cast("decimal(38,0)"))).first())
