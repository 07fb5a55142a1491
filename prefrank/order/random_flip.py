"""A random order or its reverse, whichever agrees more: at least half of the optimum."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefrank.order.agree import agree, ranked, reverse


def order_random_flip(nodes: DataFrame, edges: DataFrame, counts: DataFrame, seed: str = "flip") -> DataFrame:
    """(class_id, sig_id, rank) for nodes (class_id, sig_id); a tie keeps the random order."""
    drawn = ranked(nodes.select("class_id", "sig_id"), F.md5(F.concat_ws(":", F.lit(seed), "class_id", "sig_id").cast("binary")), "sig_id")
    there = agree(drawn, edges, counts)
    keep = there.select("class_id", (F.round(2 * F.col("agree") - F.col("n") * (F.col("n") - 1) / 2, 6) >= 0).alias("keep"))
    flipped = reverse(drawn).withColumnRenamed("rank", "back")
    both = drawn.join(flipped, ["class_id", "sig_id"]).join(keep, "class_id")
    return both.select("class_id", "sig_id", F.when(F.col("keep"), F.col("rank")).otherwise(F.col("back")).alias("rank"))
