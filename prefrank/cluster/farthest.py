"""Representatives by farthest-first traversal: no matrix, one pass over the orders a representative."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefrank.cluster.distance import array_footrule
from prefrank.session import materialise


def cluster_farthest_first(packed: DataFrame, count: int, first: str | None = None, seed: str | None = None) -> list[str]:
    """Names of `count` orders, then always the one farthest from all so far (ties: smallest).

    The first one is the order named, or with a seed the one whose name hashes lowest with it, or the smallest. packed is
    a stored table; only a number an order is written between the rounds.
    """
    row = F.struct("pos2", "head", "cnt")
    if first is None:
        names = packed.select("order_id")
        by = F.struct(F.md5(F.concat_ws(":", F.lit(seed), "order_id").cast("binary")), "order_id") if seed is not None else F.col("order_id")
        first = names.agg(F.min_by("order_id", by)).first()[0]
    reps: list[str] = [] if first is None else [first]
    near = None
    while reps and len(reps) < count:
        last = packed.where(F.col("order_id") == reps[-1]).select(row.alias("b"))
        new = packed.select("order_id", row.alias("a")).crossJoin(F.broadcast(last)).select("order_id", array_footrule("a", "b").alias("new"))  # one row
        if near is not None:
            new = new.join(near, "order_id").select("order_id", F.least("d", "new").alias("new"))
        near = materialise(new.withColumnRenamed("new", "d"), "near")
        best = near.where(~F.col("order_id").isin(reps)).orderBy(F.desc("d"), "order_id").select("order_id").first()
        if best is None:
            break
        reps.append(best[0])
    return reps


def seeded_name(names: list[str], seed: str) -> str:
    """The name that hashes lowest with a seed."""
    return min(names, key=lambda x: (hashlib.md5(f"{seed}:{x}".encode()).hexdigest(), x))
