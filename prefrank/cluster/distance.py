"""Distances between orders, exact on signatures with their tuples counted, and doubled so that they are integers."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank.session import materialise, seeded_uniform


def twin_gap(a: Column, b: Column, cnt: Column, a_head: Column, b_head: Column) -> Column:
    """Sum over a signature's twins of the distance of their doubled positions.

    Twins step by two in a head and stand still in a bucket, so between the two kinds the terms are an arithmetic
    series that may change sign once.
    """
    d = F.when(a_head, a - b).otherwise(b - a)  # the stepping side minus the still one
    flips = F.greatest(F.lit(0), F.least(cnt, F.floor((1 - d) / 2)))  # how many terms are negative
    series = lambda k: k * d + k * (k - 1)
    return F.when(a_head == b_head, cnt * F.abs(a - b)).otherwise(series(cnt) - 2 * series(flips)).cast("long")


def pack_orders(mixed: DataFrame) -> DataFrame:
    """One row per order: arrays of doubled positions, head flags and counts over the signatures, in the order of sig_id."""
    rows = F.sort_array(F.collect_list(F.struct("sig_id", "pos2", "asserted", "cnt")))
    packed = mixed.groupBy("order_id").agg(rows.alias("rows"))
    return packed.select("order_id", F.col("rows.pos2").alias("pos2"), F.col("rows.asserted").alias("head"), F.col("rows.cnt").alias("cnt"))


def array_footrule(a: str, b: str) -> Column:
    """Doubled footrule of two packed orders (struct columns a and b) with the same signatures."""
    terms = F.zip_with(F.arrays_zip(f"{a}.pos2", f"{a}.head", f"{a}.cnt"), F.arrays_zip(f"{b}.pos2", f"{b}.head"), lambda x, y: twin_gap(x["pos2"], y["pos2"], x["cnt"], x["head"], y["head"]))
    return F.aggregate(terms, F.lit(0).cast("long"), lambda s, x: s + x)


def inversions(a: np.ndarray, a_bucket: np.ndarray, b: np.ndarray, b_bucket: np.ndarray, cnt: np.ndarray, tie_penalty: float) -> float:
    """Pairs of tuples that two orders rank oppositely; a pair tied in one order only costs tie_penalty.

    Twins of a signature are never inverted, but are tied where it is in a bucket. Inversions are counted while merging
    runs of doubling width, all merges of a width at once, so memory grows with the signatures and not with their pairs.
    """
    total = inverted_weight(b[np.lexsort((b, a))], cnt[np.lexsort((b, a))])
    if tie_penalty:
        both = np.unique(np.stack([a, b]), axis=1, return_inverse=True)[1].ravel()
        ties = tied_weight(a, cnt) + tied_weight(b, cnt) - 2 * tied_weight(both, cnt)
        total += tie_penalty * (ties + float((cnt * (cnt - 1) / 2)[a_bucket != b_bucket].sum()))
    return total


def tied_weight(x: np.ndarray, cnt: np.ndarray) -> float:
    """The products of counts, summed over the pairs with equal x."""
    group = np.unique(x, return_inverse=True)[1]
    sums, squares = np.bincount(group, weights=cnt), np.bincount(group, weights=cnt * cnt)
    return float((sums * sums - squares).sum() / 2)


def inverted_weight(x: np.ndarray, cnt: np.ndarray) -> float:
    """The products of counts, summed over the pairs that x has in descending order."""
    n = len(x)
    x = np.unique(x, return_inverse=True)[1].astype(np.int64)
    cnt = cnt.astype(float)
    total, width = 0.0, 1
    while width < n:
        pair = np.arange(n) // (2 * width)
        left = np.arange(n) // width % 2 == 0
        # runs are sorted, and pair * n keeps the merges of one width apart
        key = pair * n + x
        keys, weights = key[left], np.r_[0.0, cnt[left].cumsum()]
        ends = np.searchsorted(pair[left], pair[~left], side="right")
        above = weights[ends] - weights[np.searchsorted(keys, key[~left], side="right")]
        total += float((above * cnt[~left]).sum())
        order = np.argsort(key, kind="stable")
        x, cnt = x[order], cnt[order]
        width *= 2
    return total


def distance_matrix(mixed: DataFrame, metric: str = "footrule", tie_penalty: float = 0.0, sample: float | None = None) -> DataFrame:
    """(i, k, d), i < k. The footrule is doubled; sample keeps about that share of the signatures and scales up."""
    if sample:
        mixed = mixed.where(seeded_uniform("sample", F.col("sig_id")) < sample)
    found = block_matrix(pack_orders(mixed), metric, tie_penalty)
    return found.withColumn("d", F.round(F.col("d") / sample).cast("long")) if sample else found


def block_matrix(packed: DataFrame, metric: str = "footrule", tie_penalty: float = 0.0, cells: int = 4_000_000) -> DataFrame:
    """(i, k, d), i < k: the distance of every pair, a block of orders against a block at a time, by an Arrow function.

    A block holds about `cells` positions at most, whatever the number of orders and signatures. A block is sent to every
    other one, so positions travel as often as there are blocks and no table is nested in another.
    """
    packed = materialise(packed, "packed")
    m, g = packed.agg(F.count("*"), F.max(F.size("pos2"))).first()
    blocks = max(1, -(-m * max(1, g or 1) // cells), min(16, m // 32))
    rows = packed.select(F.pmod(F.xxhash64("order_id"), F.lit(blocks)).alias("block"), F.struct(F.col("order_id").cast("string").alias("name"), "pos2", "head", "cnt").alias("row"))
    held = rows.groupBy("block").agg(F.collect_list("row").alias("rows"))
    # every pair of blocks is a key of its own, on either side
    others = F.transform(F.sequence(F.lit(0), F.lit(blocks - 1)), lambda o: F.struct(F.least("block", o.cast("long")).alias("x"), F.greatest("block", o.cast("long")).alias("y")))
    dealt = held.select("block", "rows", F.explode(F.array_distinct(others)).alias("p")).select("p.x", "p.y", "block", "rows")
    a, b = dealt.where("block = x").select("x", "y", F.col("rows").alias("a")), dealt.where("block = y").select("x", "y", F.col("rows").alias("b"))
    pairs = a.join(b, ["x", "y"])

    def run(batches):
        for batch in batches:
            for x, y, own, far in zip(batch["x"].to_pylist(), batch["y"].to_pylist(), batch["a"], batch["b"]):
                (a, pa_, ha), (names, pb, hb), same = matrices(own.values), matrices(far.values), x == y
                cnt = own.values.field("cnt")[0].values.to_numpy(zero_copy_only=False)
                for k, name in enumerate(a):
                    use = [j for j in range(len(names)) if (name < names[j] if same else name != names[j])]
                    if metric == "kendall":
                        d = pa.array([inversions(pa_[k], ~ha[k], pb[j], ~hb[j], cnt.astype(float), tie_penalty) for j in use], pa.float64())
                    else:
                        d = pa.array(gaps(pa_[k], ha[k], pb[use], hb[use], cnt).sum(1), pa.int64())
                    ends = [sorted((name, names[j])) for j in use]
                    yield pa.RecordBatch.from_arrays([pa.array([e[0] for e in ends], pa.string()), pa.array([e[1] for e in ends], pa.string()), d], ["i", "k", "d"])

    return pairs.select("x", "y", "a", "b").mapInArrow(run, f"i string, k string, d {'double' if metric == 'kendall' else 'long'}")


def matrices(rows: pa.StructArray) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Names, positions and head flags of packed orders, a row an order, straight from Arrow's buffers."""
    pos, head = (rows.field(x).flatten().to_numpy(zero_copy_only=False).reshape(len(rows), -1) for x in ("pos2", "head"))
    return rows.field("name").to_pylist(), pos, head


def gaps(a: np.ndarray, a_head: np.ndarray, b: np.ndarray, b_head: np.ndarray, cnt: np.ndarray) -> np.ndarray:
    """twin_gap for arrays."""
    d = np.where(a_head, a - b, b - a)
    flips = np.clip((1 - d) // 2, 0, cnt)
    return np.where(a_head == b_head, cnt * np.abs(a - b), cnt * d + cnt * (cnt - 1) - 2 * (flips * d + flips * (flips - 1)))


def distance_to_set(packed: DataFrame, reps: DataFrame, broadcast_bytes: int = 64 << 20) -> DataFrame:
    """(order_id, rep_id, d): each order's nearest representative by doubled footrule; ties go to the smaller name.

    reps are packed orders; as many of them go to every task at a time as fit into broadcast_bytes.
    """
    row = F.struct("pos2", "head", "cnt")
    own = packed.select("order_id", row.alias("a"))
    reps = materialise(reps, "reps")
    names, g = [r["order_id"] for r in reps.select("order_id").orderBy("order_id").collect()], reps.agg(F.max(F.size("pos2"))).first()[0]
    each = max(1, broadcast_bytes // (17 * max(1, g or 1)))
    parts = []
    for at in range(0, max(1, len(names)), each):
        few = reps.where(F.col("order_id").isin(names[at : at + each])).select(F.col("order_id").alias("rep_id"), row.alias("b"))
        parts.append(own.crossJoin(F.broadcast(few)).select("order_id", F.struct(array_footrule("a", "b").alias("d"), "rep_id").alias("at")))
    near = reduce(DataFrame.union, parts)
    best = near.groupBy("order_id").agg(F.min("at").alias("at"))
    return best.select("order_id", "at.rep_id", "at.d")


def footrule_long(orders: DataFrame) -> DataFrame:
    """(i, k, d) of orders (order_id, node_id, pos) in long form, by one self-join on the node; not doubled."""
    a = orders.select(F.col("order_id").alias("i"), "node_id", F.col("pos").alias("p"))
    b = orders.select(F.col("order_id").alias("k"), "node_id", F.col("pos").alias("q"))
    return a.join(b, "node_id").where("i < k").groupBy("i", "k").agg(F.sum(F.abs(F.col("p") - F.col("q"))).alias("d"))


def as_mixed(orders: DataFrame) -> DataFrame:
    """Total orders (order_id, node_id, pos) as mixed orders without a bucket, every node a signature of one tuple."""
    return orders.select(F.col("order_id").cast("string").alias("order_id"), F.col("node_id").alias("sig_id"), F.lit(1).cast("long").alias("cnt"), F.lit(True).alias("asserted"), (2 * F.col("pos")).cast("long").alias("pos2"))


def rank_of(orders: DataFrame, *by: Column) -> DataFrame:
    return orders.withColumn("pos", F.row_number().over(W.partitionBy("order_id").orderBy(*by)).cast("long"))
