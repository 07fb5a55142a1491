"""Top-k by weighted position scores: scan, threshold merge, median rank, and the direct way.

`store` is an OrderStore, `sigs` carries the attributes and counts, `tuples` (tid, sig_id, twin) leads to the tuples.
Answers are worked out on signatures; of the tuples only the first k twins of the best ones are read.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank.prefs import context_similarity
from prefrank.query.plan import plan_lists, select_conjunction
from prefrank.session import local_rows, materialise
from prefrank.store import OrderStore, positions

Lists = list[tuple[str, float]]
ENTRIES = 4096  # of every list that a merge reads at first: no more than a row group


def weights_frame(store: OrderStore, lists: Lists) -> DataFrame:
    """(order_id, w, bucket2) of the weighted lists: as many rows as there are representatives."""
    rows = store.bucket_rows
    return local_rows(store.spark, [(x, float(w), rows[x][1]) for x, w in lists], "order_id string, w double, bucket2 long")


def unasserted(store: OrderStore, lists: Lists) -> float:
    """The score of a tuple that stands in every list's bucket."""
    return sum(w * (2 * store.n - store.bucket_rows[x][1] + 2) / 2 for x, w in lists)


def signature_scores(store: OrderStore, sigs: DataFrame, lists: Lists) -> DataFrame:
    """(sig_id, base, step) for sigs (sig_id): the first twin's weighted score, and what each further twin loses.

    Only the heads of the weighted lists are read: a head's entry adds what it is better or worse than its bucket.
    """
    if not lists:
        return sigs.select("sig_id", F.lit(0.0).alias("base"), F.lit(0.0).alias("step"))
    read = store.prefix([x for x, _ in lists]).join(F.broadcast(weights_frame(store, lists)), "order_id")
    gains = read.groupBy("sig_id").agg(F.sum(F.col("w") * (F.col("bucket2") - F.col("pos2")) / 2).alias("gain"), F.sum("w").alias("step"))
    scored = sigs.select("sig_id").join(gains, "sig_id", "left")
    return scored.select("sig_id", (F.lit(unasserted(store, lists)) + F.coalesce("gain", F.lit(0.0))).alias("base"), F.coalesce("step", F.lit(0.0)).alias("step"))


def answer(scored: DataFrame, k: int, offset: int = 0) -> DataFrame:
    """(rank, tid, score) of the best k after offset; equal scores by tid."""
    if k <= 0 or offset < 0:
        raise ValueError("k is at least 1 and offset at least 0")
    best = scored.withColumn("score", F.round("score", 6)).orderBy(F.desc("score"), "tid").limit(offset + k)
    ranked = best.withColumn("rank", F.row_number().over(W.orderBy(F.desc("score"), "tid")))
    return ranked.where(F.col("rank") > offset).select("rank", "tid", "score")


def fallback(store: OrderStore, lists: Lists, on_no_context: str) -> Lists:
    """What weighs when no list does: nothing (answers by tid), or with "uniform" every stored order 1."""
    if on_no_context not in ("tid", "uniform"):
        raise ValueError("on_no_context is 'tid' or 'uniform'")
    return [(x, 1.0) for x in store.names] if not lists and on_no_context == "uniform" else lists


def topk_scan(store: OrderStore, sigs: DataFrame, tuples: DataFrame, query: dict[str, str] | None, lists: Lists, k: int, offset: int = 0, on_no_context: str = "tid") -> DataFrame:
    """The exact reference: every answer tuple is scored in one pass. Without a weighted list on_no_context decides."""
    chosen = select_conjunction(sigs, query).select("sig_id")
    scores = signature_scores(store, chosen, fallback(store, lists, on_no_context))
    return answer(scores.join(tuples, "sig_id").select("tid", (F.col("base") - F.col("twin") * F.col("step")).alias("score")), k, offset)


def topk_signature(store: OrderStore, sigs: DataFrame, tuples: DataFrame, query: dict[str, str] | None, lists: Lists, k: int, on_no_context: str = "tid") -> DataFrame:
    """The same from signatures: only the k best signatures can hold an answer, and only their first k twins.

    Equal scores at the cut are all kept until tuples break the tie.
    """
    chosen = select_conjunction(sigs, query).select("sig_id")
    return best_tuples(signature_scores(store, chosen, fallback(store, lists, on_no_context)), tuples, k)


def best_tuples(scores: DataFrame, tuples: DataFrame, k: int) -> DataFrame:
    kth = scores.select(F.round("base", 6).alias("b")).orderBy(F.desc("b")).limit(k).agg(F.min("b").alias("kth"))
    cut = scores.crossJoin(F.broadcast(kth)).where(F.round("base", 6) >= F.col("kth"))  # one row
    few = tuples.where(F.col("twin") < k).join(cut, "sig_id")
    return answer(few.select("tid", (F.col("base") - F.col("twin") * F.col("step")).alias("score")), k)


@dataclass
class Trace:
    """What a threshold merge read: its stop depth, rounds and last threshold; and, counted when asked for, the tuples met by
    sorted access and the positions looked up by random access."""

    store: OrderStore
    names: list[str] = field(default_factory=list)
    depth: int = 0
    rounds: int = 0
    threshold: float = 0.0
    seen: DataFrame | None = None

    @property
    def sorted_accesses(self) -> int:
        met = F.sum(F.least("cnt", self.depth - F.col("walk_pos") + 1))
        return int(self.store.prefix(self.names, self.depth).agg(met).first()[0] or 0) if self.names else 0

    @property
    def random_accesses(self) -> int:
        return int(self.seen.agg(F.sum("lists")).first()[0] or 0) if self.seen is not None else 0


def threshold_at(store: OrderStore, lists: Lists, depth: int) -> float:
    """What an unseen tuple can score at most when every list is read to depth: a list's next score, or its bucket's."""
    rows = store.bucket_rows
    return round(sum(w * ((2 * store.n - 2 * depth + 2) / 2 if depth <= rows[x][0] else (2 * store.n - rows[x][1] + 2) / 2) for x, w in lists), 6)


def topk_threshold(store: OrderStore, sigs: DataFrame, tuples: DataFrame, query: dict[str, str] | None, lists: Lists, k: int, start: int | None = None, growth: int = 4, on_no_context: str = "tid") -> tuple[DataFrame, Trace]:
    """Threshold merge: read ever longer prefixes of the weighted lists until k answers score above what any unseen tuple could.

    A round reads only what lies between the last depth and the new one: folders are pruned by list, row groups by depth.
    Signatures met for the first time are looked up in the rank store. Depths grow by a factor, from where k answers are
    expected if they are spread evenly. Heads are walked to their end at most; what stands in every bucket then has one
    common score, and the smallest tids of it fill the answer.
    """
    lists = fallback(store, lists, on_no_context)
    trace = Trace(store, [x for x, _ in lists])
    chosen = select_conjunction(sigs, query).select("sig_id", "cnt")
    if not lists or query is None:
        return topk_scan(store, sigs, tuples, query, lists, k), trace
    if k <= 0:
        raise ValueError("k is at least 1")
    weights = F.create_map(*(F.lit(y) for x, w in lists for y in (x, float(w))))
    bucket = F.create_map(*(F.lit(y) for x in trace.names for y in (x, store.bucket_rows[x][1])))
    end = max(store.bucket_rows[x][0] for x in trace.names)
    if start is None:
        size = int(chosen.agg(F.sum("cnt")).first()[0] or 0)
        wide = max(store.bucket_rows[x][0] // max(1, store.bucket_rows[x][2]) for x in trace.names)
        start = max(64, k, 4 * k * store.n // max(1, size), ENTRIES * wide)
    ids = chosen.select("sig_id")
    depth, before = start, 0
    while True:
        trace.rounds += 1
        met = store.prefix(trace.names, depth, before).join(ids, "sig_id", "left_semi").select("sig_id").distinct()
        fresh = met if trace.seen is None else met.join(trace.seen.select("sig_id"), "sig_id", "left_anti")
        held = F.filter(F.map_entries("ranks"), lambda e: e["key"].isin(trace.names))
        looked = store.ranks.join(fresh, "sig_id").withColumn("held", held)
        one = F.aggregate("held", F.lit(0.0), lambda s, e: s + weights[e["key"]] * (bucket[e["key"]] - e["value"]) / 2)
        step = F.aggregate("held", F.lit(0.0), lambda s, e: s + weights[e["key"]])
        looked = materialise(looked.select("sig_id", (F.lit(unasserted(store, lists)) + one).alias("base"), step.alias("step"), F.size("held").alias("lists")), "looked")
        trace.seen = looked if trace.seen is None else trace.seen.union(looked)
        trace.depth, trace.threshold = min(depth, end), threshold_at(store, lists, min(depth, end + 1))
        best = best_tuples(trace.seen, tuples, k)
        rows = best.orderBy("rank").collect()  # k at most
        # above the threshold and not at it, so that ties fall as in a scan
        if sum(r["score"] > trace.threshold for r in rows) >= k or depth >= end:
            break
        before, depth = depth, depth * growth
    out = store.spark.createDataFrame(rows, best.schema)
    if depth >= end and (len(rows) < k or rows[-1]["score"] <= round(unasserted(store, lists), 6)):
        rest = ids.join(trace.seen.select("sig_id"), "sig_id", "left_anti")
        filler = tuples.where(F.col("twin") < k).join(rest, "sig_id").select("tid", F.lit(unasserted(store, lists)).alias("score")).orderBy("tid").limit(k)
        out = answer(out.select("tid", "score").union(filler), k)
    return out, trace


def ready_depth(store: OrderStore, lists: Lists, score: Column) -> Column:
    """The first depth at which the threshold is at most a score.

    The threshold is a straight line between the ends of the heads, so the depth is worked out from each piece.
    """
    ends = sorted({min(store.bucket_rows[x][0], store.n) for x, _ in lists} | {store.n})
    pieces, low = [], 1
    for high in ends:
        if high < low:
            continue
        slope = sum(w for x, w in lists if store.bucket_rows[x][0] >= low)
        level = sum(w * (store.n + 1 if store.bucket_rows[x][0] >= low else (2 * store.n - store.bucket_rows[x][1] + 2) / 2) for x, w in lists)
        at = F.greatest(F.lit(low), F.ceil((F.lit(level) - score - 1e-6) / slope)) if slope else F.when(F.lit(level) <= score + 1e-6, F.lit(low))
        pieces.append(F.when(at <= high, at))
        low = high + 1
    return F.coalesce(*pieces)


def ta_trace(store: OrderStore, sigs: DataFrame, tuples: DataFrame, query: dict[str, str], lists: Lists, k: int) -> DataFrame:
    """(stop_depth, threshold, sorted_accesses): the literal round robin's halting depth, declaratively.

    A tuple counts from the depth at which some list has shown it and the threshold has come down to its score; the merge
    halts where the k-th tuple counts. No row when fewer than k ever do.
    """
    spark = store.spark
    weights = F.broadcast(spark.createDataFrame(lists, "order_id string, w double"))
    chosen = select_conjunction(sigs, query).select("sig_id")
    placed = store.walked(sigs, [x for x, _ in lists]).join(weights, "order_id").join(chosen, "sig_id", "left_semi").join(tuples, "sig_id")
    score = F.round(F.sum(F.col("w") * (2 * store.n - positions() + 2) / 2), 6)
    seen = placed.groupBy("tid").agg(F.min(F.col("walk_pos") + F.col("twin")).alias("first"), score.alias("score"))
    ready = seen.select(F.greatest("first", ready_depth(store, lists, F.col("score"))).alias("ready"), ready_depth(store, lists, F.col("score")).alias("at")).where("at is not null")
    stop = ready.select("ready").orderBy("ready").limit(k).agg(F.max("ready").alias("stop_depth"), F.count("*").alias("c")).where(F.col("c") == k)
    lines = [F.lit(float(w)) * F.when(F.col("stop_depth") <= store.bucket_rows[x][0], (2 * store.n - 2 * F.col("stop_depth") + 2) / 2).otherwise((2 * store.n - store.bucket_rows[x][1] + 2) / 2) for x, w in lists]
    return stop.select("stop_depth", F.round(sum(lines[1:], lines[0]), 6).alias("threshold"), (F.col("stop_depth") * len(lists)).alias("sorted_accesses"))


def topk_medrank(store: OrderStore, sigs: DataFrame, tuples: DataFrame, query: dict[str, str] | None, lists: Lists, k: int, weighted: bool = False, on_no_context: str = "uniform") -> DataFrame:
    """(rank, tid, median): answers by their median position over the weighted lists (lower median; with weighted, the
    position at which half of the weight is reached). Only the first k twins of a signature can be answers."""
    lists = fallback(store, lists, on_no_context)
    return medians(store.dense(sigs, [x for x, _ in lists]), select_conjunction(sigs, query), tuples, lists, k, weighted)


def medians(dense: DataFrame, chosen: DataFrame, tuples: DataFrame, lists: Lists, k: int, weighted: bool, least: int = 0) -> DataFrame:
    """Of the entries dense (order_id, sig_id, asserted, pos2), tuples in at least `least` of the lists."""
    spark = dense.sparkSession
    weights = F.broadcast(spark.createDataFrame(lists or [("", 0.0)], "order_id string, w double"))
    at = dense.join(weights, "order_id").join(chosen.select("sig_id"), "sig_id", "left_semi").join(tuples.where(F.col("twin") < k), "sig_id")
    w = W.partitionBy("tid").orderBy("p2", "order_id").rowsBetween(W.unboundedPreceding, 0)
    share = F.col("w") if weighted else F.lit(1.0)
    whole = sum(x if weighted else 1.0 for _, x in lists)
    run = at.select("tid", "order_id", positions().alias("p2"), share.alias("w")).withColumn("sum", F.sum("w").over(w))
    median = run.where(F.col("sum") * 2 >= whole - 1e-9).groupBy("tid").agg((F.min("p2") / 2).alias("median"))
    best = median.orderBy("median", "tid").limit(k)
    return best.select(F.row_number().over(W.orderBy("median", "tid")).alias("rank"), "tid", "median")


def topk_medrank_prefix(store: OrderStore, sigs: DataFrame, tuples: DataFrame, query: dict[str, str] | None, lists: Lists, k: int, start: int | None = None, growth: int = 4) -> tuple[DataFrame, int]:
    """The same by walking the lists side by side, and the depth that was read: once k answers have been met in half of
    the lists, nobody further down can have a smaller median."""
    lists = fallback(store, lists, "uniform")
    names = [x for x, _ in lists]
    chosen = materialise(select_conjunction(sigs, query).select("sig_id", "cnt"), "chosen")
    depth = start or max(64, 4 * k)
    while True:
        head = store.prefix(names, depth).select("order_id", "sig_id", F.lit(True).alias("asserted"), "pos2")
        # a bucket is met as a whole, at its common position
        full = [x for x in names if store.bucket_rows[x][1] <= 2 * depth]
        late = store.dense(sigs, full).where("not asserted").select("order_id", "sig_id", "asserted", "pos2") if full else None
        read = head if late is None else head.union(late)
        best = materialise(medians(read, chosen, tuples, lists, k, False), "medians")
        inside = best.where(F.col("median") <= depth).count()
        if inside >= k or depth >= store.n:
            return best, depth
        depth *= growth


def topk_batch(store: OrderStore, sigs: DataFrame, tuples: DataFrame, queries: DataFrame, weights: DataFrame, k: int) -> DataFrame:
    """(qid, rank, tid, score) of many queries (qid, items array<string>) at once, with weights (qid, order_id, w)."""
    attrs = [c for c in sigs.columns if c not in ("sig_id", "cnt")]
    held = sigs.select("sig_id", F.array_compact(F.array(*(F.concat(F.lit(f"{a}="), F.col(a)) for a in attrs))).alias("held"))
    # queries that ask for the same are looked up once
    alike = queries.select("qid", F.array_sort("items").alias("items"))
    chosen = F.broadcast(alike.select("items").distinct()).join(held, F.size(F.array_except("items", "held")) == 0).select("items", "sig_id")
    chosen = chosen.join(F.broadcast(alike), "items").select("qid", "sig_id")
    weights = materialise(weights.where("w > 0").join(store.buckets, "order_id"), "weights")
    base = weights.groupBy("qid").agg(F.sum(F.col("w") * (2 * store.n - F.col("bucket2") + 2) / 2).alias("all"))
    # a head's entry adds what it is better or worse than its bucket
    gains = store.heads.join(weights.select("qid", "order_id", "w", "bucket2"), "order_id").join(chosen, ["qid", "sig_id"])
    gains = gains.groupBy("qid", "sig_id").agg(F.sum(F.col("w") * (F.col("bucket2") - F.col("pos2")) / 2).alias("gain"), F.sum("w").alias("step"))
    per_sig = chosen.join(base, "qid").join(gains, ["qid", "sig_id"], "left").fillna(0.0, ["gain", "step"]).select("qid", "sig_id", (F.col("all") + F.col("gain")).alias("base"), "step")
    few = per_sig.join(tuples.where(F.col("twin") < k), "sig_id").select("qid", "tid", F.round(F.col("base") - F.col("twin") * F.col("step"), 6).alias("score"))
    rank = F.row_number().over(W.partitionBy("qid").orderBy(F.desc("score"), "tid"))
    return few.withColumn("rank", rank).where(F.col("rank") <= k).select("qid", "rank", "tid", "score")


def weighted_edges(edges: DataFrame, query: dict[str, str]) -> DataFrame:
    """One class "query" whose evidence is that of all classes, each weighed by its similarity with the query.

    A pair's share is its weighted effective preference; weight tells how much of it there is.
    """
    sims = context_similarity(query, edges.select("class_id").distinct()).where("sim > 0")
    pooled = edges.join(F.broadcast(sims), "class_id").groupBy("src", "dst").agg(F.sum(F.col("sim") * F.col("eff")).alias("f"), F.sum("sim").alias("weight"))
    return pooled.select(F.lit("query").alias("class_id"), "src", "dst", (F.col("f") / F.col("weight")).alias("eff"), "weight")


def rank_objective(order: DataFrame, edges: DataFrame, query: dict[str, str], counts: DataFrame) -> float:
    """What a ranking (sig_id, rank) of the answer gains over no evidence: sum over pairs of weight * (share - 1/2)."""
    own = weighted_edges(edges, query)
    at = lambda end: order.join(counts, "sig_id").select(F.col("sig_id").alias(end), F.col("rank").alias(f"r_{end}"), F.col("cnt").alias(f"c_{end}"))
    placed = own.join(at("src"), "src").join(at("dst"), "dst")
    gain = F.col("weight") * F.col("c_src") * F.col("c_dst") * F.when(F.col("r_src") < F.col("r_dst"), F.col("eff") - 0.5).otherwise(0.5 - F.col("eff"))
    return float(placed.agg(F.sum(gain)).first()[0] or 0.0)


def rank_direct(sigs: DataFrame, edges: DataFrame, query: dict[str, str], method: str = "potential") -> DataFrame:
    """(sig_id, rank) of the answer's signatures from the weighted evidence itself, without stored orders."""
    from prefrank.order.markov import order_markov
    from prefrank.order.potential import order_potential
    from prefrank.order.random_flip import order_random_flip

    chosen = select_conjunction(sigs, query).select(F.lit("query").alias("class_id"), "sig_id", "cnt")
    inside = chosen.select("sig_id")
    own = weighted_edges(edges, query).join(inside.withColumnRenamed("sig_id", "src"), "src", "left_semi").join(inside.withColumnRenamed("sig_id", "dst"), "dst", "left_semi")
    # the weight of a pair tempers its share, so that the potential sums weight * (share - 1/2)
    top = own.agg(F.max("weight")).first()[0] or 1.0
    own = own.withColumn("eff", 0.5 + (F.col("eff") - 0.5) * F.col("weight") / F.lit(top))
    how = {"potential": order_potential, "markov": order_markov, "random_flip": order_random_flip}[method]
    return how(chosen.select("class_id", "sig_id"), own, chosen.select("sig_id", "cnt")).select("sig_id", "rank")


def lists_for(query: dict[str, str], assignment: DataFrame) -> Lists:
    """Weights of the representatives of an assignment (order_id, rep_id) for a query."""
    from prefrank.prefs import group_similarity

    sims = context_similarity(query, assignment.select(F.col("order_id").alias("class_id")))
    return plan_lists(group_similarity(sims, assignment))
