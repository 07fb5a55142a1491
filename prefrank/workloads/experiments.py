"""The experiments: quality of orders, of clusterings and of answers, each on data with a known truth or reference."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank import catalogs, measures, prefs, synth
from prefrank.cluster import refine
from prefrank.cluster.distance import array_footrule, as_mixed, block_matrix, pack_orders
from prefrank.cluster.farthest import cluster_farthest_first
from prefrank.cluster.reverse_greedy import cluster_reverse_greedy
from prefrank.order.agree import agree, ranked
from prefrank.order.potential import order_potential
from prefrank.order.markov import VARIANTS, order_markov
from prefrank.order.random_flip import order_random_flip
from prefrank.query.topk import lists_for, rank_direct, rank_objective, signature_scores, topk_batch, topk_scan, topk_signature
from prefrank.session import local_rows, materialise
from prefrank.store import OrderStore
from prefrank.workloads import grids
from prefrank.workloads.chain import Chain

LANGUAGES = ("en", "de", "fr", "es")


def part_truth(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(truth, counts): signatures of brand, type and size, in the hidden order of their mean price, dearest first."""
    r = catalogs.catalog(spark, sf_dir, catalogs.PART).join(catalogs.scan(spark, sf_dir, "part", "p_partkey", "p_retailprice").withColumnRenamed("p_partkey", "tid"), "tid")
    sigs = materialise(prefs.signatures(r.select("tid", "brand", "ptype", "sizeb"), ("brand", "ptype", "sizeb")), "truth-sigs")
    price = r.groupBy("brand", "ptype", "sizeb").agg(F.avg("p_retailprice").alias("price")).join(sigs, ["brand", "ptype", "sizeb"])
    truth = ranked(price.select(F.lit("truth").alias("class_id"), "sig_id", "price"), F.desc(F.round("price", 6)), "sig_id").select("sig_id", "rank")
    return materialise(truth, "truth"), sigs.select("sig_id", "cnt")


def ordering_quality(spark: SparkSession, sf_dir: str, methods: tuple[str, ...] = ("random_flip", "potential", *VARIANTS), levels: tuple[float, ...] = synth.LEVELS, kinds: tuple[str, ...] = ("general", "strict"), runs: int = 1) -> DataFrame:
    """(method, kind, p_c, ratio, half_width, runs): agreement against the hidden order's, by share of pairs with evidence."""
    truth, counts = part_truth(spark, sf_dir)
    drawn = materialise(synth.gen_acyclic(truth, levels, kinds, runs), "graph")
    edges = drawn.select("class_id", "src", "dst", "eff")
    names = drawn.select("class_id", "kind", "p_c", "run").distinct()
    nodes = names.select("class_id").crossJoin(F.broadcast(truth.select("sig_id")))
    best = agree(nodes.join(truth, "sig_id"), edges, counts).select("class_id", F.col("agree").alias("best"))
    out = None
    for method in methods:
        if method == "random_flip":
            order = order_random_flip(nodes, edges, counts)
        elif method == "potential":
            order = order_potential(nodes, edges, counts)
        else:
            order = order_markov(nodes, edges, counts, variant=method)
        own = agree(order, edges, counts).join(best, "class_id").join(names, "class_id").select(F.lit(method).alias("method"), "kind", "p_c", (F.col("agree") / F.col("best")).alias("ratio"))
        out = own if out is None else out.union(own)
    stats = measures.repeat_stats(out, ["method", "kind", "p_c"], "ratio")
    return stats.select("method", "kind", "p_c", F.round("mean", 6).alias("ratio"), F.round("half_width", 6).alias("half_width"), "runs")


def clustering_quality(spark: SparkSession, sf_dir: str, orders: int = 1000, clusters: tuple[int, ...] = (2, 4, 8, 16), noises: tuple[int, ...] = (2, 4, 8, 16, 32, 64, 128), kind: str = "swaps", include_centers: bool = True, continuous: str | None = None) -> DataFrame:
    """(clusters, noise, method, cost, ratio, grouping): footrule costs against those of the centres that made the data.

    Methods are farthest-first and reverse greedy, each plain, refined to medoids, and (continuous) refined to fresh orders.
    """
    nodes = catalogs.scan(spark, sf_dir, "embeddings", "vec_id").withColumnRenamed("vec_id", "node_id")
    rows = []
    for count in clusters:
        for noise in noises:
            made = materialise(synth.gen_clustered(nodes, orders, count, noise, kind, include_centers, f"{kind}:{count}:{noise}"), "clustered")
            mixed = as_mixed(made)
            packed = materialise(pack_orders(mixed), "packed")
            dist = materialise(block_matrix(packed), "distances")
            truth = made.select(F.col("order_id").cast("string").alias("order_id"), "center").distinct()
            centers = pack_orders(as_mixed(synth.gen_centers(nodes, count, f"{kind}:{count}:{noise}").withColumnRenamed("center", "order_id")))
            row = F.struct("pos2", "head", "cnt")
            own = truth.join(packed.select("order_id", row.alias("a")), "order_id").join(F.broadcast(centers.select(F.col("order_id").cast("int").alias("center"), row.alias("b"))), "center")
            given = int(own.agg(F.sum(array_footrule("a", "b"))).first()[0])
            names = [str(k) for k in range(orders)]
            for method in ("farthest", "reverse_greedy"):
                reps = cluster_farthest_first(packed, count) if method == "farthest" else cluster_reverse_greedy(dist, names, count)
                assigned = materialise(refine.assign(packed, reps), "assigned")
                rate = measures.grouping_rate(assigned, truth).first()[0]
                found = {method: refine.clustering_cost(assigned), f"{method}-RI": refine.clustering_cost(refine.refine_discrete(assigned, dist))}
                if continuous:
                    fresh = materialise(refine.refine_continuous(mixed, assigned, continuous), "fresh")
                    found[f"{method}-{continuous}"] = refine.clustering_cost(refine.refined_assignment(mixed, assigned, fresh)[0])
                rows += [(count, noise, name, cost // 2, round(measures.cost_ratio(cost, given), 6), round(rate, 6)) for name, cost in found.items()]
    return spark.createDataFrame(rows, "clusters int, noise int, method string, cost long, ratio double, grouping double")


def batch_answers(c: Chain, queries: list[dict[str, str]], assignment: DataFrame, k: int) -> DataFrame:
    """(qid, rank, tid, score) of queries over an assignment's representatives."""
    spark = c.spark
    asked = spark.createDataFrame([(q, [f"{a}={v}" for a, v in sorted(x.items())]) for q, x in enumerate(queries)], "qid long, items array<string>")
    weights = query_weights(assignment.select("order_id", "rep_id").crossJoin(F.broadcast(asked)), F.col("qid"))
    return topk_batch(c.store, c.sigs, c.tuples, asked, weights, k)


def query_weights(asked: DataFrame, qid: Column) -> DataFrame:
    """(qid, order_id, w) of rows (order_id, rep_id, items, ...): a representative weighs what the orders it stands for do."""
    own = F.filter(F.split("order_id", "&"), lambda x: x != "")
    sims = asked.withColumn("sim", prefs.cosine(F.size(F.array_intersect(own, "items")), F.size("items"), F.size(own)))
    return sims.groupBy(qid, F.col("rep_id").alias("order_id")).agg(F.sum("sim").alias("w"))


def answers_by_compression(spark: SparkSession, sf_dir: str, spec: catalogs.CatalogSpec = catalogs.DOCUMENTS, max_context: int = 1, method: str = "markov", clusters: tuple[int, ...] = (1, 2, 4, 8, 16), ks: tuple[int, ...] = (5, 10, 20, 50), queries: int = 20) -> DataFrame:
    """(method, clusters, k, jaccard, queries): how well answers from few representatives match those from all orders."""
    c = Chain.shared(spark, sf_dir, spec, max_context=max_context, method=method)
    asked = synth.gen_queries(c.relation, c.attributes, queries)
    whole = c.store.buckets.select("order_id", F.col("order_id").alias("rep_id"))
    full = materialise(batch_answers(c, asked, whole, max(ks)), "answers-all")
    out = None
    for how in ("farthest", "reverse"):
        for count in clusters:
            plain = c.assignment(count, how)
            for name, assigned in ((how, plain), (f"{how}-RI", materialise(refine.refine_discrete(plain, c.distances), "refined"))):
                got = materialise(batch_answers(c, asked, assigned, max(ks)), "answers")
                for k in ks:
                    own = measures.jaccard_by_query(full, got, k).agg(F.lit(name).alias("method"), F.lit(count).alias("clusters"), F.lit(k).alias("k"), F.round(F.avg("jaccard"), 6).alias("jaccard"), F.round(F.avg((F.col("jaccard") >= 0.8).cast("double")), 6).alias("share_alike"))
                    out = own if out is None else out.union(own)
    return out


def direct_against_hybrid(c: Chain, query: dict[str, str], count: int) -> DataFrame:
    """(way, gain): what the rank-selection objective gains from stored orders and from ranking the answer directly."""
    lists = c.lists(query, c.assignment(count))
    from prefrank.query.plan import select_conjunction

    chosen = select_conjunction(c.sigs, query).select("sig_id")
    stored = ranked(chosen.join(signature_scores(c.store, chosen, lists), "sig_id").withColumn("class_id", F.lit("query")), F.desc(F.round("base", 6)), "sig_id").select("sig_id", "rank")
    inside = c.edges.join(chosen.withColumnRenamed("sig_id", "src"), "src", "left_semi").join(chosen.withColumnRenamed("sig_id", "dst"), "dst", "left_semi")
    rows = [("hybrid", rank_objective(stored, inside, query, c.counts))]
    rows += [(f"direct {m}", rank_objective(rank_direct(c.sigs, c.edges, query, m), inside, query, c.counts)) for m in ("potential", "markov", "random_flip")]
    return c.spark.createDataFrame([(w, round(g, 6)) for w, g in rows], "way string, gain double")


def observed_statements(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(class_id, better, worse): what a customer's earlier order had beats what a later one has; such choices conflict."""
    o = catalogs.scan(spark, sf_dir, "orders", "o_custkey", "o_orderdate", "o_orderpriority")
    # per customer and priority, the earliest and the latest date say all
    span = o.groupBy("o_custkey", "o_orderpriority").agg(F.min("o_orderdate").alias("early"), F.max("o_orderdate").alias("late"))
    a = span.select("o_custkey", F.col("o_orderpriority").alias("better"), "early")
    b = span.select("o_custkey", F.col("o_orderpriority").alias("worse"), "late")
    met = a.join(b, "o_custkey").where("early < late and better != worse")
    return met.select(F.lit("all").alias("class_id"), "better", "worse").distinct()


def narrow_context(spark: SparkSession, sf_dir: str, rows: DataFrame | None = None, k: int = 10) -> DataFrame:
    """Three hand-given statements, one of which turns around in a narrower context: the answer to lang=en and quality=1."""
    attrs = ("lang", "source", "quality")
    r = (catalogs.catalog(spark, sf_dir, catalogs.DOCUMENTS) if rows is None else rows).select("tid", *attrs)
    given = [(["lang=en"], "source=src0", "source=src1", "a"), (["lang=en", "quality=1"], "source=src1", "source=src0", "a"), (["lang=de"], "source=src2", "source=src3", "a")]
    stated = prefs.load_preferences(spark.createDataFrame(given, "context array<string>, better string, worse string, source string"))
    sigs = materialise(prefs.signatures(r, attrs), "sigs")
    matches = prefs.match_sides(sigs, stated, attrs)
    edges = materialise(prefs.effective_preference(matches), "edges")
    order = order_potential(prefs.asserted(matches), edges, sigs.select("sig_id", "cnt"))
    store = OrderStore.build(order, sigs)
    names = stated.select(F.col("class_id").alias("order_id"), F.col("class_id").alias("rep_id")).distinct()
    query = {"lang": "en", "quality": "1"}
    return topk_scan(store, sigs, prefs.signature_of_tuples(r, sigs, attrs), query, lists_for(query, names), k)


def votes_by_window(spark: SparkSession, sf_dir: str, how: str) -> DataFrame:
    """What a stream of the events gives once it has run dry, as a table."""
    from prefrank.stream import votes

    events = votes.event_stream(spark, sf_dir)
    made = {"tumbling": votes.tumbling_votes, "sliding": votes.sliding_votes, "sessions": votes.sessions}[how](events)
    return votes.run_to_table(made, "complete")


def real_tradeoff(spark: SparkSession, sf_dir: str, spec: catalogs.CatalogSpec = catalogs.PART, max_context: int = 2, clusters: tuple[int, ...] = (1, 5, 10, 25, 50, 100, 200), ks: tuple[int, ...] = (10, 50), queries: int = 20) -> DataFrame:
    """(clusters, k, jaccard, share_alike, cells, seconds, normalised): accuracy and time of answers by the number of stored orders.

    Contexts have up to max_context conditions; orders are settled walks, clusters come from reverse greedy, and the last
    row of each k keeps every order. cells is how many list entries a query reads; seconds is what it takes once warm, most of
    it the start of jobs on small tables, and normalised is that against the last row.
    """
    c = Chain.shared(spark, sf_dir, spec, max_context=max_context, method="markov")
    m = len(c.names)
    asked = synth.gen_queries(c.relation, c.attributes, queries)
    counts = [x for x in clusters if x < m] + [m]
    # all numbers of clusters are asked in one batch: query q of the number at place x is x * len(asked) + q
    reps = [(x, r) for x, count in enumerate(counts) for r in (c.representatives(count, "reverse") if count < m else c.names)]
    groups = refine.assign_known(c.distances, c.names, local_rows(spark, reps, "x int, rep_id string"))
    items = local_rows(spark, [(q, [f"{a}={v}" for a, v in sorted(y.items())]) for q, y in enumerate(asked)], "q int, items array<string>")
    places = local_rows(spark, [(x,) for x in range(len(counts))], "x int")
    qid = (F.col("x") * len(asked) + F.col("q")).cast("long").alias("qid")
    weights = materialise(query_weights(groups.crossJoin(F.broadcast(items)), qid), "weights")
    got = materialise(topk_batch(c.store, c.sigs, c.tuples, items.crossJoin(places).select(qid, "items"), weights, max(ks)), "answers")
    q, x = F.col("qid") % len(asked), F.floor(F.col("qid") / len(asked)).cast("int")
    full = got.where(x == len(counts) - 1).withColumn("q", q).drop("qid").crossJoin(places).select(qid, "rank", "tid")
    alike = [measures.jaccard_by_query(full, got, k).groupBy(x.alias("x")).agg(F.avg("jaccard").alias("j"), F.avg((F.col("jaccard") >= 0.8).cast("double")).alias("share")).withColumn("k", F.lit(k)) for k in ks]
    found = {(r["x"], r["k"]): (r["j"], r["share"]) for r in reduce(DataFrame.union, alike).collect()}
    entries = {r["order_id"]: r["count"] for r in c.store.heads.groupBy("order_id").count().collect()}
    lists: dict[int, list[tuple[str, float]]] = {}
    for r in weights.where((q < 3) & (F.col("w") > 0)).orderBy("order_id").collect():
        lists.setdefault(r["qid"], []).append((r["order_id"], r["w"]))
    few = lambda x: [(y, lists.get(x * len(asked) + q, [])) for q, y in enumerate(asked[:3])]
    answer = lambda y, w: topk_signature(c.store, c.sigs, c.tuples, y, w, max(ks)).collect()
    for y, w in few(len(counts) - 1):
        answer(y, w)  # warms up
    rows = []
    for x, count in enumerate(counts):
        sample = few(x)
        seconds = sum(measures.seconds_of(lambda y=y, w=w: answer(y, w)) for y, w in sample) / len(sample)
        cells = sum(entries[y] for _, w in sample for y, _ in w) // len(sample)
        rows += [(count, k, *(round(y, 6) for y in found[x, k]), cells, seconds) for k in ks]
    whole = rows[-1][5]
    return local_rows(spark, [(*r[:5], round(r[5], 4), round(r[5] / whole, 4)) for r in rows], "clusters int, k int, jaccard double, share_alike double, cells long, seconds double, normalised double")


def approximation_bounds(spark: SparkSession, sf_dir: str, orders: int = 12, dims: int = 7) -> DataFrame:
    """(what, ratio, bound, holds): costs against the best where the best can be tried, on orders of a few nodes.

    The best single order comes from the assignment problem, the best discrete clustering from trying all.
    """
    import numpy as np

    from prefrank.cluster.refine import assignment as matched
    from prefrank.cluster.reverse_greedy import cluster_exhaustive, removal_order

    few = catalogs.embedding_orders(spark, sf_dir).where((F.col("order_id") < orders) & (F.col("node_id") < dims))  # the sizes of the experiment
    ranks = few.withColumn("pos", F.row_number().over(W.partitionBy("order_id").orderBy("pos"))).groupBy("order_id").agg(F.sort_array(F.collect_list(F.struct("node_id", "pos"))).alias("x")).orderBy("order_id").select("x.pos").collect()
    pos = np.array([r["pos"] for r in ranks])
    d = np.abs(pos[:, None] - pos[None]).sum(2).astype(float)
    cost = np.abs(pos[:, :, None] - np.arange(1, pos.shape[1] + 1)[None, None]).sum(0).astype(float)
    place = matched(cost)
    best_one = float(cost[np.arange(len(place)), place].sum())
    rows = [("best member against best order, one cluster", float(d.sum(0).min()) / best_one, 2.0)]
    for count in (2, 3, 4):
        _, best = cluster_exhaustive(d, count)
        greedy = float(d[:, removal_order(d, count)].min(1).sum())
        rows.append((f"reverse greedy against best discrete, {count} clusters", greedy / best, float(sum(1 / k for k in range(1, len(pos) + 1)))))
    return spark.createDataFrame([(w, round(r, 6), round(b, 6), r <= b) for w, r, b in rows], "what string, ratio double, bound double, holds boolean")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "experiment_ordering_quality": lambda s, d: grids.ordering_grid(s, truth=grids.line_truth(s, d)),
    "experiment_ordering_size": lambda s, d: grids.ordering_grid(s, levels=(0.05, 0.6), runs=2, methods=("potential", "evidence_maxdeg"), truth=grids.line_truth(s, d, ("brand", "linestatus", "ptype", "shipyear"))),
    "experiment_clustering_swaps": lambda s, d: grids.clustering_grid(s, d, "swaps"),
    "experiment_clustering_shifts": lambda s, d: grids.clustering_grid(s, d, "shifts"),
    "experiment_clustering_no_centers": lambda s, d: grids.clustering_grid(s, d, "swaps", clusters=(4,), runs=1, include_centers=False),
    "experiment_clustering_embeddings": grids.embedded_grid,
    "experiment_compressed_answers": lambda s, d: grids.answers_grid(s, d),
    "experiment_compressed_answers_half": lambda s, d: grids.answers_grid(s, d, orders=500),
    "experiment_answers_by_compression": lambda s, d: answers_by_compression(s, d, ks=(5, 20)),
    "experiment_real_tradeoff": real_tradeoff,
    "example_narrow_context": narrow_context,
}
