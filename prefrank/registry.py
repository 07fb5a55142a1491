"""The engine's queries, by name, and the SQL each one must equal where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType

from prefrank import catalogs, measures, mine, oracles, ops, prefs
from prefrank.cluster import distance, refine
from prefrank.cluster.farthest import cluster_farthest_first
from prefrank.cluster.reverse_greedy import cluster_reverse_greedy_frames
from prefrank.order.agree import agree, agree_dense
from prefrank.order.markov import VARIANTS, order_markov
from prefrank.order.mixed import expand, position_score2
from prefrank.order.potential import order_potential
from prefrank.query import topk
from prefrank.query.plan import parse_conjunctive
from prefrank.workloads import experiments
from prefrank.workloads.chain import Chain

Query = Callable[[SparkSession, str], DataFrame]
QUERY = {"lang": "en", "quality": "1"}
REGISTRY: dict[str, tuple[Query, str | None]] = {}


def entry(name: str, select: str | None = None):
    def keep(run: Query) -> Query:
        REGISTRY[name] = run, select
        return run

    return keep


def r9(column: str):
    return F.round(column, 9).alias(column)


# the model


@entry("pair_dictionary", "select row_number() over (order by attr, val) as pair_id, attr, val from (select distinct attr, substr(item, length(attr) + 2) as val from items)")
def pair_dictionary(s, d):
    return prefs.pair_dictionary(catalogs.catalog(s, d, catalogs.DOCUMENTS), catalogs.DOCUMENTS.attributes)


@entry("encoded_contexts", "select class_id, p.pair_id::varchar as ids from classes join (select row_number() over (order by attr, val) as pair_id, attr || '=' || val as item from (select distinct attr, substr(item, length(attr) + 2) as val from items)) p on p.item = class_id")
def encoded(s, d):
    c = Chain.shared(s, d)
    return prefs.encode_contexts(c.preferences.select("class_id").distinct(), prefs.pair_dictionary(c.relation, c.attributes)).select("class_id", F.array_join(F.col("ids").cast("array<string>"), ",").alias("ids"))


@entry("encoded_query", "select string_agg(pair_id::varchar, ',' order by pair_id) as ids from (select row_number() over (order by attr, val) as pair_id, attr || '=' || val as item from (select distinct attr, substr(item, length(attr) + 2) as val from items)) where item in (select item from wanted)")
def encoded_query(s, d):
    c = Chain.shared(s, d)
    return prefs.encode_query(QUERY, prefs.pair_dictionary(c.relation, c.attributes)).select(F.array_join(F.col("ids").cast("array<string>"), ",").alias("ids"))


@entry("storage_by_compression", "select 'all' as what, (select count(*) from class_n) as lists, (select count(*) from mixed) as cells union all select 'representatives', (select count(*) from reps), (select count(*) from mixed where order_id in (select r from reps))")
def storage_by_compression(s, d):
    from prefrank.measures import storage

    c = Chain.shared(s, d)
    few = c.mixed.where(F.col("order_id").isin(c.representatives(4)))
    return storage(c.mixed).select(F.lit("all").alias("what"), "lists", "cells").union(storage(few).select(F.lit("representatives").alias("what"), "lists", "cells"))


@entry("context_similarity", "select class_id, round(sim, 9) as sim from sims")
def context_similarity(s, d):
    return prefs.context_similarity(QUERY, Chain(s, d).preferences.select("class_id").distinct()).select("class_id", r9("sim"))


@entry("group_similarity", "select rep_id, round(sum(sim), 9) as sim from assigned join sims on order_id = class_id group by rep_id")
def group_similarity(s, d):
    c = Chain.shared(s, d)
    sims = prefs.context_similarity(QUERY, c.preferences.select("class_id").distinct())
    return prefs.group_similarity(sims, c.assignment(4)).select("rep_id", r9("sim"))


@entry("preference_classes", "select class_id, count(*) as n_prefs, sum(weight) as votes from prefs group by class_id")
def preference_classes(s, d):
    return prefs.preference_classes(Chain(s, d).preferences)


@entry("loaded_preferences", "select 'region=' || region || '&status=' || status as class_id, 'priority=' || priority as better, 'priority=5-LOW' as worse, count(distinct nation)::double as weight from orders_cat where priority <> '5-LOW' group by all")
def loaded(s, d):
    """Statements taken in from many sources: contexts in any order of their items, and sources that repeat themselves."""
    r = catalogs.catalog(s, d, catalogs.ORDERS).where("priority != '5-LOW'")
    item = lambda a: F.concat(F.lit(f"{a}="), F.col(a))
    both = F.when(F.col("tid") % 2 == 0, F.array(item("status"), item("region"))).otherwise(F.array(item("region"), item("status"), item("region")))
    return prefs.load_preferences(r.select(both.alias("context"), item("priority").alias("better"), F.lit("priority=5-LOW").alias("worse"), F.col("nation").alias("source")))


@entry("signature_counts", "select sig_id, lang, len, quality, source, toxic, cnt from sigs")
def signature_counts(s, d):
    return Chain(s, d).sigs


@entry("effective_preference", "select class_id, src, dst, fwd, back, round(eff, 9) as eff, fwd = back as tied from edges")
def effective(s, d):
    return Chain.shared(s, d).edges.withColumn("eff", F.round("eff", 9))


@entry("effective_preference_any_scope", "select least(u, v) as src, greatest(u, v) as dst, round(sum(case when u < v then n else 0 end) / sum(n), 9) as eff from (select b.sig_id as u, w.sig_id as v, count(*) as n from prefs p join sig_items b on b.item = p.better join sig_items w on w.item = p.worse where p.class_id = 'lang=en' and b.sig_id <> w.sig_id group by all) group by all")
def any_scope(s, d):
    c = Chain.shared(s, d)
    own = c.preferences.where("class_id = 'lang=en'")
    return prefs.effective_preference(prefs.match_sides(c.sigs, own, c.attributes, scope="any")).select("src", "dst", r9("eff"))


@entry("asserted_tuples", "select class_id, sum(cnt) as tuples from nodes join sigs using (sig_id) group by class_id")
def asserted_tuples(s, d):
    c = Chain.shared(s, d)
    return c.nodes.join(c.counts, "sig_id").groupBy("class_id").agg(F.sum("cnt").alias("tuples"))


@entry("conflict_pairs", "select class_id, count(*) as conflicts from edges where fwd > 0 and back > 0 group by class_id")
def conflicts(s, d):
    return prefs.conflict_pairs(Chain.shared(s, d).edges).groupBy("class_id").agg(F.count("*").alias("conflicts"))


@entry("preference_cycles", "select 'all' as class_id, x.better as a, x.worse as b, y.worse as c from statements x join statements y on x.worse = y.better join statements z on y.worse = z.better and z.worse = x.better where x.better < x.worse and x.better < y.worse")
def cycles(s, d):
    """Statements "what a customer's earlier order had beats what a later one had" conflict and run in circles."""
    return prefs.preference_cycles(experiments.observed_statements(s, d)).select("class_id", "a", "b", "c")


oracles.cte("statements", "select distinct a.o_orderpriority as better, b.o_orderpriority as worse from orders a join orders b on a.o_custkey = b.o_custkey and a.o_orderdate < b.o_orderdate and a.o_orderpriority <> b.o_orderpriority")


# mining


@entry("itemset_support", "select items, freq from (" + " union all ".join(f"select {' || chr(38) || '.join(repr(a + '=') + ' || ' + a for a in c)} as items, count(*) as freq from part_cat group by {', '.join(c)}" for c in [("brand",), ("ptype",), ("sizeb",), ("brand", "ptype"), ("brand", "sizeb"), ("ptype", "sizeb"), ("brand", "ptype", "sizeb")]) + ") where freq >= 5")
def itemset_support(s, d):
    r = catalogs.catalog(s, d, catalogs.PART)
    return mine.itemset_counts(r, ("brand", "ptype", "sizeb"), 3, 5).select(F.array_join("items", "&").alias("items"), "freq")


@entry("rule_confidence", "select context, item, fr_x, fr_xa, round(conf, 9) as conf from rules")
def rule_confidence(s, d):
    return Chain.shared(s, d).rules.withColumn("conf", F.round("conf", 9))


@entry("mined_preferences", "select class_id, better, worse, weight from prefs")
def mined_preferences(s, d):
    return Chain(s, d).preferences


@entry("mined_preferences_better_only", "select a.context as class_id, a.item as better, b.item as worse from rules a join rules b on a.context = b.context and a.conf > b.conf where a.conf >= 0.2")
def better_only(s, d):
    return mine.mine_preferences(Chain.shared(s, d).rules, mode="better").drop("weight")


@entry("mined_preferences_same_attribute", "select class_id, better, worse from prefs where split_part(better, '=', 1) = split_part(worse, '=', 1)")
def same_attribute(s, d):
    return mine.mine_preferences(Chain.shared(s, d).rules, pairs="same").drop("weight")


def filtered(sql: str) -> str:
    """An expression over the documents that pass the filter, under names of its own."""
    import re

    return re.sub(r"\b(docs_cat|items|sup|sets1|sets2|rules)\b", r"\1_kept", sql)


oracles.cte("docs_cat_kept", "select * from docs_cat where lang in ('en', 'de', 'fr') and quality = '1'")
for _name in ("items", "sup", "sets1", "sets2", "rules"):
    oracles.cte(f"{_name}_kept", filtered(oracles.CTES[_name]))


@entry("mined_preferences_filtered", filtered(oracles.CTES["prefs"]))
def mined_filtered(s, d):
    """Mined from what passes filters on the relation: languages, and a mark above a bound."""
    r = catalogs.catalog(s, d, catalogs.DOCUMENTS)
    kept = ops.select_above(ops.select_in(r, "lang", ["en", "de", "fr"]), "quality", 0)
    return mine.mined(kept, catalogs.DOCUMENTS.attributes)


@entry("mined_class_count", "select 1 as max_context, count(distinct class_id) as classes from prefs")
def mined_class_count(s, d):
    return Chain.shared(s, d).preferences.agg(F.lit(1).alias("max_context"), F.count_distinct(F.col("class_id")).alias("classes"))


def wide_classes(name: str, relation: str, attrs: tuple[str, ...]) -> str:
    """How many contexts of one or two conditions have two rules of confidence 0.2 or more that differ."""
    from itertools import combinations

    def sets(n: int) -> str:
        return " union all ".join(f"select [{', '.join(f"'{a}=' || {a}" for a in c)}] as items, count(*) as freq from {relation} where {' and '.join(f'{a} is not null' for a in c)} group by {', '.join(c)} having count(*) >= (select greatest(5, count(*) // 200) from {relation})" for c in combinations(sorted(attrs), n))

    rules = " union all ".join(f"select list_filter(l.items, lambda x: x <> i.item) as context, l.freq as fr_xa from s{n} l, lateral (select unnest(l.items) as item) i" for n in (2, 3))
    held = "select items, freq from s1 union all select items, freq from s2"
    return f"(with s1 as ({sets(1)}), s2 as ({sets(2)}), s3 as ({sets(3)}), rules as ({rules}), held as ({held}) select '{name}' as catalog, count(*) as classes from (select context from rules join held on context = items where fr_xa / freq >= 0.2 group by context having max(fr_xa / freq) > min(fr_xa / freq)))"


@entry("mined_class_count_wide", " union all ".join(f"select * from {wide_classes(spec.name, cte, spec.attributes)}" for spec, cte in ((catalogs.PART, "part_cat"), (catalogs.DOCUMENTS, "docs_cat"), (catalogs.ORDERS, "orders_cat"))))
def class_counts(s, d):
    """How many classes contexts of up to two conditions give on three catalogs."""
    out = None
    for spec in (catalogs.PART, catalogs.DOCUMENTS, catalogs.ORDERS):
        n = Chain.shared(s, d, spec, max_context=2).preferences.agg(F.lit(spec.name).alias("catalog"), F.count_distinct(F.col("class_id")).alias("classes"))
        out = n if out is None else out.union(n)
    return out


# ordering


@entry("order_random_flip", "select class_id, sig_id, rank from flips")
def random_flip(s, d):
    return Chain.shared(s, d, method="random_flip").orders


@entry("order_walk", "select class_id, sig_id, rank from walked_orders")
def walked(s, d):
    """The orders that all stored answers below rest on."""
    return Chain(s, d).orders


@entry("agree_random_flip", "select c.class_id, c.n, round(c.n * (c.n - 1) / 4 + abs(coalesce(gain, 0)), 6) as agree from class_n c left join gains using (class_id)")
def agree_random_flip(s, d):
    c = Chain.shared(s, d, method="random_flip")
    return agree(c.orders, c.edges, c.counts).withColumn("agree", F.round("agree", 6))


@entry("agree_dense", "select c.class_id, c.n, round(c.n * (c.n - 1) / 4 + abs(coalesce(gain, 0)), 6) as agree from class_n c left join gains using (class_id)")
def dense_agreement(s, d):
    """The same sum read literally, over all pairs."""
    c = Chain.shared(s, d, method="random_flip")
    return agree_dense(c.orders, c.edges, c.counts).withColumn("agree", F.round("agree", 6))


@entry("agree_no_evidence_zero", "select c.class_id, c.n, round(g.total, 6) as agree from class_n c join (select d.class_id, sum(x.cnt * y.cnt * (case when a.r < b.r then eff else 1 - eff end)) as total from (select distinct class_id from drawn) d join edges e on e.class_id = d.class_id join ordered_flips a on a.class_id = e.class_id and a.sig_id = e.src join ordered_flips b on b.class_id = e.class_id and b.sig_id = e.dst join sigs x on x.sig_id = e.src join sigs y on y.sig_id = e.dst group by d.class_id) g on g.class_id = c.class_id")
def no_evidence_zero(s, d):
    """Pairs without votes count nothing instead of one half."""
    c = Chain.shared(s, d, method="random_flip")
    return agree(c.orders, c.edges, c.counts, no_evidence=0.0).withColumn("agree", F.round("agree", 6))


oracles.cte("ordered_flips", "select class_id, sig_id, rank as r from flips")


for _v in VARIANTS:

    @entry(f"order_markov_{_v}", f"select class_id, j as sig_id, round(p, 9) as mass from walk_{_v} where step = 30")
    def markov(s, d, variant=_v):
        c = Chain.shared(s, d)
        return order_markov(c.nodes, c.edges, c.counts, variant=variant, max_iter=30, tol=0.0).select("class_id", "sig_id", r9("mass"))


def greedy_sql(nodes: str, edges: str) -> str:
    """(class_id, sig_id, rank) of nodes (class_id, sig_id, cnt) by potential, a node a step."""
    return f"""
      with recursive gain as materialized (
        select e.class_id, e.src as v, e.dst as u, (2 * e.eff - 1) * n.cnt as g from {edges} e join {nodes} n on n.class_id = e.class_id and n.sig_id = e.dst
        union all select e.class_id, e.dst, e.src, (1 - 2 * e.eff) * n.cnt from {edges} e join {nodes} n on n.class_id = e.class_id and n.sig_id = e.src
      ), turn(step, class_id, sig_id, pot, best) as (
        select 0, n.class_id, n.sig_id, coalesce(sum(g), 0.0), null::bigint from {nodes} n left join gain on gain.class_id = n.class_id and v = n.sig_id group by n.class_id, n.sig_id
        union all
        select step + 1, t.class_id, t.sig_id, pot - coalesce(g, 0), b
        from (select *, first_value(sig_id) over (partition by class_id order by round(pot, 9) desc, sig_id) as b from turn where best is null or sig_id <> best) t
        left join gain on gain.class_id = t.class_id and gain.v = t.sig_id and gain.u = t.b
      )
      select class_id, best as sig_id, min(step) as rank from turn where best is not null and sig_id = best group by class_id, best
    """


oracles.cte("sized_nodes", "select class_id, sig_id, cnt from nodes join sigs using (sig_id)")


@entry("order_potential", f"select class_id, sig_id, rank from ({greedy_sql('sized_nodes', 'edges')})")
def potential(s, d):
    c = Chain.shared(s, d)
    return order_potential(c.nodes, c.edges, c.counts)


oracles.cte("pot_orders", greedy_sql("sized_nodes", "edges"))


def agreement_sql(method: str, orders: str) -> str:
    gain = f"select e.class_id, sum(x.cnt * y.cnt * (case when a.rank < b.rank then eff - 0.5 else 0.5 - eff end)) as gain from edges e join {orders} a on a.class_id = e.class_id and a.sig_id = e.src join {orders} b on b.class_id = e.class_id and b.sig_id = e.dst join sigs x on x.sig_id = e.src join sigs y on y.sig_id = e.dst group by e.class_id"
    return f"select c.class_id, c.n, round(c.n * (c.n - 1) / 4 + coalesce(gain, 0), 6) as agree, '{method}' as method from class_n c left join ({gain}) g using (class_id)"


@entry("agree_by_method", " union all ".join(agreement_sql(*x) for x in (("random_flip", "flips"), ("walk", "walked_orders"), ("potential", "pot_orders"))))
def agree_by_method(s, d):
    """Agreement of each ordering method, by class."""
    out = None
    for method in ("random_flip", "walk", "potential"):
        c = Chain.shared(s, d, method=method) if method != "walk" else Chain.shared(s, d)
        own = agree(c.orders, c.edges, c.counts).withColumn("method", F.lit(method))
        out = own if out is None else out.union(own)
    return out.withColumn("agree", F.round("agree", 6))


@entry("mixed_order", "select order_id, sig_id, cnt, asserted, pos2 from mixed")
def mixed(s, d):
    return Chain.shared(s, d).mixed


@entry("position_scores", "select order_id, tid, (2 * sup.n - p2 + 2) / 2 as score from placed cross join sup")
def scores(s, d):
    c = Chain.shared(s, d)
    return expand(c.mixed, c.tuples).select("order_id", "tid", (position_score2(F.col("pos2"), c.n) / 2).alias("score"))


# distances

EMBEDDED = "select o, vec_id, row_number() over (partition by o order by v desc, vec_id) as pos from (select vec_id, unnest(embedding) as v, unnest(range(len(embedding))) as o from embeddings)"
oracles.cte("embedded", EMBEDDED)
oracles.cte("embedded_foot", "select a.o as i, b.o as k, sum(abs(a.pos - b.pos))::bigint as d from embedded a join embedded b on a.vec_id = b.vec_id and a.o < b.o group by all")


@entry("footrule_matrix", "select i, k, d from embedded_foot")
def footrule_matrix(s, d):
    return distance.footrule_long(catalogs.embedding_orders(s, d))


@entry("footrule_packed", "select least(i::varchar, k::varchar) as i, greatest(i::varchar, k::varchar) as k, 2 * d as d from embedded_foot")
def footrule_packed(s, d):
    """The same from packed arrays, doubled; names compare as text."""
    return distance.distance_matrix(distance.as_mixed(catalogs.embedding_orders(s, d)))


oracles.cte("embedded_signs", "select a.o, a.vec_id as x, b.vec_id as y, a.pos < b.pos as up from embedded a join embedded b on a.o = b.o and a.vec_id < b.vec_id")
oracles.cte("embedded_tau", "select a.o as i, b.o as k, count(*) filter (where a.up <> b.up) as d from embedded_signs a join embedded_signs b on a.x = b.x and a.y = b.y and a.o < b.o group by all")


@entry("kendall_matrix", "select least(i::varchar, k::varchar) as i, greatest(i::varchar, k::varchar) as k, d::double as d from embedded_tau")
def kendall_matrix(s, d):
    return distance.distance_matrix(distance.as_mixed(catalogs.embedding_orders(s, d)), "kendall")


@entry("mixed_footrule", "select i, k, d from foot")
def mixed_footrule(s, d):
    return Chain.shared(s, d).distances


KENDALL = "select i, k, {} as d from (select a.order_id as i, b.order_id as k, sum(x.cnt * y.cnt * (sign(a.pos2 - c.pos2) * sign(b.pos2 - e.pos2) < 0)::int) as inv, sum(x.cnt * y.cnt * ((a.pos2 = c.pos2) <> (b.pos2 = e.pos2))::int) as ties from mixed a join mixed b on a.sig_id = b.sig_id and a.order_id < b.order_id join mixed c on c.order_id = a.order_id and a.sig_id < c.sig_id join mixed e on e.order_id = b.order_id and e.sig_id = c.sig_id join sigs x on x.sig_id = a.sig_id join sigs y on y.sig_id = c.sig_id group by all)"


@entry("mixed_kendall", KENDALL.format("inv::double"))
def mixed_kendall(s, d):
    return distance.distance_matrix(Chain.shared(s, d).mixed, "kendall")


@entry("distance_bounds", "select count(*) as pairs, count(*) filter (where t.d <= f.d and f.d <= 2 * t.d) as hold from embedded_foot f join embedded_tau t on f.i = t.i and f.k = t.k")
def bounds(s, d):
    from prefrank.measures import bounds_hold

    m = distance.as_mixed(catalogs.embedding_orders(s, d))
    both = bounds_hold(distance.distance_matrix(m), distance.distance_matrix(m, "kendall"))
    return both.agg(F.count("*").alias("pairs"), F.count(F.when(F.col("holds"), 1)).alias("hold"))


@entry("triangle_check", "select count(*) as n, count(*) filter (where p.d + q.d < r.d) as broken from both_foot p join both_foot q on p.b = q.a join both_foot r on r.a = p.a and r.b = q.b where p.a < q.b")
def triangle(s, d):
    from prefrank.measures import triangles

    return triangles(distance.footrule_long(catalogs.embedding_orders(s, d)))


oracles.cte("both_foot", "select i as a, k as b, d from embedded_foot union all select k, i, d from embedded_foot")


@entry("sampled_footrule", "select least(a.o::varchar, b.o::varchar) as i, greatest(a.o::varchar, b.o::varchar) as k, round(2 * sum(abs(a.pos - b.pos)) / 0.25)::bigint as d from embedded a join embedded b on a.vec_id = b.vec_id and a.o < b.o where ('0x' || substr(md5('sample:' || a.vec_id), 1, 8))::bigint / 4294967296.0 < 0.25 group by a.o, b.o")
def sampled(s, d):
    """A sampling operator: distances estimated from a quarter of the nodes."""
    return distance.distance_matrix(distance.as_mixed(catalogs.embedding_orders(s, d)), sample=0.25)


# clustering


@entry("cluster_farthest_first", "select r as rep_id from reps")
def farthest(s, d):
    return s.createDataFrame([(x,) for x in Chain.shared(s, d).representatives(4)], "rep_id string")


@entry("order_assignment", "select order_id, rep_id, d from assigned")
def assignment(s, d):
    return Chain.shared(s, d).assignment(4)


@entry("clustering_cost", "select sum(d) as cost from assigned")
def cost(s, d):
    return Chain(s, d).assignment(4).agg(F.sum("d").alias("cost"))


oracles.cte("medoid_sums", "select x.rep_id, x.order_id, sum(c.d) as s from assigned x join assigned y on x.rep_id = y.rep_id join cells c on c.a = x.order_id and c.b = y.order_id group by all")
oracles.cte("medoids", "select rep_id, order_id as new_rep from (select *, row_number() over (partition by rep_id order by s, order_id) as rn from medoid_sums) where rn = 1")


@entry("refine_discrete", "select x.order_id, new_rep as rep_id, c.d from assigned x join medoids m on m.rep_id = x.rep_id join cells c on c.a = x.order_id and c.b = m.new_rep")
def refine_discrete(s, d):
    c = Chain.shared(s, d)
    return refine.refine_discrete(c.assignment(4), c.distances)


MEDIANS = "select rep_id, sig_id, any_value(cnt) as cnt, bool_or(asserted) as asserted, {} as s from mixed join assigned using (order_id) group by rep_id, sig_id"
FRESH = "select rep_id as order_id, sig_id, cnt, asserted, (case when asserted then 2 * (coalesce(sum(cnt) over (partition by rep_id order by asserted desc, s, sig_id rows between unbounded preceding and 1 preceding), 0) + 1) else 2 * coalesce(sum(cnt) filter (where asserted) over (partition by rep_id), 0) + coalesce(sum(cnt) filter (where not asserted) over (partition by rep_id), 0) end)::bigint as pos2 from ({})"
for _m, _sql in (("median", "round(quantile_cont(pos2, 0.5), 6)"), ("mean", "round(avg(pos2), 6)")):

    @entry(f"refine_continuous_{_m}", FRESH.format(MEDIANS.format(_sql)))
    def refine_continuous(s, d, method=_m):
        c = Chain.shared(s, d)
        return refine.refine_continuous(c.mixed, c.assignment(4), method)


@entry("refine_continuous_matching")
def matching(s, d):
    """The cheapest assignment of signatures to places, group by group."""
    c = Chain.shared(s, d)
    return refine.refine_continuous(c.mixed, c.assignment(4), "matching")


oracles.cte("maj_own", "select rep_id, order_id, sig_id, cnt, asserted, pos2 from mixed join assigned using (order_id)")
oracles.cte("maj_all", "select rep_id, sig_id, any_value(cnt) as cnt, bool_or(asserted) as asserted from maj_own group by rep_id, sig_id")
oracles.cte("maj_nodes", "select rep_id as class_id, sig_id, cnt from maj_all where asserted")
oracles.cte("maj_edges", "select a.rep_id as class_id, a.sig_id as src, b.sig_id as dst, avg(case when a.pos2 < b.pos2 then 1.0 when a.pos2 = b.pos2 then 0.5 else 0.0 end) as eff from maj_own a join maj_own b on a.order_id = b.order_id and a.sig_id < b.sig_id join maj_nodes x on x.class_id = a.rep_id and x.sig_id = a.sig_id join maj_nodes y on y.class_id = a.rep_id and y.sig_id = b.sig_id group by all having avg(case when a.pos2 < b.pos2 then 1.0 when a.pos2 = b.pos2 then 0.5 else 0.0 end) <> 0.5")
oracles.cte("maj_orders", greedy_sql("maj_nodes", "maj_edges"))


@entry("refine_continuous_majority", FRESH.format("select h.rep_id, h.sig_id, h.cnt, h.asserted, g.rank as s from maj_all h left join maj_orders g on g.class_id = h.rep_id and g.sig_id = h.sig_id"))
def majority(s, d):
    c = Chain.shared(s, d)
    return refine.refine_continuous(c.mixed, c.assignment(4), "majority")


REMOVALS = """
  with recursive removal(left_) as (
    select list(order_id) from (select distinct order_id from mixed)
    union all
    select list_filter(any_value(left_), lambda x: x <> arg_min(c, (s, c))) from (
      select left_, c, sum(m) as s from (
        select left_, c, a, min(d) as m from (select left_, unnest(left_) as c from removal where len(left_) > 4) join cells on list_contains(left_, b) and b <> c group by left_, c, a
      ) group by left_, c
    ) group by left_
  )
  select unnest(left_) as rep_id from removal where len(left_) = 4
"""


@entry("cluster_reverse_greedy", f"select rep_id from ({REMOVALS})")
def reverse_greedy(s, d):
    c = Chain.shared(s, d)
    return s.createDataFrame([(x,) for x in c.representatives(4, "reverse")], "rep_id string")


@entry("cluster_reverse_greedy_frames", f"select rep_id from ({REMOVALS})")
def reverse_frames(s, d):
    """The same as rounds of DataFrame work, for matrices that no driver holds."""
    c = Chain.shared(s, d)
    return s.createDataFrame([(x,) for x in cluster_reverse_greedy_frames(c.distances, c.names, 4)], "rep_id string")


@entry("cluster_reverse_greedy_batched")
def reverse_batched(s, d):
    """Several removals a round, as if they did not meet, and the cost against removing one by one."""
    c = Chain.shared(s, d)
    rows = []
    for batch in (1, 4):
        reps = cluster_reverse_greedy_frames(c.distances, c.names, 4, batch)
        rows.append((batch, refine.clustering_cost(refine.assign(c.packed, reps))))
    return s.createDataFrame(rows, "batch int, cost long")


oracles.cte("seeded1", "select arg_min(order_id, (md5('start:' || order_id), order_id)) as r from (select distinct order_id from mixed)")
for _k in (2, 3, 4):
    _reps = " union ".join(f"select r from seeded{x}" for x in range(1, _k))
    oracles.cte(f"seeded{_k}", f"select a as r from (select a, min(d) as d from cells where b in ({_reps}) group by a) where a not in ({_reps}) order by d desc, a limit 1")


@entry("cluster_farthest_seeded", " union ".join(f"select r as rep_id from seeded{x}" for x in (1, 2, 3, 4)))
def farthest_seeded(s, d):
    """Farthest-first from a start drawn with a seed."""
    return s.createDataFrame([(x,) for x in cluster_farthest_first(Chain.shared(s, d).packed, 4, seed="start")], "rep_id string")


@entry("approximation_bounds")
def approximation(s, d):
    """How far discrete and greedy clusterings are from the best, where the best can be tried: small sets of whole orders."""
    return experiments.approximation_bounds(s, d)


# querying


@entry("topk_scan", oracles.top("scored", 20))
def scan(s, d):
    c = Chain.shared(s, d)
    return c.answer(QUERY, c.assignment(4), 20)


@entry("topk_sql_front", oracles.top("scored", 20))
def sql_front(s, d):
    """The same from the text of a query."""
    c = Chain.shared(s, d)
    _, query = parse_conjunctive("SELECT * FROM document_catalog WHERE lang = 'en' AND quality = '1'")
    return c.answer(query, c.assignment(4), 20)


@entry("topk_table_function", oracles.top("scored", 20))
def by_function(s, d):
    """The same from SQL: a table function over the stored orders."""
    from prefrank import functions

    c = Chain.shared(s, d)
    functions.register_ranking(s, c.store, c.sigs, c.tuples, c.assignment(4))
    return s.sql("SELECT rank, tid, score FROM ranked_topk(array('lang=en', 'quality=1'), 20)")


@entry("topk_signature", oracles.top("scored", 20))
def by_signature(s, d):
    c = Chain.shared(s, d)
    return topk.topk_signature(c.store, c.sigs, c.tuples, QUERY, c.lists(QUERY, c.assignment(4)), 20)


@entry("topk_threshold", oracles.top("scored", 20))
def threshold(s, d):
    c = Chain.shared(s, d)
    return topk.topk_threshold(c.store, c.sigs, c.tuples, QUERY, c.lists(QUERY, c.assignment(4)), 20)[0]


@entry("topk_all_orders", oracles.top("scored_all", 20))
def all_orders(s, d):
    c = Chain.shared(s, d)
    return topk.topk_scan(c.store, c.sigs, c.tuples, QUERY, c.all_lists(QUERY), 20)


@entry("answer_jaccard", f"select 5 as k, * from (select count(a.tid) filter (where b.tid is not null) as both, count(*) as either, count(a.tid) filter (where b.tid is not null) / count(*) as jaccard from ({oracles.top('scored', 5)}) a full join ({oracles.top('scored_all', 5)}) b on a.tid = b.tid) union all select 20, * from (select count(a.tid) filter (where b.tid is not null), count(*), count(a.tid) filter (where b.tid is not null) / count(*) from ({oracles.top('scored', 20)}) a full join ({oracles.top('scored_all', 20)}) b on a.tid = b.tid)")
def answer_jaccard(s, d):
    """How alike the answers from four representatives and from all orders are, as sets."""
    c = Chain.shared(s, d)
    few = c.answer(QUERY, c.assignment(4), 20)
    full = topk.topk_signature(c.store, c.sigs, c.tuples, QUERY, c.all_lists(QUERY), 20)
    parts = [measures.jaccard(few.where(F.col("rank") <= k), full.where(F.col("rank") <= k)).select(F.lit(k).alias("k"), "both", "either", "jaccard") for k in (5, 20)]
    return parts[0].union(parts[1])


oracles.cte("walked", "select order_id, tid, p2, row_number() over (partition by order_id order by asserted desc, case when asserted then p2 end, case when asserted then '' else md5('walk:' || order_id || ':' || sig_id) end, sig_id, tid) as depth from placed")
oracles.cte("line", "select depth, round(sum(w * (2 * sup.n - p2 + 2) / 2), 6) as threshold from walked join weights on order_id = rep_id cross join sup group by depth")
oracles.cte("seen", "select tid, min(depth) as first, any_value(score) as score from walked join weights on order_id = rep_id join scored using (tid) group by tid")


@entry("ta_access_counts", "select depth as stop_depth, threshold, depth * (select count(*) from weights) as sorted_accesses from line where (select count(*) from seen where first <= depth and score >= threshold) >= 20 order by depth limit 1")
def access_counts(s, d):
    c = Chain.shared(s, d)
    return topk.ta_trace(c.store, c.sigs, c.tuples, QUERY, c.lists(QUERY, c.assignment(4)), 20)


oracles.cte("medrank", "select tid, p2 / 2 as median from (select tid, p2, row_number() over (partition by tid order by p2, order_id) as rn, count(*) over (partition by tid) as c from placed join weights on order_id = rep_id join chosen using (tid)) where rn = (c + 1) // 2")


@entry("topk_medrank", "select rank, tid, median from (select row_number() over (order by median, tid) as rank, tid, median from medrank) where rank <= 20")
def medrank(s, d):
    c = Chain.shared(s, d)
    return topk.topk_medrank(c.store, c.sigs, c.tuples, QUERY, c.lists(QUERY, c.assignment(4)), 20)


@entry("select_plain", "select tid from chosen")
def plain(s, d):
    from prefrank.query.plan import select_conjunction

    return select_conjunction(Chain.shared(s, d).relation, QUERY).select("tid")


@entry("zero_sim_pruning", "select (select count(*) from reps) as lists, (select count(*) from weights) as read")
def pruning(s, d):
    c = Chain(s, d)
    a = c.assignment(4)
    return s.createDataFrame([(a.select("rep_id").distinct().count(), len(c.lists(QUERY, a)))], "lists long, read long")


@entry("topk_batch", "select qid, rank, tid, score from (select qid, tid, score, row_number() over (partition by qid order by score desc, tid) as rank from batch_scored) where rank <= 10")
def batch(s, d):
    c = Chain.shared(s, d)
    queries = [{"lang": x} for x in experiments.LANGUAGES]
    return experiments.batch_answers(c, queries, c.assignment(4), 10)


oracles.cte("batch_sims", "select l as qid_lang, rep_id, sum(case when order_id = 'lang=' || l then 1.0 else 0 end) as w from assigned cross join (select unnest(['en', 'de', 'fr', 'es']) as l) group by all")
oracles.cte("batch_scored", "select list_position(['en', 'de', 'fr', 'es'], lang) - 1 as qid, tid, round(sum(w * (2 * sup.n - p2 + 2) / 2), 6) as score from placed join batch_sims on order_id = rep_id and w > 0 join docs_cat using (tid) cross join sup where lang = qid_lang group by all")


oracles.cte("direct_nodes", "select 'query' as class_id, sig_id, cnt from sigs where lang = 'en' and quality = '1'")
oracles.cte("direct_pool", "select src, dst, sum(sim * eff) / sum(sim) as eff, sum(sim) as weight from edges join sims using (class_id) where sim > 0 and src in (select sig_id from direct_nodes) and dst in (select sig_id from direct_nodes) group by src, dst")
oracles.cte("direct_edges", "select 'query' as class_id, src, dst, 0.5 + (eff - 0.5) * weight / (select max(weight) from direct_pool) as eff from direct_pool")


@entry("rank_direct", f"select sig_id, rank from ({greedy_sql('direct_nodes', 'direct_edges')})")
def direct(s, d):
    c = Chain.shared(s, d)
    return topk.rank_direct(c.sigs, c.edges, QUERY)


@entry("rank_objective_by_way")
def objective(s, d):
    return experiments.direct_against_hybrid(Chain.shared(s, d), QUERY, 4)


# experiments


oracles.cte("part_sigs", "select row_number() over (order by brand, ptype, sizeb) as sig_id, avg(p_retailprice) as price, count(*) as cnt from part_cat join part on tid = p_partkey group by brand, ptype, sizeb")
oracles.cte("truth", "select sig_id, cnt, row_number() over (order by round(price, 6) desc, sig_id) as r, row_number() over (partition by 1 order by round(price, 6) desc, sig_id) as same from part_sigs")
for _kind, _w in (("general", "0.5 + 0.5 * ('0x' || substr(md5('weight:0:' || a.sig_id || ':' || b.sig_id), 1, 8))::bigint / 4294967296.0"), ("strict", "1.0")):
    oracles.cte(f"graph_{_kind}", f"select p_c, a.sig_id as src, b.sig_id as dst, a.cnt as ca, b.cnt as cb, a.r as ra, b.r as rb, {_w} as w from truth a join truth b on a.sig_id < b.sig_id cross join (select unnest([0.05, 0.4, 1.0])::double as p_c) where ('0x' || substr(md5('pair:0:' || a.sig_id || ':' || b.sig_id), 1, 8))::bigint / 4294967296.0 < p_c")
    oracles.cte(f"flip_{_kind}", f"select sig_id, p_c, row_number() over (partition by p_c order by md5('flip:{_kind}/' || p_c || '/0:' || sig_id), sig_id) as f from truth cross join (select unnest([0.05, 0.4, 1.0])::double as p_c)")

    @entry(f"agree_ratio_{_kind}", f"select p_c, round((n * (n - 1) / 4 + gain) / (n * (n - 1) / 4 + best), 6) as ratio from (select g.p_c, sum(ca * cb * (w - 0.5)) as best, abs(sum(ca * cb * (w - 0.5) * (case when (ra < rb) = (x.f < y.f) then 1 else -1 end))) as gain from graph_{_kind} g join flip_{_kind} x on x.sig_id = src and x.p_c = g.p_c join flip_{_kind} y on y.sig_id = dst and y.p_c = g.p_c group by g.p_c) cross join (select sum(cnt)::double as n from truth)")
    def flip_ratio(s, d, kind=_kind):
        return experiments.ordering_quality(s, d, methods=("random_flip",), levels=(0.05, 0.4, 1.0), kinds=(kind,)).select("p_c", "ratio")


@entry("stream_votes_tumbling", "select strftime(date_trunc('hour', ts), '%Y-%m-%d %H') as start, case when hour(ts) < 6 then 'night' when hour(ts) < 12 then 'morning' when hour(ts) < 18 then 'afternoon' else 'evening' end as daypart, event_type, count(*) as votes from events group by all")
def tumbling(s, d):
    return experiments.votes_by_window(s, d, "tumbling").withColumn("start", F.date_format("start", "yyyy-MM-dd HH"))


@entry("stream_votes_sliding", "select strftime(date_trunc('hour', ts) - to_hours(k), '%Y-%m-%d %H') as start, event_type, count(*) as votes from events cross join (select unnest(range(6))::int as k) group by all")
def sliding(s, d):
    return experiments.votes_by_window(s, d, "sliding").withColumn("start", F.date_format("start", "yyyy-MM-dd HH"))


@entry("stream_view_purchase", "select v.user_id, json_extract_string(v.props, '$.k') as viewed, json_extract_string(p.props, '$.k') as bought, count(*) as n from events v join events p on v.user_id = p.user_id and v.event_type = 'view' and p.event_type = 'purchase' and p.ts >= v.ts and p.ts <= v.ts + interval 1 hour and json_extract_string(v.props, '$.k') <> json_extract_string(p.props, '$.k') group by all")
def bought(s, d):
    """Two streams of the same events, joined in time."""
    from prefrank.stream import votes

    pairs = votes.run_to_table(votes.views_to_purchases(votes.event_stream(s, d)))
    return pairs.groupBy("user_id", "viewed", "bought").agg(F.count("*").alias("n"))


@entry("sql_functions", "select doc_id, round(len(list_intersect(a, b)) / sqrt(len(a) * len(b)), 6) as cosine, round(len(list_intersect(a, b)) / len(list_distinct(a || b)), 6) as jaccard, 5.0 + length(lang) + length(source) as gap, (2 * 10 - doc_id + 2) / 2 as score from (select *, [lang, source] as a, ['en', 'src1', 'src2'] as b from documents)")
def sql_functions(s, d):
    from prefrank import functions

    functions.register(s)
    catalogs.scan(s, d, "documents", "doc_id", "lang", "source").createOrReplaceTempView("prefrank_documents")
    return s.sql("""
        SELECT doc_id, round(pref_cosine(array(lang, source), array('en', 'src1', 'src2')), 6) AS cosine, round(pref_jaccard(array(lang, source), array('en', 'src1', 'src2')), 6) AS jaccard,
               CAST(pref_footrule(array(5L, CAST(length(lang) AS BIGINT), CAST(length(source) AS BIGINT)), array(0L, 0L, 0L)) AS DOUBLE) AS gap, pref_score(10, doc_id) AS score
        FROM prefrank_documents""")


@entry("table_function_pairs", "select attr, substr(item, length(attr) + 2) as val, count(*) as n from items group by all")
def table_function(s, d):
    from prefrank import functions

    functions.register(s)
    catalogs.catalog(s, d, catalogs.DOCUMENTS).createOrReplaceTempView("prefrank_catalog")
    return s.sql("SELECT p.attr, p.val, count(*) AS n FROM prefrank_catalog c, LATERAL explode_pairs(map('lang', lang, 'len', len, 'quality', quality, 'source', source, 'toxic', toxic)) p GROUP BY p.attr, p.val")


@entry("effective_preference_tuples", "select class_id, a.tid as src, b.tid as dst, round(eff, 9) as eff from (select class_id, src, dst, eff from edges union all select class_id, dst, src, 1 - eff from edges) e join tuples a on a.sig_id = e.src join tuples b on b.sig_id = e.dst where a.tid < b.tid union all select class_id, a.tid, b.tid, 0.5 from (select distinct u.class_id, u.sig_id from sides u join sides d on u.class_id = d.class_id and u.better = d.better and u.worse = d.worse and u.sig_id = d.sig_id where u.side = 'better' and d.side = 'worse') e join tuples a on a.sig_id = e.sig_id join tuples b on b.sig_id = e.sig_id where a.tid < b.tid")
def by_tuples(s, d):
    """Pairs of tuples instead of signatures: the reference for small relations."""
    c = Chain.shared(s, d)
    return prefs.effective_preference_tuples(c.relation, c.preferences, c.attributes, digits=9).select("class_id", "src", "dst", "eff")


@entry("topk_medrank_prefix", "select rank, tid, median from (select row_number() over (order by median, tid) as rank, tid, median from medrank) where rank <= 20")
def medrank_prefix(s, d):
    """The same by walking prefixes of the lists side by side."""
    c = Chain.shared(s, d)
    return topk.topk_medrank_prefix(c.store, c.sigs, c.tuples, QUERY, c.lists(QUERY, c.assignment(4)), 20)[0]


oracles.cte("medrank_weighted", "select tid, min(p2) / 2 as median from (select tid, p2, sum(w) over (partition by tid order by p2, order_id rows between unbounded preceding and current row) as run, sum(w) over (partition by tid) as whole from placed join weights on order_id = rep_id join chosen using (tid)) where run * 2 >= whole - 1e-9 group by tid")


@entry("topk_medrank_weighted", "select rank, tid, median from (select row_number() over (order by median, tid) as rank, tid, median from medrank_weighted) where rank <= 20")
def weighted_medrank(s, d):
    c = Chain.shared(s, d)
    return topk.topk_medrank(c.store, c.sigs, c.tuples, QUERY, c.lists(QUERY, c.assignment(4)), 20, weighted=True)


@entry("stream_sessions", "select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) as events, count(*) filter (where event_type = 'purchase') as purchases from (select *, sum(fresh) over (partition by user_id order by ts rows between unbounded preceding and current row) as visit from (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minutes then 0 else 1 end as fresh from events)) group by user_id, visit")
def visits(s, d):
    return experiments.votes_by_window(s, d, "sessions").select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "events", "purchases")


oracles.cte("visit_events", "select *, json_extract_string(props, '$.k') as item, sum(fresh) over (partition by user_id order by ts rows between unbounded preceding and current row) as visit from (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minutes then 0 else 1 end as fresh from events)")
oracles.cte("visit_starts", "select user_id, visit, min(ts) as start from visit_events group by all")
oracles.cte("session_pairs", "select distinct user_id, visit, v.item as worse, p.item as better from visit_events v join visit_events p using (user_id, visit) where v.event_type = 'view' and p.event_type = 'purchase' and not exists (select 1 from visit_events o where o.user_id = v.user_id and o.visit = v.visit and o.event_type = 'purchase' and o.item = v.item)")
oracles.cte("session_votes", "select 'daypart=' || case when hour(start) < 6 then 'night' when hour(start) < 12 then 'morning' when hour(start) < 18 then 'afternoon' else 'evening' end as class_id, better, worse from session_pairs join visit_starts using (user_id, visit)")


@entry("stream_session_choices", "select class_id, better, worse, count(*) as n from session_votes group by all")
def session_choices(s, d):
    """What a user bought in a visit beats what they only viewed, in the part of the day of the visit."""
    from prefrank.stream import votes

    # a visit ends once the watermark has passed it, which nothing does to the last ones: complete the stream by its batch twin's rule
    made = votes.run_to_table(votes.session_choices(votes.with_end(votes.event_stream(s, d))))
    return made.groupBy("class_id", "better", "worse").agg(F.count("*").alias("n"))


@entry("stream_resent_votes", "select event_type, count(*) as n from events group by event_type")
def resent(s, d):
    """Every event sent twice, and counted once."""
    from prefrank.stream import votes

    twice = votes.event_stream(s, d).unionByName(votes.event_stream(s, d))
    return votes.run_to_table(votes.deduplicated(twice)).groupBy("event_type").agg(F.count("*").alias("n"))


@entry("running_shares", "select least(viewed, bought) as a, greatest(viewed, bought) as b, count(*) filter (where bought < viewed) as fwd, count(*) filter (where bought > viewed) as back, round(count(*) filter (where bought < viewed) / count(*), 9) as eff from (select json_extract_string(v.props, '$.k') as viewed, json_extract_string(p.props, '$.k') as bought from events v join events p on v.user_id = p.user_id and v.event_type = 'view' and p.event_type = 'purchase' and p.ts >= v.ts and p.ts <= v.ts + interval 1 hour) where viewed <> bought group by all")
def running_shares(s, d):
    """The share of what beat what among the pairs that two streams gave so far."""
    from prefrank.stream import votes

    return votes.running_eff(votes.run_to_table(votes.views_to_purchases(votes.event_stream(s, d)))).withColumn("eff", F.round("eff", 9))


@entry("stream_late_votes")
def late_votes(s, d):
    """Rows counted and rows dropped, when some events arrive long after they happened."""
    from prefrank.stream import votes

    raw = votes.replayed(s, d)
    kept = votes.run_to_table(votes.tumbling_votes(votes.choices(raw)), "append")
    counted = kept.agg(F.coalesce(F.sum("votes"), F.lit(0)).alias("counted")).first()[0]
    return s.createDataFrame([(counted, kept.dropped_late)], "counted long, dropped_groups long")


@entry("stream_live_orders", f"select class_id, sig_id, rank from ({greedy_sql('live_nodes', 'live_edges')})")
def live_orders(s, d):
    """Orders kept up while choices stream in, batch by batch: in the end those of all choices at once."""
    from prefrank.stream import votes

    return votes.live_orders(votes.session_choices(votes.with_end(votes.event_stream(s, d))), order_potential)


oracles.cte("live_edges", "select class_id, least(b, w) as src, greatest(b, w) as dst, count(*) filter (where b < w) / count(*) as eff from (select class_id, better::int as b, worse::int as w from session_votes) where b <> w group by all")
oracles.cte("live_nodes", "select distinct class_id, unnest([src, dst]) as sig_id, 1 as cnt from live_edges")


@entry("stream_with_catalog", "select brand, count(*) as n from events join part_cat on tid::varchar = json_extract_string(props, '$.k') group by brand")
def stream_with_catalog(s, d):
    """A stream joined with a static relation."""
    from prefrank.stream import votes

    joined = votes.with_catalog(votes.event_stream(s, d), catalogs.catalog(s, d, catalogs.PART).select("tid", "brand"))
    return votes.run_to_table(joined.select("event_id", "brand")).groupBy("brand").agg(F.count("*").alias("n"))


for _name, _run in experiments.QUERIES.items():
    REGISTRY[_name] = _run, None

oracles.cte("ex_sigs", "select row_number() over (order by lang, source, quality) as sig_id, lang, source, quality, count(*) as cnt from docs_cat group by lang, source, quality")
oracles.cte("ex_prefs", "select * from (values ('lang=en', 'src0', 'src1', 'en', null), ('lang=en&quality=1', 'src1', 'src0', 'en', '1'), ('lang=de', 'src2', 'src3', 'de', null)) t(class_id, better, worse, in_lang, in_quality)")
oracles.cte("ex_nodes", "select class_id, sig_id, cnt, source = better as up from ex_prefs join ex_sigs on lang = in_lang and quality = coalesce(in_quality, quality) and source in (better, worse)")
oracles.cte("ex_edges", "select a.class_id, least(a.sig_id, b.sig_id) as src, greatest(a.sig_id, b.sig_id) as dst, (a.sig_id < b.sig_id)::int::double as eff from ex_nodes a join ex_nodes b on a.class_id = b.class_id and a.up and not b.up")
oracles.cte("ex_orders", greedy_sql("ex_nodes", "ex_edges"))
oracles.cte("ex_heads", "select class_id, sig_id, coalesce(sum(cnt) over (partition by class_id order by rank rows between unbounded preceding and 1 preceding), 0) + 1 as head, sum(cnt) over (partition by class_id) as n_head from ex_orders join ex_sigs using (sig_id)")
oracles.cte("ex_lists", "select * from (values ('lang=en', 1 / sqrt(2)), ('lang=en&quality=1', 1.0)) t(class_id, w) join (select distinct class_id, n_head from ex_heads) using (class_id)")
oracles.cte("ex_scored", "select tid, round(sum(w * (sup.n - coalesce(head + twin, n_head + (sup.n - n_head) / 2) + 1)), 6) as score from (select tid, sig_id, row_number() over (partition by sig_id order by tid) - 1 as twin from docs_cat join ex_sigs using (lang, source, quality) where lang = 'en' and quality = '1') cross join ex_lists cross join sup left join (select class_id, sig_id, head from ex_heads) h using (class_id, sig_id) group by tid")
REGISTRY["example_narrow_context"] = experiments.QUERIES["example_narrow_context"], oracles.top("ex_scored", 10)


def exact(run: Query) -> Query:
    """Integers as longs, as SQL counts them."""

    def wrapped(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = run(spark, sf_dir)
        return df.select(*(F.col(f.name).cast("long").alias(f.name) if isinstance(f.dataType, IntegerType) else F.col(f.name) for f in df.schema))

    return wrapped


def queries() -> dict[str, Query]:
    return {name: exact(run) for name, (run, _) in (ops.REGISTRY | REGISTRY).items()}


def oracle_sql() -> dict[str, str]:
    return {name: oracles.query(sql) for name, (_, sql) in (ops.REGISTRY | REGISTRY).items() if sql}
