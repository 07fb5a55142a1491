"""Relational operators that the methods lean on, each with the SQL it must equal.

REGISTRY maps a query's name to (function of a session and a folder, SQL). All run over whole tables.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from prefrank import catalogs, oracles
from prefrank.catalogs import catalog, scan
from prefrank.session import seeded_uniform
from prefrank.store import positions

Query = Callable[[SparkSession, str], DataFrame]
REGISTRY: dict[str, tuple[Query, str | None]] = {}


def operator(name: str, sql: str | None):
    def keep(run: Query) -> Query:
        REGISTRY[name] = run, sql
        return run

    return keep


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return catalog(spark, sf_dir, catalogs.PART)


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return catalog(spark, sf_dir, catalogs.ORDERS)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return catalog(spark, sf_dir, catalogs.DOCUMENTS)


# scans, filters, projections

for _spec, _cte in ((catalogs.PART, "part_cat"), (catalogs.ORDERS, "orders_cat"), (catalogs.DOCUMENTS, "docs_cat")):
    operator(f"scan_{_spec.name}", f"select tid, {', '.join(_spec.attributes)} from {_cte}")(lambda s, d, spec=_spec: catalog(s, d, spec))

oracles.cte("lines_cat", "select md5(concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey)) as tid, p_brand as brand, l_linestatus as linestatus, p_type as ptype, l_returnflag as returnflag, year(l_shipdate)::varchar as shipyear, n_name as supp_nation from lineitem join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey")


@operator("scan_line_catalog", "select * from lines_cat")
def scan_lines(s, d):
    return catalog(s, d, catalogs.LINES)


@operator("select_conjunction", "select tid from orders_cat where region = 'ASIA' and status = 'O'")
def conjunction(s, d):
    from prefrank.query.plan import select_conjunction

    return select_conjunction(orders(s, d), {"region": "ASIA", "status": "O"}).select("tid")


def select_in(r: DataFrame, attr: str, values: list[str]) -> DataFrame:
    return r.where(F.col(attr).isin(values))


def select_above(r: DataFrame, attr: str, least: float) -> DataFrame:
    """Rows whose attribute, read as a number, is above a bound."""
    return r.where(F.col(attr).cast("double") > least)


@operator("select_in_list", "select tid, lang from docs_cat where lang in ('en', 'fr', 'de') and quality = '1'")
def in_list(s, d):
    return select_in(documents(s, d), "lang", ["en", "fr", "de"]).where(F.col("quality") == "1").select("tid", "lang")


@operator("select_above", "select p_partkey, p_retailprice from part where p_retailprice > 910 and p_size between 10 and 40 and p_name like '%ring%'")
def above(s, d):
    return scan(s, d, "part").where((F.col("p_retailprice") > 910) & F.col("p_size").between(10, 40) & F.col("p_name").like("%ring%")).select("p_partkey", "p_retailprice")


@operator("bucketise_values", "select p_partkey, floor(p_size / 10)::int::varchar as sizeb, case when p_retailprice < 950 then 'low' when p_retailprice < 980 then 'mid' else 'high' end as price from part")
def bucketised(s, d):
    price = F.when(F.col("p_retailprice") < 950, "low").when(F.col("p_retailprice") < 980, "mid").otherwise("high")
    return scan(s, d, "part").select("p_partkey", catalogs.bucketise("p_size", 10).alias("sizeb"), price.alias("price"))


@operator("name_words", "select p_partkey, lower(split_part(p_name, ' ', 1)) as adj, regexp_extract(p_name, '([a-z]+)$', 1) as noun, length(p_name) as n from part")
def name_words(s, d):
    return scan(s, d, "part").select("p_partkey", F.lower(F.get(F.split("p_name", " "), F.lit(0))).alias("adj"), F.regexp_extract("p_name", "([a-z]+)$", 1).alias("noun"), F.length("p_name").alias("n"))


@operator("order_calendar", "select o_orderkey, year(o_orderdate) as yr, month(o_orderdate) as mon, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as first_day from orders")
def calendar(s, d):
    return scan(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("yr"), F.month("o_orderdate").alias("mon"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("first_day"))


@operator("event_items", "select event_id, json_extract_string(props, '$.k') as item, case when hour(ts) < 6 then 'night' when hour(ts) < 12 then 'morning' when hour(ts) < 18 then 'afternoon' else 'evening' end as daypart from events")
def event_items(s, d):
    return catalogs.event_choices(s, d).select("event_id", "item", "daypart")


@operator("seeded_uniform", "select p_partkey, round(('0x' || substr(md5('seed:' || p_partkey), 1, 8))::bigint / 4294967296.0, 9) as u from part")
def uniform(s, d):
    return scan(s, d, "part").select("p_partkey", F.round(seeded_uniform("seed", F.col("p_partkey")), 9).alias("u"))


@operator("sample_nodes", "select p_partkey from part where ('0x' || substr(md5('seed:' || p_partkey), 1, 8))::bigint / 4294967296.0 < 0.25")
def sampled(s, d):
    """A sampling operator: its share is its feature."""
    return scan(s, d, "part").where(seeded_uniform("seed", F.col("p_partkey")) < 0.25).select("p_partkey")


# joins


@operator("wide_orders_join", "select region, segment, count(*) as n from orders_cat group by all")
def wide(s, d):
    return orders(s, d).groupBy("region", "segment").agg(F.count("*").alias("n"))


@operator("semi_asserted", "select sig_id, cnt from sigs where sig_id in (select sig_id from nodes)")
def semi(s, d):
    from prefrank.workloads.chain import Chain

    c = Chain.shared(s, d)
    return c.counts.join(c.nodes.select("sig_id"), "sig_id", "left_semi")


@operator("anti_indifferent", "select c.class_id, count(*) as indifferent from classes c cross join sigs s where not exists (select 1 from nodes n where n.class_id = c.class_id and n.sig_id = s.sig_id) group by all")
def anti(s, d):
    from prefrank.prefs import indifferent
    from prefrank.workloads.chain import Chain

    c = Chain.shared(s, d)
    return indifferent(c.matches, c.sigs).groupBy("class_id").agg(F.count("*").alias("indifferent"))


@operator("full_outer_counts", "select coalesce(a.k, b.k) as k, coalesce(a.n, 0) as customers, coalesce(b.n, 0) as suppliers from (select c_nationkey as k, count(*) as n from customer group by 1) a full join (select s_nationkey as k, count(*) as n from supplier group by 1) b on a.k = b.k")
def full_outer(s, d):
    a = scan(s, d, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    b = scan(s, d, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full").fillna(0)


@operator("theta_brands", "select a.b as one, b.b as two from (select p_brand as b, count(*) as n from part group by 1) a join (select p_brand as b, count(*) as n from part group by 1) b on a.n > b.n")
def theta(s, d):
    n = scan(s, d, "part").groupBy(F.col("p_brand").alias("b")).agg(F.count("*").alias("n"))
    a, b = n.toDF("one", "n1"), n.toDF("two", "n2")
    return a.join(b, F.col("n1") > F.col("n2")).select("one", "two")


def salted_counts(df: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Counts of a key that may be hot, by way of salted partial counts."""
    partial = df.withColumn("salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(key, "salt").agg(F.count("*").alias("n"))
    return partial.groupBy(key).agg(F.sum("n").alias("n"))


@operator("salted_counts", "select lang, count(*) as n from documents group by lang")
def salted(s, d):
    return salted_counts(scan(s, d, "documents", "doc_id", "lang"), "lang")


def asof_version(events: DataFrame, versions: DataFrame, key: list[str] | None = None) -> DataFrame:
    """Each event (ts, event_id, ...) with the latest version (ts, version) at or before it, within equal keys."""
    key = key or []
    tagged = events.select(*key, "ts", "event_id", F.lit(None).cast("long").alias("version"), F.lit(1).alias("kind"))
    union = tagged.unionByName(versions.select(*key, "ts", F.lit(None).cast("long").alias("event_id"), F.col("version").cast("long").alias("version"), F.lit(0).alias("kind")))
    w = W.partitionBy(*key).orderBy("ts", "kind").rowsBetween(W.unboundedPreceding, 0)
    return union.withColumn("version", F.last("version", ignorenulls=True).over(w)).where("kind = 1").select(*key, "event_id", "version")


@operator("asof_purchase", "select e.user_id, e.event_id, max(p.event_id) as version from events e left join (select user_id, ts, event_id from events where event_type = 'purchase') p on p.user_id = e.user_id and p.ts <= e.ts group by all")
def asof(s, d):
    """A user's latest purchase up to each event."""
    e = catalogs.event_choices(s, d)
    bought = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("version"))
    return asof_version(e.select("user_id", "ts", "event_id"), bought, ["user_id"])


def join_interval(a: DataFrame, b: DataFrame, key: str, lo: str, hi: str, seconds: int) -> DataFrame:
    """Rows of a and b with equal keys whose b.hi is within `seconds` after a.lo; time cells make it an equi-join."""
    cell = lambda c: F.floor(F.col(c).cast("double") / seconds)
    left = a.withColumn("cell", F.explode(F.array(cell(lo), cell(lo) + 1)))
    return left.join(b.withColumn("cell", cell(hi)), [key, "cell"]).where((F.col(hi) >= F.col(lo)) & (F.col(hi).cast("double") - F.col(lo).cast("double") <= seconds)).drop("cell")


@operator("interval_view_purchase", "select v.event_id as viewed, p.event_id as bought from events v join events p on v.user_id = p.user_id and v.event_type = 'view' and p.event_type = 'purchase' and p.ts >= v.ts and p.ts <= v.ts + interval 1 hour")
def interval(s, d):
    e = catalogs.event_choices(s, d)
    views = e.where("event_type = 'view'").select("user_id", F.col("ts").alias("seen"), F.col("event_id").alias("viewed"))
    buys = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("at"), F.col("event_id").alias("bought"))
    return join_interval(views, buys, "user_id", "seen", "at", 3600).select("viewed", "bought")


# aggregations

AGG = "count(*) as n, round(sum(l_extendedprice), 2) as price, round(avg(l_quantity), 6) as quantity, min(l_discount) as least_discount, max(l_tax) as most_tax, round(stddev_samp(l_quantity), 6) as spread"


def line_measures() -> list[Column]:
    return [F.count("*").alias("n"), F.round(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")), 2).cast("double").alias("price"), F.round(F.avg("l_quantity"), 6).alias("quantity"), F.min("l_discount").alias("least_discount"), F.max("l_tax").alias("most_tax"), F.round(F.stddev_samp("l_quantity"), 6).alias("spread")]


@operator("line_statistics", f"select l_returnflag, l_linestatus, {AGG.replace('sum(l_extendedprice)', 'sum(l_extendedprice::decimal(18,2))::double')} from lineitem group by all")
def line_statistics(s, d):
    return scan(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(*line_measures())


@operator("rollup_support", "select region, segment, status, count(*) as freq from orders_cat group by rollup (region, segment, status)")
def rolled(s, d):
    return orders(s, d).rollup("region", "segment", "status").agg(F.count("*").alias("freq"))


@operator("cube_support", "select priority, status, yr, count(*) as freq from orders_cat group by cube (priority, status, yr)")
def cubed(s, d):
    return orders(s, d).cube("priority", "status", "yr").agg(F.count("*").alias("freq"))


@operator("grouping_sets_support", "select brand, ptype, sizeb, count(*) as freq from part_cat group by grouping sets ((brand, ptype), (sizeb), (ptype, sizeb))")
def sets(s, d):
    g = parts(s, d).groupingSets([[F.col("brand"), F.col("ptype")], [F.col("sizeb")], [F.col("ptype"), F.col("sizeb")]], F.col("brand"), F.col("ptype"), F.col("sizeb"))
    return g.agg(F.count("*").alias("freq"))


@operator("pivot_votes", "select item_type, click, purchase, view from (select case when hour(ts) < 12 then 'am' else 'pm' end as item_type, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'purchase') as purchase, count(*) filter (where event_type = 'view') as view from events group by 1)")
def pivoted(s, d):
    e = scan(s, d, "events").withColumn("item_type", F.when(F.hour("ts") < 12, "am").otherwise("pm"))
    return e.groupBy("item_type").pivot("event_type", ["click", "purchase", "view"]).agg(F.count("event_id")).fillna(0)


@operator("unpivot_pairs", "select attr, val, count(*) as n from (unpivot (select brand, ptype, sizeb from part_cat) on brand, ptype, sizeb into name attr value val) group by all")
def unpivoted(s, d):
    return parts(s, d).unpivot([], ["brand", "ptype", "sizeb"], "attr", "val").groupBy("attr", "val").agg(F.count("*").alias("n"))


@operator("distinct_values", "select count(distinct nation) as nation, count(distinct priority) as priority, count(distinct yr) as yr from orders_cat")
def distinct(s, d):
    return orders(s, d).agg(*(F.count_distinct(F.col(c)).alias(c) for c in ("nation", "priority", "yr")))


@operator("approx_distinct_values", None)
def approx_distinct(s, d):
    return orders(s, d).agg(*(F.approx_count_distinct(c).alias(c) for c in ("nation", "priority", "yr")))


@operator("median_positions", "select node_id, median(pos)::double as middle from (select vec_id as node_id, row_number() over (partition by o order by v desc, vec_id) as pos from (select vec_id, unnest(embedding) as v, unnest(range(len(embedding))) as o from embeddings)) group by node_id")
def medians(s, d):
    return catalogs.embedding_orders(s, d).groupBy("node_id").agg(F.median("pos").alias("middle"))


@operator("nearest_by_struct", "select p_brand, arg_min(p_partkey, (p_retailprice, p_partkey)) as cheapest, arg_max(p_partkey, (p_retailprice, -p_partkey)) as dearest from part group by p_brand")
def nearest(s, d):
    p = F.struct("p_retailprice", "p_partkey")
    return scan(s, d, "part").groupBy("p_brand").agg(F.min_by("p_partkey", p).alias("cheapest"), F.max_by("p_partkey", F.struct("p_retailprice", -F.col("p_partkey"))).alias("dearest"))


# windows, sorting, sets


@operator("window_ranks", "select p_partkey, row_number() over w as r, rank() over v as k, dense_rank() over v as dk, round(percent_rank() over v, 6) as pr, round(cume_dist() over v, 6) as cd, ntile(4) over w as quart from part window w as (partition by p_brand order by p_size, p_partkey), v as (partition by p_brand order by p_size)")
def ranks(s, d):
    w, v = W.partitionBy("p_brand").orderBy("p_size", "p_partkey"), W.partitionBy("p_brand").orderBy("p_size")
    return scan(s, d, "part").select("p_partkey", F.row_number().over(w).alias("r"), F.rank().over(v).alias("k"), F.dense_rank().over(v).alias("dk"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"), F.ntile(4).over(w).alias("quart"))


@operator("window_neighbours", "select p_partkey, lag(p_partkey) over w as before, lead(p_partkey) over w as after, first_value(p_partkey) over w as first, nth_value(p_partkey, 2) over (partition by p_type order by p_retailprice, p_partkey rows between unbounded preceding and unbounded following) as second from part window w as (partition by p_type order by p_retailprice, p_partkey)")
def neighbours(s, d):
    w = W.partitionBy("p_type").orderBy("p_retailprice", "p_partkey")
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return scan(s, d, "part").select("p_partkey", F.lag("p_partkey").over(w).alias("before"), F.lead("p_partkey").over(w).alias("after"), F.first("p_partkey").over(w).alias("first"), F.nth_value("p_partkey", 2).over(whole).alias("second"))


@operator("window_running", "select o_orderkey, count(*) over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and current row) as so_far, max(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 2 preceding and current row) as moving from orders")
def running(s, d):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return scan(s, d, "orders").select("o_orderkey", F.count("*").over(w.rowsBetween(W.unboundedPreceding, 0)).alias("so_far"), F.max("o_totalprice").over(w.rowsBetween(-2, 0)).alias("moving"))


@operator("running_threshold", "select depth, round(sum(w * (2 * (select n from sup) - p2 + 2) / 2), 6) as threshold from (select order_id, tid, p2, row_number() over (partition by order_id order by asserted desc, p2, case when asserted then '' else md5('walk:' || order_id || ':' || sig_id) end, sig_id, tid) as depth from placed) join weights on order_id = rep_id group by depth")
def thresholds(s, d):
    """What an unseen tuple can score at most after each round of sorted access."""
    from prefrank.workloads.chain import Chain

    c = Chain.shared(s, d)
    lists = c.lists({"lang": "en", "quality": "1"}, c.assignment(4))
    placed = c.store.walked(c.sigs, [x for x, _ in lists]).join(F.broadcast(s.createDataFrame(lists, "order_id string, w double")), "order_id").join(c.tuples, "sig_id")
    return placed.groupBy((F.col("walk_pos") + F.col("twin")).alias("depth")).agg(F.round(F.sum(F.col("w") * (2 * c.n - positions() + 2) / 2), 6).alias("threshold"))


@operator("top_k_per_group", "select p_brand, p_partkey, r from (select p_brand, p_partkey, row_number() over (partition by p_brand order by p_retailprice desc, p_partkey) as r from part) where r <= 3")
def per_group(s, d):
    w = W.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return scan(s, d, "part").select("p_brand", "p_partkey", F.row_number().over(w).alias("r")).where("r <= 3")


@operator("answer_page", "select p_partkey, p_retailprice from part order by p_retailprice desc, p_partkey limit 10 offset 20")
def page(s, d):
    return scan(s, d, "part").select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").offset(20).limit(10)


@operator("set_operations", "select 'both' as what, count(*) as n from (select c_nationkey from customer intersect select s_nationkey from supplier) union all select 'either', count(*) from (select c_nationkey from customer union select s_nationkey from supplier) union all select 'rest', count(*) from (select c_nationkey from customer except all select s_nationkey from supplier)")
def set_operations(s, d):
    a, b = scan(s, d, "customer").select("c_nationkey"), scan(s, d, "supplier").select("s_nationkey")
    n = lambda df, what: df.agg(F.lit(what).alias("what"), F.count("*").alias("n"))
    return n(a.intersect(b), "both").union(n(a.union(b).distinct(), "either")).union(n(a.exceptAll(b), "rest"))


# arrays


@operator("array_similarity", "select a.doc_id, array_to_string(list_sort(list_intersect(a.w, b.w)), chr(44)) as shared, round(len(list_intersect(a.w, b.w)) / sqrt(len(a.w) * len(b.w)), 6) as cosine from (select doc_id, list_distinct([lang, source]) as w from documents) a, (select ['en', 'src1', 'src2'] as w) b")
def arrays(s, d):
    own, given = F.array_distinct(F.array("lang", "source")), F.array(F.lit("en"), F.lit("src1"), F.lit("src2"))
    both = F.array_intersect(own, given)
    return scan(s, d, "documents").select("doc_id", F.array_join(F.sort_array(both), ",").alias("shared"), F.round(F.size(both) / F.sqrt(F.size(own) * F.size(given)), 6).alias("cosine"))
