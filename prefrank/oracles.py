"""Plain SQL for the steps of the chain, as named common table expressions."""

from __future__ import annotations

import re

CTES: dict[str, str] = {}
#: Read by many others, and dear.
KEPT = {"edges", "walked_orders", "mixed", "placed", "cells", "rules", "pot_orders", "flips", "graph_general", "graph_strict"}


def cte(name: str, sql: str) -> None:
    CTES[name] = sql


def query(select: str, recursive: bool = False) -> str:
    """select with every expression it needs, in order."""
    needed: list[str] = []

    def visit(sql: str, own: str = "") -> None:
        for name in CTES:
            if name != own and name not in needed and re.search(rf"\b{name}\b", sql):
                visit(CTES[name], name)
                needed.append(name)

    visit(select)
    if not needed:
        return select
    parts = [f"{n}{'(step, class_id, j, p)' if n.startswith('walk_') else ''} as {'materialized ' if n in KEPT else ''}({CTES[n]})" for n in needed]
    return f"with {'recursive ' if recursive or any(n.startswith('walk_') for n in needed) else ''}" + ",\n".join(parts) + "\n" + select


ATTRS = ("lang", "len", "quality", "source", "toxic")
cte("docs_cat", "select doc_id as tid, lang, least(4, floor(log10(n_chars + 1)))::int::varchar as len, quality::varchar as quality, source, toxic::varchar as toxic from documents join labels using (doc_id)")
cte("part_cat", "select p_partkey as tid, split_part(p_name, ' ', 1) as adj, p_brand as brand, split_part(p_name, ' ', 2) as noun, p_type as ptype, floor(p_size / 10)::int::varchar as sizeb from part")
cte("orders_cat", "select o_orderkey as tid, n_name as nation, o_orderpriority as priority, r_name as region, c_mktsegment as segment, o_orderstatus as status, year(o_orderdate)::varchar as yr from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
cte("items", " union all ".join(f"select tid, '{a}' as attr, '{a}=' || {a} as item from docs_cat where {a} is not null" for a in ATTRS))
cte("sup", "select greatest(5, count(*) // 200) as least_freq, count(*) as n from docs_cat")
cte("sets1", "select item, count(*) as freq from items group by item having count(*) >= (select least_freq from sup)")
cte("sets2", "select a.item as i1, b.item as i2, count(*) as freq from items a join items b on a.tid = b.tid and a.attr < b.attr group by a.item, b.item having count(*) >= (select least_freq from sup)")
cte("rules", "select x as context, y as item, s.freq as fr_x, r.freq as fr_xa, r.freq / s.freq as conf from (select i1 as x, i2 as y, freq from sets2 union all select i2, i1, freq from sets2) r join sets1 s on r.x = s.item")
cte("prefs", "select a.context as class_id, a.item as better, b.item as worse, 1.0::double as weight from rules a join rules b on a.context = b.context and a.conf > b.conf where a.conf >= 0.2 and b.conf >= 0.2")
cte("sigs", f"select row_number() over (order by {', '.join(ATTRS)}) as sig_id, {', '.join(ATTRS)}, count(*) as cnt from docs_cat group by {', '.join(ATTRS)}")
cte("sig_items", " union all ".join(f"select sig_id, '{a}=' || {a} as item from sigs where {a} is not null" for a in ATTRS))
cte("tuples", "select tid, sig_id, row_number() over (partition by sig_id order by tid) - 1 as twin from docs_cat join sigs using (" + ", ".join(ATTRS) + ")")
cte("classes", "select distinct class_id from prefs")
cte("members", "select class_id, sig_id from classes join sig_items on class_id = item")
cte("sides", "select p.class_id, better, worse, weight, m.sig_id, side from (select *, 'better' as side, better as item from prefs union all select *, 'worse', worse from prefs) p join members m on m.class_id = p.class_id join sig_items s on s.sig_id = m.sig_id and s.item = p.item")
cte("carried", "select class_id, better, worse, weight, side, list(sig_id) as held from sides group by all")
cte("votes", "select class_id, w, l, sum(weight) as v from (select class_id, weight, w, unnest(lows) as l from (select u.class_id, u.weight, unnest(u.held) as w, d.held as lows from carried u join carried d on u.class_id = d.class_id and u.better = d.better and u.worse = d.worse and u.side = 'better' and d.side = 'worse')) where w <> l group by all")
cte("edges", "select class_id, least(w, l) as src, greatest(w, l) as dst, sum(case when w < l then v else 0 end) as fwd, sum(case when w > l then v else 0 end) as back, sum(case when w < l then v else 0 end) / sum(v) as eff from votes group by all")
cte("nodes", "select distinct class_id, sig_id from sides")
cte("drawn", "select class_id, sig_id, row_number() over (partition by class_id order by md5('flip:' || class_id || ':' || sig_id), sig_id) as r from nodes")
cte("class_n", "select class_id, sum(cnt)::bigint as n, count(*) as g from nodes join sigs using (sig_id) group by class_id")
cte("gains", "select e.class_id, sum(x.cnt * y.cnt * (case when a.r < b.r then eff - 0.5 else 0.5 - eff end)) as gain from edges e join drawn a on a.class_id = e.class_id and a.sig_id = e.src join drawn b on b.class_id = e.class_id and b.sig_id = e.dst join sigs x on x.sig_id = e.src join sigs y on y.sig_id = e.dst group by e.class_id")
cte("flips", "select d.class_id, d.sig_id, case when round(2 * coalesce(gain, 0), 6) >= 0 then r else g - r + 1 end as rank from drawn d join class_n using (class_id) left join gains using (class_id)")
cte("walked_orders", "select class_id, j as sig_id, row_number() over (partition by class_id order by round(p / cnt, 10) desc, j) as rank from walk_evidence_maxdeg join sigs on sig_id = j where step = 30")
cte("heads", "select f.class_id, f.sig_id, 2 * (coalesce(sum(cnt) over (partition by class_id order by rank rows between unbounded preceding and 1 preceding), 0) + 1) as head2 from walked_orders f join sigs using (sig_id)")
cte("mixed", "select c.class_id as order_id, s.sig_id, s.cnt, h.head2 is not null as asserted, coalesce(h.head2, 2 * c.n + (sup.n - c.n))::bigint as pos2 from class_n c cross join sigs s cross join sup left join heads h on h.class_id = c.class_id and h.sig_id = s.sig_id")
cte("placed", "select order_id, tid, sig_id, asserted, pos2 + case when asserted then 2 * twin else 0 end as p2 from mixed join tuples using (sig_id)")
cte("foot", "select a.order_id as i, b.order_id as k, sum(abs(a.p2 - b.p2))::bigint as d from placed a join placed b on a.tid = b.tid and a.order_id < b.order_id group by all")
cte("cells", "select i as a, k as b, d from foot union all select k, i, d from foot union all select distinct order_id, order_id, 0 from mixed")
cte("rep1", "select min(order_id) as r from mixed")
for _k in (2, 3, 4):
    _reps = " union ".join(f"select r from rep{x}" for x in range(1, _k))
    cte(f"rep{_k}", f"select a as r from (select a, min(d) as d from cells where b in ({_reps}) group by a) where a not in ({_reps}) order by d desc, a limit 1")
cte("reps", "select r from rep1 union select r from rep2 union select r from rep3 union select r from rep4")
cte("assigned", "select a as order_id, b as rep_id, d from (select a, b, d, row_number() over (partition by a order by d, b) as rn from cells where b in (select r from reps)) where rn = 1")
cte("wanted", "select * from (values ('lang=en'), ('quality=1')) t(item)")
cte("sims", "select class_id, case when class_id in (select item from wanted) then 1 / sqrt(2) else 0.0 end as sim from classes")
cte("weights", "select rep_id, sum(sim) as w from assigned join sims on order_id = class_id group by rep_id having sum(sim) > 0")
cte("chosen", "select tid from docs_cat where lang = 'en' and quality = '1'")
cte("scored", "select tid, round(sum(w * (2 * sup.n - p2 + 2) / 2), 6) as score from placed join weights on order_id = rep_id join chosen using (tid) cross join sup group by tid")
cte("scored_all", "select tid, round(sum(sim * (2 * sup.n - p2 + 2) / 2), 6) as score from placed join sims on order_id = class_id join chosen using (tid) cross join sup where sim > 0 group by tid")


def top(source: str, k: int, score: str = "score") -> str:
    return f"select rank, tid, {score} from (select row_number() over (order by {score} desc, tid) as rank, tid, {score} from {source}) where rank <= {k}"


for _variant in ("evidence_maxdeg", "evidence_rownorm", "maxdeg", "rownorm"):
    _rest = "null" if _variant.startswith("evidence") else "0.5"
    _scale = "1 / n" if _variant.endswith("maxdeg") else "case when total > 0 then 1 / total else 0 end"
    cte(f"pull_{_variant}", f"select a.class_id, a.sig_id as i, b.sig_id as j, coalesce(case when a.sig_id < b.sig_id then 1 - e.eff else e.eff end, {_rest}) * s.cnt as w from nodes a join nodes b on a.class_id = b.class_id and a.sig_id <> b.sig_id join sigs s on s.sig_id = b.sig_id left join edges e on e.class_id = a.class_id and e.src = least(a.sig_id, b.sig_id) and e.dst = greatest(a.sig_id, b.sig_id)")
    cte(f"rate_{_variant}", f"select class_id, i, total, {_scale} as scale from (select c.class_id, x.sig_id as i, c.n, coalesce(sum(w), 0) as total from nodes x join class_n c using (class_id) left join pull_{_variant} p on p.class_id = x.class_id and p.i = x.sig_id group by all)")
    cte(f"step_{_variant}", f"select p.class_id, p.i, p.j, w * scale as t from pull_{_variant} p join rate_{_variant} r on r.class_id = p.class_id and r.i = p.i where w is not null union all select class_id, i, i, 1 - total * scale from rate_{_variant}")
    cte(f"walk_{_variant}", f"select 0, class_id, sig_id, cnt / n from nodes join sigs using (sig_id) join class_n using (class_id) union all select any_value(m.step) + 1, t.class_id, t.j, any_value(0.15 * s.cnt / c.n) + 0.85 * sum(m.p * t.t) from walk_{_variant} m join step_{_variant} t on t.class_id = m.class_id and t.i = m.j join sigs s on s.sig_id = t.j join class_n c on c.class_id = t.class_id where m.step < 30 group by t.class_id, t.j")
