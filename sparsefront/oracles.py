"""The same graphs and answers in plain SQL, for another engine to compute from the same files."""

from __future__ import annotations

from .sources.generate import EDGE_FACTOR, INITIATOR


def _both(pairs: str) -> str:
    return f"{pairs}, e as (select a as src, b as dst, cast(min(w) as bigint) as w from (select a, b, w from p union all select b, a, w from p) group by 1, 2)"


def kron(scale: int, seed: int = 42) -> str:
    a, b, c, _ = INITIATOR
    u = [f"(('0x' || substr(md5('{seed}:' || i || ':{k}'), 1, 8))::bigint / 4294967296.0::double)" for k in range(scale)]
    src = " + ".join(f"(case when u{k} >= {a + b!r}::double then {1 << k} else 0 end)" for k in range(scale))
    dst = " + ".join(f"(case when (u{k} >= {a!r}::double and u{k} < {a + b!r}::double) or u{k} >= {a + b + c!r}::double then {1 << k} else 0 end)" for k in range(scale))
    cols = ", ".join(f"{x} as u{k}" for k, x in enumerate(u))
    return _both(f"p as (select a, b, w from (select ({src})::bigint as a, ({dst})::bigint as b, 1 as w from (select {cols} from range({EDGE_FACTOR << scale}) t(i))) where a <> b)")


VIEWS = {
    "catalog": _both("p as (select l_partkey * 8 + 4 as a, l_suppkey * 8 + 5 as b, cast(l_quantity as bigint) as w from lineitem)"),
    "trade": _both("p as (select l_partkey * 8 + 4 as a, l_suppkey * 8 + 5 as b, 1 as w from lineitem union all select o_custkey * 8 + 2, l_partkey * 8 + 4, 1 from lineitem join orders on l_orderkey = o_orderkey)"),
    "hierarchy": """e as (select distinct src, dst, 1::bigint as w from (select n_regionkey::bigint * 8 as src, n_nationkey::bigint * 8 + 1 as dst from nation
        union all select c_nationkey::bigint * 8 + 1, c_custkey * 8 + 2 from customer union all select o_custkey * 8 + 2, o_orderkey * 8 + 3 from orders
        union all select l_orderkey * 8 + 3, l_partkey * 8 + 4 from lineitem))""",
    "timeline": _both("""p as (select event_id * 8 + 6 as a, nx * 8 + 6 as b, gap as w from (select event_id, lead(event_id) over u as nx, lead(epoch_us(ts) // 1000) over u - epoch_us(ts) // 1000 as gap
        from events window u as (partition by user_id order by epoch_us(ts) // 1000, event_id)) where nx is not null)"""),
    "weblink": """l as (select distinct 'page:' || page_id as x, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as y from pages),
        ids as (select n, row_number() over (order by n) - 1 as id from (select x as n from l union select y from l)),
        """ + _both("p as (select i.id as a, j.id as b, 1 as w from l join ids i on l.x = i.n join ids j on l.y = j.n)"),
    "hubs": """l as (select 'doc:' || doc_id as x, 'source:' || source as y from documents where source is not null and lang is not null
        union select 'source:' || source, 'lang:' || lang from documents where source is not null and lang is not null),
        ids as (select n, row_number() over (order by n) - 1 as id from (select x as n from l union select y from l)),
        """ + _both("p as (select i.id as a, j.id as b, 1 as w from l join ids i on l.x = i.n join ids j on l.y = j.n)"),
    "dialog": "e as (select distinct c.conv_id * 1024 + c.turn as src, d.conv_id * 1024 + d.turn as dst, 1::bigint as w from conversations c join conversations d on c.conv_id = d.conv_id and d.turn = c.turn + 1)",
    "mesh": """nv as (select vec_id, embedding::double[] as x from embeddings where embedding is not null),
        s as (select a.vec_id as i, b.vec_id as j, list_cosine_similarity(a.x, b.x) as c from nv a join nv b on a.vec_id <> b.vec_id),
        """ + _both("p as (select i as a, j as b, cast(round(1e6 * (1 - c)) as bigint) as w from (select *, row_number() over (partition by i order by c desc, j) as k from s) where k <= 6)"),
    "coactive": "u as (select distinct user_id, floor(epoch_ms(ts) / 600000) as slot from events), " + _both("p as (select distinct x.user_id as a, y.user_id as b, 1 as w from u x join u y on x.slot = y.slot and x.user_id < y.user_id)"),
    "lattice": "t as (select i from range(600) r(i)), " + _both("p as (select i::bigint as a, i::bigint + 1 as b, 1 as w from t where i % 30 < 29 union all select i, i + 30, 1 from t where i < 570)"),
    "kron10": kron(10),
}
VERTICES = "v as (select src as id from e union select dst from e)"
HUB = "(select src from e group by src order by count(*) desc, src limit 1)"
LEAST = "(select min(id) from v)"


def bfs(view: str, start: str = HUB, depth: int = 8, select: str | None = None) -> str:
    select = select or "select v.id as v, cast(coalesce(r.d, -1) as integer) as dist from v left join r on v.id = r.x"
    return f"""with recursive {VIEWS[view]}, {VERTICES},
        b(x, d) as (select x, 0 from (select unnest([{start}]) as x) union select e.dst, d + 1 from b join e on e.src = b.x where d < {depth}),
        r as (select x, min(d) as d from b group by x) {select}"""


def sssp(view: str, start: str, hops: int) -> str:
    return f"""with recursive {VIEWS[view]}, {VERTICES},
        s(x, c, h) as (select {start}, 0::bigint, 0 union all select e.dst, min(c + w)::bigint, h + 1 from s join e on e.src = s.x where h < {hops} group by e.dst, h),
        r as (select x, min(c) as c from s group by x) select v.id as v, r.c as cost from v left join r on v.id = r.x"""


def on(view: str, sql: str) -> str:
    return f"with {VIEWS[view]}, {VERTICES}, x as (select id as i, id % 7 + 1 as val from v where id % 97 < 5) {sql}"


#: Statements that both engines run as they are.
SHARED = {
    "op_scan_project_filter": "select p_partkey, p_brand from part where p_size between 5 and 10",
    "op_join_broadcast": "select /*+ BROADCAST(n) */ n_name, count(*) as customers from customer c join nation n on c.c_nationkey = n.n_nationkey group by n_name",
    "op_join_shuffle_hash": "select /*+ SHUFFLE_HASH(o) */ o_custkey, count(*) as lines from lineitem l join orders o on l.l_orderkey = o.o_orderkey group by o_custkey",
    "op_join_sort_merge": "select /*+ MERGE(o) */ o_custkey, count(*) as lines from lineitem l join orders o on l.l_orderkey = o.o_orderkey group by o_custkey",
    "op_join_semi": "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey)",
    "op_join_anti": "select o_orderkey from orders where not exists (select 1 from lineitem where l_orderkey = o_orderkey and l_quantity > 40)",
    "op_join_left": "select c_custkey, coalesce(k, 0) as orders from customer left join (select o_custkey, count(*) as k from orders group by o_custkey) o on o_custkey = c_custkey",
    "op_join_full": "select coalesce(a.n, b.n) as nation, a.k as customers, b.k as suppliers from (select c_nationkey as n, count(*) as k from customer group by 1) a full outer join (select s_nationkey as n, count(*) as k from supplier group by 1) b on a.n = b.n",
    "op_join_nested_loop": "select a.s_suppkey as x, b.s_suppkey as y from supplier a join supplier b on a.s_nationkey = b.s_nationkey and a.s_acctbal < b.s_acctbal",
    "op_join_interval": "select a.event_id as x, b.event_id as y from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval '1' hour",
    "op_agg_hash": "select l_suppkey, count(*) as lines, cast(sum(cast(l_quantity as bigint)) as bigint) as quantity from lineitem group by l_suppkey",
    "op_agg_distinct": "select l_suppkey, count(distinct l_partkey) as parts from lineitem group by l_suppkey",
    "op_grouping_sets": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag, l_linestatus), (l_returnflag), ())",
    "op_cube": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)",
    "op_rollup": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by rollup (l_returnflag, l_linestatus)",
    "op_bool_or": "select l_suppkey, bool_or(l_quantity >= 50) as has_large from lineitem group by l_suppkey",
    "op_max_by": "select o_custkey, max(o_orderdate) as last from orders group by o_custkey",
    "op_regr_slope": "select round(regr_slope(l_extendedprice, l_quantity), 3) as slope from lineitem",
    "op_window_rank": "select c_custkey, cast(rank() over (partition by c_nationkey order by c_mktsegment) as bigint) as r from customer",
    "op_window_lag": "select event_id, lag(event_id) over (partition by user_id order by ts, event_id) as before from events",
    "op_window_running_sum": "select event_id, cast(sum(1) over (partition by user_id order by ts, event_id rows between unbounded preceding and current row) as bigint) as k from events",
    "op_window_ntile": "select s_suppkey, cast(ntile(4) over (partition by s_nationkey order by s_suppkey) as bigint) as q from supplier",
    "op_sort_limit": "select s_suppkey, s_nationkey from supplier order by s_nationkey desc, s_suppkey limit 10",
    "op_union": "select l_partkey as k from lineitem where l_quantity = 1 union select l_partkey from lineitem where l_quantity = 2",
    "op_intersect": "select l_partkey as k from lineitem where l_quantity = 1 intersect select l_partkey from lineitem where l_quantity = 2",
    "op_except": "select l_partkey as k from lineitem where l_quantity = 1 except select l_partkey from lineitem where l_quantity = 2",
    "op_except_all": "select l_partkey as k from lineitem where l_quantity = 1 except all select l_partkey from lineitem where l_quantity = 2",
    "op_math_bits": "select p_partkey, p_partkey & 63 as low, p_partkey % 7 as m, greatest(p_size, 10) as g from part",
}
