"""Relational operators around the methods: one SQL text where both engines share it.

Spark reads the tables as views of a session of its own, so the caller's catalog stays as it was.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "conversations")

SHARED = {
    "op_scan_pruned": "select l_orderkey, l_quantity from lineitem where l_quantity > 45 and l_discount < 0.02",
    "op_filter_mixed": "select o_orderkey, o_totalprice from orders where o_totalprice between 1000 and 150000 and o_orderpriority in ('1-URGENT', '2-HIGH') and o_orderstatus is not null",
    "op_case_coalesce": "select c_custkey, case when c_acctbal < 0 then 'low' when c_acctbal < 5000 then 'mid' else 'high' end as band, coalesce(nullif(c_mktsegment, 'BUILDING'), 'other') as segment from customer",
    "op_exists": "select o_orderkey from orders o where exists (select 1 from lineitem l where l.l_orderkey = o.o_orderkey and l.l_quantity > 49)",
    "op_in_subquery": "select c_custkey from customer where c_custkey in (select o_custkey from orders where o_totalprice > 300000)",
    "op_scalar_subquery": "select o_orderkey from orders where o_totalprice > (select avg(o_totalprice) * 1.5 from orders)",
    "op_join_broadcast": "select l_orderkey, l_linenumber, p_brand, l_quantity from lineitem join part on l_partkey = p_partkey where p_size < 5",
    "op_join_left": "select d.doc_id, quality from documents d left join labels l on d.doc_id = l.doc_id",
    "op_join_full": "select coalesce(a.l_partkey, b.l_partkey) as part, a.n as returned, b.n as unreturned from (select l_partkey, count(*) as n from lineitem where l_returnflag = 'R' and l_quantity > 48 group by l_partkey) a full outer join (select l_partkey, count(*) as n from lineitem where l_returnflag = 'N' and l_quantity > 48 group by l_partkey) b on a.l_partkey = b.l_partkey",
    "op_join_semi": "select c_custkey from customer c left semi join orders o on c.c_custkey = o.o_custkey",
    "op_join_anti": "select c_custkey from customer c left anti join orders o on c.c_custkey = o.o_custkey",
    "op_join_cross": "select n_name, r_name from nation cross join region",
    "op_join_star": "select r_name, o_orderpriority, count(*) as n from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by r_name, o_orderpriority",
    "op_agg_basic": "select l_returnflag, l_linestatus, count(*) as n, min(l_quantity) as least, max(l_quantity) as most, round(sum(l_quantity), 2) as total from lineitem group by l_returnflag, l_linestatus",
    "op_agg_stats": "select l_returnflag, round(stddev_samp(l_quantity), 6) as sd, round(var_pop(l_discount), 8) as v, round(corr(l_quantity, l_extendedprice), 6) as r from lineitem group by l_returnflag",
    "op_agg_distinct": "select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as suppliers from lineitem group by l_returnflag",
    "op_agg_filter": "select o_orderpriority, count(*) filter (where o_totalprice > 100000) as large, count(*) as n from orders group by o_orderpriority",
    "op_agg_having": "select o_custkey, count(*) as n from orders group by o_custkey having count(*) > 15",
    "op_rollup": "select lang, source, count(*) as n from documents group by rollup (lang, source)",
    "op_cube": "select lang, source, count(*) as n from documents group by cube (lang, source)",
    "op_grouping_sets": "select lang, source, count(*) as n from documents group by grouping sets ((lang), (source), ())",
    "op_win_rank": "select o_orderkey, cast(row_number() over w as bigint) as rn, cast(rank() over w as bigint) as rk, cast(dense_rank() over w as bigint) as dr, cast(ntile(4) over w as bigint) as nt from orders window w as (partition by o_custkey order by o_totalprice desc, o_orderkey)",
    "op_win_lag_lead": "select event_id, lag(value) over w as before, lead(value) over w as after from events window w as (partition by user_id order by ts, event_id)",
    "op_win_running": "select event_id, cast(count(*) over (partition by user_id order by ts, event_id rows between unbounded preceding and current row) as bigint) as n from events",
    "op_win_rows": "select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 6) as mean from events",
    "op_win_share": "select l_orderkey, l_linenumber, round(l_quantity / sum(l_quantity) over (partition by l_orderkey), 6) as share from lineitem",
    "op_topk_global": "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 10",
    "op_topk_group": "select o_orderkey, rn from (select o_orderkey, cast(row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as bigint) as rn from orders) t where rn <= 3",
    "op_limit_offset": "select n_nationkey, n_name from nation order by n_nationkey limit 5 offset 10",
    "op_union_all": "select c_nationkey as k from customer union all select s_nationkey from supplier",
    "op_intersect": "select c_nationkey as k from customer intersect select s_nationkey from supplier",
    "op_except": "select text from documents where lang = 'en' except select text from documents where lang <> 'en'",
    "op_distinct": "select distinct text from documents",
    "op_str_basic": "select p_partkey, upper(trim(p_name)) as u, substring(p_name, 2, 4) as s, cast(length(p_name) as bigint) as n, replace(p_type, ' ', '_') as r from part",
    "op_str_hash": "select doc_id, md5(text) as m, sha2_placeholder from documents",
    "op_date_parts": "select o_orderkey, cast(year(o_orderdate) as bigint) as y, cast(month(o_orderdate) as bigint) as m, cast(day(o_orderdate) as bigint) as dd from orders",
    "op_math": "select l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) as a, round(pow(l_quantity, 2), 6) as b, round(sqrt(l_quantity), 6) as c, greatest(l_discount, l_tax) as g, cast(floor(l_extendedprice) as bigint) as f from lineitem",
    "op_cte": "with t as (select user_id, count(*) as n from events group by user_id) select n, count(*) as users from t group by n",
    "op_join_theta": "select t, count(*) as orders from orders join (select 50000 as t union all select 100000 union all select 200000) v on o_totalprice > t group by t",
    # one sorted pass over both kinds of events; at equal times a purchase does not see the view
    "op_join_asof": "select event_id, before from (select event_id, event_type, last_value(case when event_type = 'view' then event_id end) ignore nulls over (partition by user_id order by ts, case when event_type = 'view' then 1 else 0 end, event_id rows between unbounded preceding and current row) as before from events where event_type in ('view', 'purchase')) t where event_type = 'purchase' and before is not null",
    "op_join_interval": "select a.event_id as view_id, b.event_id as click_id from events a join events b on a.user_id = b.user_id and a.event_type = 'view' and b.event_type = 'click' and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour",
}
SHARED["op_str_hash"] = "select doc_id, md5(text) as m, cast(length(text) as bigint) as n from documents"
OTHER_DIALECT = {"op_join_asof": "select e.event_id, b.before from (select * from events where event_type = 'purchase') e asof join (select user_id, ts, max(event_id) as before from events where event_type = 'view' group by user_id, ts) b on e.user_id = b.user_id and e.ts > b.ts",
                 "op_join_semi": "select c_custkey from customer c semi join orders o on c.c_custkey = o.o_custkey", "op_join_anti": "select c_custkey from customer c anti join orders o on c.c_custkey = o.o_custkey"}


def run(name: str):
    def f(spark, sf_dir: str) -> DataFrame:
        own = spark.newSession()
        own.conf.set("spark.sql.session.timeZone", "UTC")
        for t in TABLES:
            if t in SHARED[name]:
                own.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)
        return own.sql(SHARED[name])

    return f


Q = {name: (run(name), OTHER_DIALECT.get(name, sql)) for name, sql in SHARED.items()}
