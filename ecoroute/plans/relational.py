"""Relational operators on the given tables: one query each, in SQL that Spark runs as it stands.

``QUERIES``: name -> (tables, Spark SQL); ``ORACLES`` has DuckDB's wording where it differs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

QUERIES: dict[str, tuple[str, str]] = {
    "rel_scan_pushdown": ("lineitem", "select l_orderkey, l_quantity from lineitem where l_quantity > 48 and l_shipdate < timestamp '1996-01-01'"),
    "rel_filter_forms": ("part", "select p_partkey, p_size from part where p_size between 10 and 20 and p_brand in ('Brand#1', 'Brand#11', 'Brand#2') or p_name like '%a%' and p_size < 5"),
    "rel_null_safe": ("nation region", "select n_nationkey, r_name from nation left join region on n_regionkey = r_regionkey and r_regionkey < 3 where r_name is not distinct from null or n_nationkey < 12"),
    "rel_broadcast_join": ("supplier nation", "select n_name, count(*) as n_suppliers from supplier join nation on s_nationkey = n_nationkey group by n_name"),
    "rel_merge_join": ("lineitem orders", "select /*+ merge(o) */ o_orderstatus, count(*) as n_rows, cast(sum(l_quantity) as double) as quantity from lineitem l join orders o on l_orderkey = o_orderkey group by o_orderstatus"),
    "rel_left_join": ("orders lineitem", "select o_orderkey from orders left join (select distinct l_orderkey from lineitem) l on o_orderkey = l_orderkey where l_orderkey is null"),
    "rel_full_join": ("customer supplier", "select coalesce(c.k, s.k) as nation, coalesce(c.n, 0) as n_customers, coalesce(s.n, 0) as n_suppliers from (select c_nationkey as k, count(*) as n from customer group by c_nationkey) c full join (select s_nationkey as k, count(*) as n from supplier group by s_nationkey) s on c.k = s.k"),
    "rel_semi_join": ("customer orders", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 300000)"),
    "rel_anti_join": ("customer orders", "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey)"),
    "rel_theta_join": ("nation", "select a.n_nationkey as a, b.n_nationkey as b from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey"),
    "rel_cross_join": ("region", "select a.r_regionkey as a, b.r_regionkey as b from region a cross join region b"),
    "rel_range_join": ("events", "select band, count(*) as n_events from events join (select 0 as band, 0.0 as lo, 10.0 as hi union all select 1, 10.0, 50.0 union all select 2, 50.0, 1e9) b on value >= lo and value < hi group by band"),
    "rel_asof_join": ("events", "select e.event_id, max(p.event_id) as last_click from events e join events p on e.user_id = p.user_id and p.event_type = 'click' and p.ts < e.ts where e.event_type = 'error' group by e.event_id"),
    "rel_lateral_join": ("nation", "select n_nationkey, s.step, (n_nationkey + s.step) % 25 as there from nation, lateral (select 1 as step union all select 2) s"),
    "rel_grouping_sets": ("orders", "select o_orderstatus, o_orderpriority, count(*) as n, grouping(o_orderstatus) as g1, grouping(o_orderpriority) as g2 from orders group by grouping sets ((o_orderstatus, o_orderpriority), (o_orderstatus), ())"),
    "rel_cube": ("orders", "select o_orderstatus, o_orderpriority, count(*) as n from orders group by cube (o_orderstatus, o_orderpriority)"),
    "rel_rollup": ("nation", "select n_regionkey, n_nationkey, count(*) as n from nation group by rollup (n_regionkey, n_nationkey)"),
    "rel_filtered_aggregate": ("lineitem", "select l_returnflag, count(*) filter (where l_quantity > 25) as n_large, cast(sum(l_quantity) filter (where l_discount > 0.05) as double) as q from lineitem group by l_returnflag"),
    "rel_distinct_count": ("lineitem", "select l_linestatus, count(distinct l_suppkey) as n_suppliers from lineitem group by l_linestatus"),
    "rel_quantiles": ("lineitem", "select l_returnflag, percentile(l_quantity, 0.5) as median from lineitem group by l_returnflag"),
    "rel_regression": ("lineitem", "select l_returnflag, round(regr_slope(l_extendedprice, l_quantity), 4) as slope, round(corr(l_extendedprice, l_quantity), 6) as r from lineitem group by l_returnflag"),
    "rel_min_max_by": ("orders", "select o_custkey, max_by(o_orderkey, struct(o_totalprice, o_orderkey)) as dearest from orders group by o_custkey"),
    "rel_listagg": ("nation", "select n_regionkey, listagg(n_name, ',') within group (order by n_name) as names from nation group by n_regionkey"),
    "rel_ranking": ("supplier", "select s_suppkey, row_number() over w as rn, rank() over w as rk, dense_rank() over w as dr, ntile(4) over w as nt from supplier window w as (partition by s_nationkey order by s_suppkey)"),
    "rel_distribution": ("supplier", "select s_suppkey, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from supplier window w as (partition by s_nationkey order by s_suppkey)"),
    "rel_analytic": ("orders", "select o_orderkey, lag(o_orderkey) over w as before, lead(o_orderkey) over w as after, first_value(o_orderkey) over w as first from orders window w as (partition by o_custkey order by o_orderkey)"),
    "rel_frames": ("orders", "select o_orderkey, count(*) over (partition by o_custkey order by o_orderkey rows between 2 preceding and current row) as n3, count(*) over (partition by o_custkey order by o_orderkey rows between unbounded preceding and 1 preceding) as n_before from orders"),
    "rel_range_frame": ("events", "select event_id, count(*) over (partition by user_id order by unix_seconds(cast(ts as timestamp)) range between 3600 preceding and current row) as n_hour from events"),
    "rel_top_k": ("orders", "select o_orderkey from orders order by o_totalprice desc, o_orderkey limit 10 offset 5"),
    "rel_top_k_each": ("orders", "select o_custkey, o_orderkey from (select *, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as r from orders) x where r <= 2"),
    "rel_union": ("customer supplier", "select c_nationkey as k from customer union select s_nationkey from supplier"),
    "rel_intersect": ("customer supplier", "select c_nationkey as k from customer intersect select s_nationkey from supplier"),
    "rel_except": ("orders lineitem", "select o_orderkey as k from orders except select l_orderkey from lineitem"),
    "rel_intersect_all": ("customer supplier", "select c_nationkey as k from customer intersect all select s_nationkey from supplier"),
    "rel_pivot": ("orders", "select * from (select o_orderstatus, o_orderpriority, 1 as one from orders) pivot (count(one) for o_orderstatus in ('F' as f, 'O' as o, 'P' as p))"),
    "rel_unpivot": ("nation", "select n_nationkey, what, value from (select n_nationkey, n_nationkey as a, n_regionkey as b from nation) unpivot (value for what in (a, b))"),
    "fn_math": ("part", "select p_partkey, round(sqrt(p_size), 6) as s, pmod(-p_size, 7) as m, greatest(p_size, 10) as g, round(try_divide(1.0D, p_size - 10), 6) as d from part"),
    "fn_string": ("part", "select p_partkey, lower(trim(p_name)) as n, substring(p_brand, 1, 5) as b, concat_ws('-', p_brand, p_type) as c, split(p_type, ' ')[0] as t from part"),
    "fn_date": ("orders", "select o_orderkey, month(o_orderdate) as m, date_format(date_trunc('month', o_orderdate), 'yyyy-MM-dd') as first_day from orders"),
    "fn_json": ("events", "select event_id, cast(get_json_object(props, '$.k') as int) as k from events"),
    "fn_variant": ("events", "select event_id, variant_get(parse_json(props), '$.k', 'int') as k from events"),
    "fn_conditional": ("customer", "select c_custkey, case when c_acctbal < 0 then 'debt' when c_acctbal < 1000 then 'low' else 'high' end as class, nullif(c_mktsegment, 'BUILDING') as other from customer"),
    "fn_array": ("nation", "select n_nationkey, cast(aggregate(transform(sequence(0, n_nationkey), x -> x * 2), 0, (a, x) -> a + x) as bigint) as s, size(array_distinct(transform(sequence(0, n_nationkey), x -> x % 3))) as d from nation"),
    "fn_map": ("orders", "select o_custkey, m['F'] as n_f, m['O'] as n_o, cardinality(m) as n_statuses, element_at(map_keys(m), 1) as first_status from (select o_custkey, map_from_entries(sort_array(collect_list(struct(o_orderstatus, n)))) as m from (select o_custkey, o_orderstatus, count(*) as n from orders group by o_custkey, o_orderstatus) x group by o_custkey) y"),
    "fn_regex": ("pages", "select page_id, size(regexp_extract_all(html, '<a ', 0)) as n_links from pages"),
    "fn_documents": ("documents", "select lang, count(*) as n, sum(length(text)) as chars from documents group by lang"),
}

ORACLES: dict[str, str] = {
    "rel_merge_join": QUERIES["rel_merge_join"][1].replace("/*+ merge(o) */ ", ""),
    "rel_quantiles": "select l_returnflag, quantile_cont(l_quantity, 0.5) as median from lineitem group by l_returnflag",
    "rel_min_max_by": "select o_custkey, (array_agg(o_orderkey order by o_totalprice desc, o_orderkey desc))[1] as dearest from orders group by o_custkey",
    "rel_listagg": "select n_regionkey, string_agg(n_name, ',' order by n_name) as names from nation group by n_regionkey",
    "rel_range_frame": "select event_id, count(*) over (partition by user_id order by cast(floor(epoch(ts)) as bigint) range between 3600 preceding and current row) as n_hour from events",
    "rel_pivot": "select o_orderpriority, count(*) filter (where o_orderstatus = 'F') as f, count(*) filter (where o_orderstatus = 'O') as o, count(*) filter (where o_orderstatus = 'P') as p from orders group by o_orderpriority",
    "rel_unpivot": "select n_nationkey, 'a' as what, n_nationkey as value from nation union all select n_nationkey, 'b', n_regionkey from nation",
    "fn_math": "select p_partkey, round(sqrt(p_size), 6) as s, ((-p_size % 7) + 7) % 7 as m, greatest(p_size, 10) as g, round(case when p_size = 10 then null else 1.0::double / (p_size - 10) end, 6) as d from part",
    "fn_string": "select p_partkey, lower(trim(p_name)) as n, substring(p_brand, 1, 5) as b, concat_ws('-', p_brand, p_type) as c, split_part(p_type, ' ', 1) as t from part",
    "fn_date": "select o_orderkey, cast(month(o_orderdate) as integer) as m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as first_day from orders",
    "fn_json": "select event_id, cast(json_extract_string(props, '$.k') as integer) as k from events",
    "fn_variant": "select event_id, cast(json_extract_string(props, '$.k') as integer) as k from events",
    "fn_array": "select n_nationkey, cast(n_nationkey * (n_nationkey + 1) as bigint) as s, cast(least(n_nationkey + 1, 3) as integer) as d from nation",
    "fn_map": "select o_custkey, max(n) filter (where o_orderstatus = 'F') as n_f, max(n) filter (where o_orderstatus = 'O') as n_o, cast(count(*) as integer) as n_statuses, min(o_orderstatus) as first_status from (select o_custkey, o_orderstatus, count(*) as n from orders group by o_custkey, o_orderstatus) x group by o_custkey",
    "fn_regex": "select page_id, cast(len(regexp_extract_all(html, '<a ')) as integer) as n_links from pages",
    "fn_documents": "select lang, count(*) as n, cast(sum(length(text)) as bigint) as chars from documents group by lang",
}


def run(name: str):
    tables, text = QUERIES[name]

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        frames = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in tables.split()}
        for t, df in frames.items():
            df.createOrReplaceTempView(t)
        return spark.sql(text)

    query.__name__ = name
    return query


def queries() -> dict:
    return {name: run(name) for name in QUERIES}


def oracles() -> dict[str, str]:
    return {name: ORACLES.get(name, text) for name, (_, text) in QUERIES.items()}
