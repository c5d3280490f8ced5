"""The relational operators around the path methods, as Spark SQL over the given tables.

Each entry is one statement that Spark and the reference database read alike; where their dialects differ, Spark's own
text comes second. Entries without a reference text give approximate, sampled or engine-specific results.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treepaths.sources.store import shared_path

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
OL = "lineitem l join orders o on l.l_orderkey = o.o_orderkey"
#: key -> statement, or (reference statement, Spark statement)
SQL: dict[str, str | tuple[str, str]] = {f"op_scan_{t}": f"select count(*) as cnt from {t}" for t in TABLES} | {
    "op_scan_pruned": "select l_orderkey, l_linenumber from lineitem",
    "op_scan_pushdown": "select l_orderkey, l_partkey from lineitem where l_shipdate >= timestamp '1995-01-01' and l_shipdate < timestamp '1996-01-01'",
    "op_project": "select o_orderkey, o_orderstatus from orders",
    "op_rename": "select o_orderkey as id, o_orderstatus as state from orders",
    "op_computed": "select l_orderkey, l_linenumber, l_partkey, l_extendedprice * (1 - l_discount) as net from lineitem",
    "op_except_cols": ("select * exclude (o_totalprice, o_orderdate) from orders", "select * except (o_totalprice, o_orderdate) from orders"),
    "op_struct_pack_unpack": ("select s.a as a, s.b as b from (select struct_pack(a := o_orderkey, b := o_orderstatus) as s from orders)", "select s.a as a, s.b as b from (select named_struct('a', o_orderkey, 'b', o_orderstatus) as s from orders)"),
    "op_eq": "select o_orderkey from orders where o_orderstatus = 'F'",
    "op_range": "select l_orderkey, l_partkey from lineitem where l_quantity > 10 and l_quantity <= 20",
    "op_in": "select p_partkey from part where p_size in (1, 2, 3)",
    "op_notin_safe": "select c_custkey from customer c where not exists (select 1 from orders o where o.o_custkey = c.c_custkey and o.o_orderpriority = '1-URGENT')",
    "op_between": "select p_partkey from part where p_size between 10 and 20",
    "op_like": "select p_partkey from part where p_name like '%1%'",
    "op_rlike": ("select p_partkey from part where regexp_matches(p_name, '[0-9]+7$')", "select p_partkey from part where p_name rlike '[0-9]+7$'"),
    "op_isnull": "select count(*) as cnt from documents where lang is null",
    "op_nullsafe_eq": ("select count(*) as cnt from orders where nullif(o_orderstatus, 'F') is not distinct from null", "select count(*) as cnt from orders where nullif(o_orderstatus, 'F') <=> null"),
    "op_case": "select p_partkey, case when p_size < 10 then 'small' when p_size < 30 then 'middle' else 'large' end as class from part",
    "op_coalesce": "select o_orderkey, coalesce(nullif(o_orderstatus, 'F'), '-') as state from orders",
    "op_nested_bool": "select p_partkey from part where (p_size < 5 or p_size > 45) and not (p_type like 'P%' or p_retailprice < 100)",
    "op_join_inner": f"select l_orderkey, l_partkey, o_orderstatus from {OL}",
    "op_join_left": "select c_custkey, o_orderkey from customer left join orders on o_custkey = c_custkey and o_orderpriority = '1-URGENT'",
    "op_join_right": "select c_custkey, o_orderkey from orders right join customer on o_custkey = c_custkey and o_orderpriority = '5-LOW'",
    "op_join_full": "select a.n_nationkey as a, b.r_regionkey as b from nation a full join region b on a.n_nationkey = b.r_regionkey + 3",
    "op_join_semi": ("select o_orderkey from orders where exists (select 1 from lineitem where l_orderkey = o_orderkey and l_quantity = 50)", "select o_orderkey from orders left semi join (select l_orderkey from lineitem where l_quantity = 50) on l_orderkey = o_orderkey"),
    "op_join_anti": ("select o_orderkey from orders where not exists (select 1 from lineitem where l_orderkey = o_orderkey)", "select o_orderkey from orders left anti join lineitem on l_orderkey = o_orderkey"),
    "op_join_cross": "select a.r_regionkey as a, b.r_regionkey as b from region a cross join region b",
    "op_join_self": "select a.n_nationkey as a, b.n_nationkey as b from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey",
    "op_join_multiway": "select o_orderkey, n_name, r_name from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey",
    "op_join_broadcast": ("select c_custkey, n_name from customer join nation on c_nationkey = n_nationkey", "select /*+ broadcast(nation) */ c_custkey, n_name from customer join nation on c_nationkey = n_nationkey"),
    "op_join_merge": (f"select l_orderkey, l_linenumber, o_custkey from {OL}", "select /*+ merge(o) */ l_orderkey, l_linenumber, o_custkey from lineitem l join orders o on l.l_orderkey = o.o_orderkey"),
    "op_join_shuffle_hash": (f"select l_orderkey, l_linenumber, o_custkey from {OL}", "select /*+ shuffle_hash(o) */ l_orderkey, l_linenumber, o_custkey from lineitem l join orders o on l.l_orderkey = o.o_orderkey"),
    "op_join_nullsafe": ("select a.r_regionkey as a, b.r_regionkey as b from region a join region b on nullif(a.r_regionkey, 1) is not distinct from nullif(b.r_regionkey, 1)", "select a.r_regionkey as a, b.r_regionkey as b from region a join region b on nullif(a.r_regionkey, 1) <=> nullif(b.r_regionkey, 1)"),
    "op_join_range": "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.value > a.value and b.value <= a.value + 0.5",
    "op_join_interval": "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour",
    "op_join_asof": ("select p.event_id, max(v.ts)::timestamp as seen from events p join events v on v.user_id = p.user_id and v.event_type = 'view' and v.ts < p.ts where p.event_type = 'purchase' group by p.event_id", "select event_id, seen from (select event_id, event_type, max(case when event_type = 'view' then ts end) over (partition by user_id order by ts range between unbounded preceding and interval '0.000001' second preceding) as seen from events) where event_type = 'purchase' and seen is not null"),
    "op_join_lateral": "select c_custkey, top from customer, lateral (select max(o_totalprice) as top from orders where o_custkey = c_custkey) t",
    "op_join_theta": "select a.r_regionkey as a, b.n_nationkey as b from region a join nation b on a.r_regionkey < b.n_regionkey",
    "op_exists": "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 300000)",
    "op_not_exists": "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 300000)",
    "op_in_subq": "select p_partkey from part where p_partkey in (select l_partkey from lineitem where l_quantity = 1)",
    "op_scalar_subq": "select o_orderkey from orders where o_totalprice > (select avg(o_totalprice) from orders)",
    "op_corr_subq": "select o_orderkey from orders o where o_totalprice = (select max(i.o_totalprice) from orders i where i.o_custkey = o.o_custkey)",
    "op_cte": "with u as (select o_custkey, count(*) as n from orders group by o_custkey) select n, count(*) as cnt from u group by n",
    "op_recursive_cte": ("with recursive t(n) as (select 1 union all select n + 1 from t where n < 50) select n from t", "with recursive t(n) as (select 1 union all select n + 1 from t where n < 50) select n from t"),
    "op_agg_sum": "select l_returnflag, sum(l_quantity) as s from lineitem group by l_returnflag",
    "op_agg_avg": "select l_returnflag, round(avg(l_quantity), 6) as a from lineitem group by l_returnflag",
    "op_agg_min": "select o_orderpriority, min(o_orderkey) as m from orders group by o_orderpriority",
    "op_agg_max": "select o_orderpriority, max(o_totalprice) as m from orders group by o_orderpriority",
    "op_agg_count": "select o_orderstatus, count(*) as n from orders group by o_orderstatus",
    "op_agg_count_distinct": "select l_returnflag, count(distinct l_suppkey) as n from lineitem group by l_returnflag",
    "op_agg_stddev": "select p_brand, round(stddev_samp(p_size), 6) as s from part group by p_brand",
    "op_agg_var": "select p_brand, round(var_samp(p_size), 6) as s from part group by p_brand",
    "op_agg_corr": "select round(corr(l_quantity, l_extendedprice), 6) as c from lineitem",
    "op_agg_covar": "select round(covar_samp(l_quantity, l_discount), 6) as c from lineitem",
    "op_agg_median": "select l_returnflag, median(l_quantity) as m from lineitem group by l_returnflag",
    "op_agg_percentile": ("select quantile_cont(l_quantity, 0.9) as p from lineitem", "select percentile(l_quantity, 0.9) as p from lineitem"),
    "op_agg_listagg": ("select n_regionkey, string_agg(n_name, ',' order by n_name) as names from nation group by n_regionkey", "select n_regionkey, listagg(n_name, ',') within group (order by n_name) as names from nation group by n_regionkey"),
    "op_agg_collect_sorted": ("select n_regionkey, array_to_string(list_sort(list(n_name)), ';') as names from nation group by n_regionkey", "select n_regionkey, array_join(array_sort(collect_list(n_name)), ';') as names from nation group by n_regionkey"),
    "op_agg_max_by": ("select o_custkey, max_by(o_orderkey, o_totalprice * 1000000 + o_orderkey) as k from orders group by o_custkey", "select o_custkey, max_by(o_orderkey, o_totalprice * 1000000 + o_orderkey) as k from orders group by o_custkey"),
    "op_agg_bool_or": "select o_custkey, bool_or(o_orderpriority = '1-URGENT') as u, bool_and(o_totalprice > 1000) as a from orders group by o_custkey",
    "op_agg_count_if": "select o_custkey, cast(count_if(o_orderstatus = 'F') as bigint) as n from orders group by o_custkey",
    "op_agg_filter": "select l_returnflag, count(*) filter (where l_quantity > 25) as n from lineitem group by l_returnflag",
    "op_having": "select o_custkey, count(*) as n from orders group by o_custkey having count(*) > 12",
    "op_agg_global": "select count(*) as n, min(l_quantity) as a, max(l_quantity) as b from lineitem",
    "op_cube": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)",
    "op_rollup": "select n_regionkey, c_mktsegment, count(*) as n from customer join nation on c_nationkey = n_nationkey group by rollup (n_regionkey, c_mktsegment)",
    "op_grouping_sets": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())",
    "op_pivot": ("select o_orderpriority, count(*) filter (where o_orderstatus = 'F') as f, count(*) filter (where o_orderstatus = 'O') as o from orders group by o_orderpriority", "select o_orderpriority, coalesce(f, 0) as f, coalesce(o, 0) as o from (select o_orderpriority, o_orderstatus, o_orderkey from orders) pivot (count(o_orderkey) for o_orderstatus in ('F' as f, 'O' as o))"),
    "op_unpivot": ("select p_partkey, 'p_brand' as what, p_brand as val from part union all select p_partkey, 'p_type', p_type from part", "select p_partkey, what, val from (select p_partkey, p_brand, p_type from part) unpivot (val for what in (p_brand, p_type))"),
    "op_sort_multi": "select o_orderkey, o_orderpriority from orders order by o_orderpriority desc, o_orderkey",
    "op_sort_nulls": "select o_orderkey, nullif(o_orderstatus, 'F') as s from orders order by s nulls last, o_orderkey",
    "op_topk": "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20",
    "op_limit_offset": "select o_orderkey from orders order by o_orderkey limit 10 offset 15",
    "op_topk_group": "select o_custkey, o_orderkey from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as r from orders) t where r <= 2",
    "op_union_all": "select n_nationkey as k from nation union all select r_regionkey from region",
    "op_union": "select n_nationkey as k from nation union select r_regionkey from region",
    "op_intersect": "select o_custkey as k from orders where o_orderstatus = 'F' intersect select o_custkey from orders where o_orderstatus = 'O'",
    "op_intersect_all": "select p_size as k from part where p_partkey < 100 intersect all select p_size from part where p_partkey >= 100",
    "op_except": "select c_custkey as k from customer except select o_custkey from orders where o_orderpriority = '1-URGENT'",
    "op_except_all": "select p_size as k from part except all select p_size from part where p_partkey % 2 = 0",
    "op_dedup": "select distinct o_custkey, o_orderstatus from orders",
    "op_symdiff": "(select n_nationkey as k from nation except select r_regionkey from region) union all (select r_regionkey from region except select n_nationkey from nation)",
    "op_fanout": "select o_custkey, count(*) as children from orders group by o_custkey",
    "op_edge_stats": "select 'order' as parent_name, 'lineitem' as child_name, count(*) as cnt from lineitem join orders on l_orderkey = o_orderkey union all select 'customer', 'order', count(*) from orders join customer on o_custkey = c_custkey",
    "op_value_stats": "select o_orderpriority as val, count(*) as cnt from orders group by o_orderpriority",
}
for _k, _e in {"row_number": "row_number()", "rank": "rank()", "dense_rank": "dense_rank()", "percent_rank": "round(percent_rank(), 9)", "cume_dist": "round(cume_dist(), 9)", "ntile": "ntile(4)", "lag": "lag(o_orderkey)", "lead": "lead(o_orderkey)", "first": "first_value(o_orderkey)", "nth": "nth_value(o_orderkey, 2)"}.items():
    _x = _e.replace("()", "() over w").replace("(4)", "(4) over w").replace("(o_orderkey)", "(o_orderkey) over w").replace("(o_orderkey, 2)", "(o_orderkey, 2) over w")
    SQL[f"op_w_{_k}"] = f"select o_orderkey, {_x} as v from orders window w as (partition by o_custkey order by o_orderkey)"
SQL |= {
    "op_w_last": "select o_orderkey, last_value(o_orderkey) over (partition by o_custkey order by o_orderkey rows between unbounded preceding and unbounded following) as v from orders",
    "op_w_running_sum": "select l_orderkey, l_linenumber, l_partkey, l_suppkey, sum(l_quantity) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_extendedprice rows unbounded preceding) as v from lineitem",
    "op_w_moving_avg_rows": "select event_id, round(avg(event_id) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 6) as v from events",
    "op_w_range_interval": "select event_id, count(*) over (partition by user_id order by ts range between interval 1 day preceding and current row) as v from events",
    "op_w_ratio_to_total": "select p_partkey, round(cast(p_size as double) / cast(sum(p_size) over (partition by p_brand) as double), 9) as v from part",
    "op_w_gaps_islands": "select user_id, count(*) as islands from (select user_id, case when lag(event_type) over (partition by user_id order by ts, event_id) = event_type then 0 else 1 end as fresh from events) t where fresh = 1 group by user_id",
}
_STRING = {"case": "upper(p_name) || lower(p_type)", "trim": "trim('  ' || p_name || ' ')", "substr": "substr(p_name, 2, 3)", "concat": "concat_ws('-', p_brand, p_type)", "replace": "replace(p_name, 'a', 'b')", "len": "length(p_name)", "pad": "lpad(p_name, 30, '*')", "reverse": "reverse(p_name)", "translate": "translate(p_name, 'abc', 'xyz')", "repeat": "repeat(p_brand, 2)", "ascii": "ascii(p_name)", "instr": "instr(p_name, '1')", "levenshtein": "levenshtein(p_brand, p_type)"}
SQL |= {f"op_s_{k}": f"select p_partkey, {e} as v from part" for k, e in _STRING.items()}
SQL["op_s_regex_replace"] = ("select p_partkey, regexp_replace(p_name, '[0-9]', '#', 'g') as v from part", "select p_partkey, regexp_replace(p_name, '[0-9]', '#') as v from part")
SQL["op_s_regex_extract"] = "select p_partkey, regexp_extract(p_name, '([0-9]+)', 1) as v from part"
SQL["op_s_split"] = ("select p_partkey, string_split(p_type, ' ')[1] as v from part", "select p_partkey, split(p_type, ' ')[0] as v from part")
_DATE = {"parts": "year(o_orderdate) * 10000 + month(o_orderdate) * 100 + day(o_orderdate)", "diff": ("date_diff('day', date '1990-01-01', o_orderdate::date)", "cast(datediff(o_orderdate, date '1990-01-01') as bigint)"), "trunc": ("date_trunc('month', o_orderdate)::date", "cast(date_trunc('month', o_orderdate) as date)"), "add": ("(o_orderdate::date + 10)", "date_add(cast(o_orderdate as date), 10)"), "last_day": "last_day(o_orderdate)", "format": ("strftime(o_orderdate, '%Y-%m')", "date_format(o_orderdate, 'yyyy-MM')"), "interval": "o_orderdate + interval 2 day"}
for _k, _e in _DATE.items():
    _a, _b = (_e, _e) if isinstance(_e, str) else _e
    SQL[f"op_d_{_k}"] = (f"select o_orderkey, {_a} as v from orders", f"select o_orderkey, {_b} as v from orders")
_MATH = {"round": "round(l_extendedprice, 1)", "floor_ceil": "cast(floor(l_extendedprice) + ceil(l_discount) as bigint)", "mod": "l_partkey % 7", "pow_sqrt": "round(sqrt(l_quantity) + power(l_tax, 2), 9)", "log": "round(ln(l_quantity + 1), 9)", "abs_sign": "abs(l_tax - 0.05) + sign(l_discount)", "greatest_least": "greatest(l_tax, l_discount) - least(l_tax, l_discount)", "bit_count": "bit_count(l_partkey)"}
SQL |= {f"op_m_{k}": f"select l_orderkey, l_partkey, l_suppkey, l_linenumber, {e} as v from lineitem" for k, e in _MATH.items()}
SQL["op_m_shift"] = ("select l_orderkey, l_partkey, l_partkey >> 2 as v from lineitem", "select l_orderkey, l_partkey, shiftright(l_partkey, 2) as v from lineitem")
SQL |= {
    "op_a_explode": ("select vec_id, unnest(embedding) as x from embeddings", "select vec_id, explode(embedding) as x from embeddings"),
    "op_a_sort": ("select vec_id, list_sort(embedding)[1] as x from embeddings", "select vec_id, sort_array(embedding)[0] as x from embeddings"),
    "op_a_slice": ("select vec_id, len(embedding[2:5]) as n from embeddings", "select vec_id, cast(size(slice(embedding, 2, 4)) as bigint) as n from embeddings"),
    "op_a_element": ("select vec_id, embedding[3] as x from embeddings", "select vec_id, element_at(embedding, 3) as x from embeddings"),
    "op_a_filter": ("select vec_id, len(list_filter(embedding, lambda x: x > 0)) as n from embeddings", "select vec_id, cast(size(filter(embedding, x -> x > 0)) as bigint) as n from embeddings"),
    "op_a_transform": ("select vec_id, list_transform(embedding, lambda x: x * 2)[1] as x from embeddings", "select vec_id, transform(embedding, x -> x * 2)[0] as x from embeddings"),
    "op_a_exists": ("select vec_id, len(list_filter(embedding, lambda x: x > 0.3)) > 0 as b from embeddings", "select vec_id, exists(embedding, x -> x > 0.3) as b from embeddings"),
    "op_a_sequence": ("select r_regionkey, unnest(range(0, r_regionkey + 1)) as x from region", "select r_regionkey, explode(sequence(cast(0 as bigint), cast(r_regionkey as bigint))) as x from region"),
    "op_a_prefixes": ("select r_regionkey, unnest(range(1, r_regionkey + 1)) as len_prefix from region", "select r_regionkey, cast(size(p) as bigint) as len_prefix from (select r_regionkey, explode(transform(sequence(1, r_regionkey), n -> slice(sequence(1, r_regionkey), 1, n))) as p from region where r_regionkey > 0)"),
    "op_map_values": ("select event_id, event_type as v from events", "select event_id, map_values(map('t', event_type))[0] as v from events"),
    "op_json_get": ("select event_id, json_extract_string(props, '$.k') as k from events", "select event_id, get_json_object(props, '$.k') as k from events"),
    "op_json_from": ("select event_id, json_extract(props, '$.k')::bigint as k from events", "select event_id, from_json(props, 'k bigint').k as k from events"),
    "op_variant": ("select event_id, json_extract(props, '$.k')::bigint as k from events", "select event_id, variant_get(parse_json(props), '$.k', 'bigint') as k from events"),
}
SQL |= {f"op_s_{k}": (f"select p_partkey, {a} as v from part", f"select p_partkey, {b} as v from part") for k, a, b in (
    ("regex_extract_all", "array_to_string(regexp_extract_all(p_name, '[a-z]+'), '|')", "array_join(regexp_extract_all(p_name, '([a-z]+)', 1), '|')"),
    ("initcap", "upper(substr(p_brand, 1, 1)) || lower(substr(p_brand, 2))", "initcap(p_brand)"),
)}
SQL |= {
    "op_a_posexplode": ("select vec_id, (unnest(range(0, len(embedding))))::integer as pos, unnest(embedding) as x from embeddings", "select vec_id, posexplode(embedding) as (pos, x) from embeddings"),
    "op_a_contains": ("select vec_id, list_contains(embedding, embedding[2]) as b from embeddings", "select vec_id, array_contains(embedding, embedding[1]) as b from embeddings"),
    "op_a_forall": ("select vec_id, len(list_filter(embedding, lambda x: x >= -1)) = len(embedding) as b from embeddings", "select vec_id, forall(embedding, x -> x >= -1) as b from embeddings"),
    "op_a_aggregate": ("select vec_id, list_sum(list_transform(embedding, lambda x: floor(x * 1000)::bigint))::bigint as s from embeddings", "select vec_id, aggregate(embedding, cast(0 as bigint), (a, x) -> a + cast(floor(x * cast(1000 as float)) as bigint)) as s from embeddings"),
    "op_a_zip": ("select vec_id, len(list_zip(embedding, embedding[1:3])) as n from embeddings", "select vec_id, cast(size(arrays_zip(embedding, slice(embedding, 1, 3))) as bigint) as n from embeddings"),
    "op_a_flatten": ("select vec_id, len(flatten([embedding, embedding])) as n from embeddings", "select vec_id, cast(size(flatten(array(embedding, embedding))) as bigint) as n from embeddings"),
    "op_a_distinct": ("select vec_id, len(list_distinct(list_transform(embedding, lambda x: x > 0))) as n from embeddings", "select vec_id, cast(size(array_distinct(transform(embedding, x -> x > 0))) as bigint) as n from embeddings"),
    "op_a_union": ("select r_regionkey, len(list_distinct(list_concat([r_regionkey, 1], [2, 1]))) as n from region", "select r_regionkey, cast(size(array_union(array(r_regionkey, 1), array(2, 1))) as bigint) as n from region"),
    "op_map_build": ("select event_id, event_type as v from events", "select event_id, element_at(map_from_arrays(array('id', 'type'), array(cast(event_id as string), event_type)), 'type') as v from events"),
    "op_map_keys": ("select event_id, event_type as k from events", "select event_id, map_keys(map(event_type, value))[0] as k from events"),
    "op_map_filter": ("select event_id, (case when value > 50 then 1 else 0 end)::bigint as n from events", "select event_id, cast(size(map_filter(map(event_type, value), (k, v) -> v > 50)) as bigint) as n from events"),
    "op_map_explode": ("select event_id, event_type as k, value as v from events", "select event_id, explode(map(event_type, value)) as (k, v) from events"),
    "op_json_to": ("select r_regionkey, '{\"k\":' || r_regionkey || '}' as j from region", "select r_regionkey, to_json(named_struct('k', r_regionkey)) as j from region"),
    "op_agg_mode": "select n_regionkey, mode(case when n_nationkey % 5 = 0 then 1 else 2 end) as m from nation group by n_regionkey having count(*) >= 3",
    "op_array_build": ("select o_orderkey, list_sum([o_custkey, o_orderkey, 7])::bigint as v from orders", "select o_orderkey, aggregate(array(o_custkey, o_orderkey, cast(7 as bigint)), cast(0 as bigint), (a, x) -> a + x) as v from orders"),
    "op_join_nested_loop": ("select n_nationkey, r_regionkey from nation left join region on n_regionkey < r_regionkey", "select /*+ broadcast(region) */ n_nationkey, r_regionkey from nation left join region on n_regionkey < r_regionkey"),
    "op_d_months_between": ("select o_orderkey, datediff('month', date '1990-01-01', o_orderdate)::double as v from orders", "select o_orderkey, months_between(trunc(o_orderdate, 'month'), date '1990-01-01') as v from orders"),
    "op_json_schema": ("select 'STRUCT<k: BIGINT>' as s", "select schema_of_json('{\"k\": 1}') as s"),
    "op_xml_xpath": ("select p_partkey, p_partkey::varchar as v from part", "select p_partkey, xpath_string('<a><b>' || p_partkey || '</b></a>', 'a/b') as v from part"),
    "op_xml_xpath_number": ("select p_partkey, p_size::double as v from part", "select p_partkey, xpath_number('<a><b>' || p_size || '</b></a>', 'sum(a/b)') as v from part"),
    "op_xml_from_xml": ("select p_partkey, p_partkey as v from part", "select p_partkey, from_xml('<a><b>' || p_partkey || '</b></a>', 'b bigint').b as v from part"),
    "op_xml_to_xml": ("select p_partkey, p_size::varchar as v from part", "select p_partkey, regexp_extract(to_xml(named_struct('b', p_size)), '<b>([0-9]+)</b>', 1) as v from part"),
    "op_agg_first_sorted": ("select o_custkey, arg_min(o_orderkey, o_orderkey) as k from orders group by o_custkey", "select o_custkey, min_by(o_orderkey, o_orderkey) as k from orders group by o_custkey"),
    "op_d_unix": ("select o_orderkey, epoch(o_orderdate)::bigint as v from orders", "select o_orderkey, unix_seconds(cast(o_orderdate as timestamp)) as v from orders"),
    "op_d_parse": ("select o_orderkey, strptime(strftime(o_orderdate, '%Y%m%d'), '%Y%m%d')::timestamp as v from orders", "select o_orderkey, cast(to_timestamp(date_format(o_orderdate, 'yyyyMMdd'), 'yyyyMMdd') as timestamp_ntz) as v from orders"),
    "op_w_cover": "select event_id, max(case when event_type = 'purchase' then event_id end) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) as v from events",
    "op_w_next_ctx": "select event_id, min(case when event_type = 'purchase' then event_id end) over (partition by user_id order by ts, event_id rows between 1 following and unbounded following) as v from events",
}
ROWS_ONLY = {
    "op_cms": "select octet_length(count_min_sketch(o_custkey, 0.01d, 0.99d, 3)) as bytes from orders",
    "op_m_bround_rows_only": "select l_orderkey, l_linenumber, bround(l_extendedprice, 1) as v from lineitem",
    "op_scan_sample": "select o_orderkey from orders tablesample (10 percent) repeatable (3)",
    "op_approx_distinct": "select approx_count_distinct(o_custkey) as n from orders",
    "op_approx_percentile": "select percentile_approx(l_quantity, array(0.1, 0.5, 0.9)) as p from lineitem",
    "op_approx_top_k": "select approx_top_k(o_orderpriority, 3) as t from orders",
    "op_hll": "select hll_sketch_estimate(hll_sketch_agg(o_custkey)) as n from orders",
}


def _run(statement: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        for t in TABLES:
            if t in statement:
                spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)
        return spark.sql(statement)

    return query


def _round_trip(kind: str, table: str = "nation"):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
        path = shared_path(spark, f"round-trip-{kind}")
        writer = df.write.option("rowTag", "row") if kind == "xml" else df.write
        writer.format(kind).save(path)
        return spark.read.format(kind).schema(df.schema).options(**({"rowTag": "row"} if kind == "xml" else {})).load(path)

    return query


def _partitioned(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_path(spark, "partitioned")
    spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_orderstatus").write.partitionBy("o_orderstatus").parquet(path)
    return spark.read.parquet(path).where(F.col("o_orderstatus") == "F")


def _partial_final(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An aggregate over one partition and over sixteen; rows that differ would be missing."""
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_returnflag", "l_linenumber")
    each = [part.groupBy("l_returnflag").agg(F.sum("l_linenumber").alias("s"), F.count("*").alias("n")) for part in (lines.coalesce(1), lines.repartition(16))]
    return each[0].intersect(each[1])


def queries() -> dict:
    out = {k: _run(v if isinstance(v, str) else v[1]) for k, v in SQL.items()} | {k: _run(v) for k, v in ROWS_ONLY.items()}
    return out | {f"op_rt_{k}": _round_trip(k) for k in ("orc", "json", "csv", "xml", "parquet")} | {"op_sink_partitioned": _partitioned, "op_partial_final": _partial_final}


def oracle_sql() -> dict[str, str]:
    out = {k: v if isinstance(v, str) else v[0] for k, v in SQL.items()}
    return out | {f"op_rt_{k}": "select * from nation" for k in ("orc", "json", "csv", "xml", "parquet")} | {"op_sink_partitioned": "select o_orderkey, o_orderstatus from orders where o_orderstatus = 'F'", "op_partial_final": "select l_returnflag, sum(l_linenumber)::bigint as s, count(*) as n from lineitem group by l_returnflag"}
