"""All registered workloads with their DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import workloads as w
from .streaming import streams

_NAMES = """
q1_pricing q1_classic q3_top_orders q3_sequential q4_priority q4_residual q4_sequential q9_profit_plan_chain q9_profit_plan_star
q9_profit_auto q9_profit_sequential layout_row layout_cell layout_keyed_columns docs_late_text docs_label_join
join_repartition join_replicate join_map_merge join_merge_seek join_salted join_semi_distinct join_anti join_left_outer join_full_outer
join_range join_asof join_interval star_join_stream star_join_late star_join_union star_filtered_dims chain3 chain4_stream
chain4_late chain5_subchains bushy4 bushy4_right_deep replicated_multiway block_get block_fetch block_seek block_seek_range
block_roundtrip block_packed_roundtrip block_index_counts rle_roundtrip bitvector_counts base_group_scan link_group_scan
range_group_scan delta_read delta_compacted sorted_group_by cost_equation_table choose_grid agg_rollup agg_cube
agg_grouping_sets agg_distinct agg_approx_distinct agg_two_phase agg_percentile win_rank win_running_sum win_lag win_ntile topk_per_group
sort_limit set_union set_intersect set_except fn_string fn_date fn_math fn_array fn_map fn_json stream_join
stream_static_join stream_delta_group stream_stateful stream_many_batches udf_scalar udaf_weighted udtf_blocks
late_join_auto pages_late_html embeddings_late join_cross join_theta join_lateral join_range_many chain4_late_third block_spans
block_source_scan link_all range_after_append split_read orc_group_scan sql_over_groups choose_fast_grid cost_blocks_table
agg_shares win_percent_rank win_cume_dist win_nth_value win_range q3_auto star_auto chain4_auto block_checked
reader_positions text_roundtrip
""".split()

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {n: getattr(w, n) for n in _NAMES}
for _how in ("early", "late_map", "late_reduce"):
    QUERIES[f"revenue_{_how}"] = w._materialized(_how, "order_lines", w._revenue_query)
for _how in ("early", "late_map", "late_reduce", "auto"):
    QUERIES[f"keycut_{_how}"] = w._materialized(_how, "lineitem", w._keycut_query)
for _how in ("given", "rows"):
    QUERIES |= {f"q{_n}_{_how}": w._unplanned(_q, _how) for _n, _q in ((3, w._q3_sql), (4, w._q4_sql), (9, w._q9_sql))}
QUERIES |= {
    "stream_tumbling": w._streamed(streams.tumbling),
    "stream_sliding": w._streamed(streams.sliding),
    "stream_session": w._streamed(streams.sessions),
    "stream_dedup": w._streamed(streams.deduplicated, "append"),
}

# ---- SQL ---------------------------------------------------------------------------------------

_REV = "l_extendedprice::decimal(12,2) * (1 - l_discount::decimal(4,2))"


def _d(x: str, p: int = 18, s: int = 4) -> str:
    return f"({x})::decimal({p},{s})::double"


def _q1(cutoff: str) -> str:
    return f"""
select l_returnflag as flag, l_linestatus as status, {_d('sum(l_quantity::decimal(12,2))')} as sum_qty,
  {_d('sum(l_extendedprice::decimal(12,2))')} as sum_base, {_d(f'sum({_REV})')} as sum_disc,
  {_d(f'sum({_REV} * (1 + l_tax::decimal(4,2)))', 24)} as sum_charge, count(*) as n
from lineitem where l_shipdate <= timestamp '{cutoff}' group by all"""


_Q3 = f"""
select o_orderkey as orderkey, o_orderdate as orderdate, {_d(f'sum({_REV})')} as revenue
from customer join orders on c_custkey = o_custkey join lineitem on l_orderkey = o_orderkey
where c_mktsegment = '{w.SEGMENT}' and o_orderdate < timestamp '{w.Q3_DATE}' and l_shipdate > timestamp '{w.Q3_DATE}'
group by o_orderkey, o_orderdate order by revenue desc, orderdate, orderkey limit 10"""


def _q4(condition: str) -> str:
    return f"""
select o_orderpriority as priority, count(*) as n from orders
where o_orderdate >= timestamp '{w.Q4_LOW}' and o_orderdate < timestamp '{w.Q4_HIGH}'
  and exists (select 1 from lineitem where l_orderkey = o_orderkey and {condition}) group by 1"""


_PS = """
with ps as (
  select ps_partkey, ps_suppkey, ((ps_partkey * 7 + ps_suppkey * 13) % 1000 + 1)::decimal(12,2) as ps_supplycost
  from (select distinct l_partkey as ps_partkey, l_suppkey as ps_suppkey from lineitem))"""
_Q9 = f"""{_PS}
select n_name as nation, year(o_orderdate)::bigint as year,
  {_d(f'sum({_REV} - ps_supplycost * l_quantity::decimal(12,2))', 24)} as profit
from lineitem join orders on l_orderkey = o_orderkey join ps on l_partkey = ps_partkey and l_suppkey = ps_suppkey
join part on ps_partkey = p_partkey join supplier on ps_suppkey = s_suppkey join nation on s_nationkey = n_nationkey
where p_name like '%{w.COLOUR}%' group by all"""
_SEGMENT = f"""
select c_nationkey::bigint as nationkey, count(*) as n, {_d('sum(o_totalprice::decimal(12,2))')} as total
from orders join customer on o_custkey = c_custkey where c_mktsegment = '{w.SEGMENT}' group by 1"""
_REVENUE = f"""
select o_custkey as cust_id, {_d(f'sum({_REV})')} as revenue from lineitem join orders on l_orderkey = o_orderkey
where o_orderdate < timestamp '1996-01-01' group by 1"""
_KEYCUT = f"""
select l_orderkey as orderkey, {_d('sum(l_extendedprice::decimal(12,2))')} as price, {_d('sum(l_discount::decimal(4,2))')} as discount,
  {_d('sum(l_quantity::decimal(12,2))')} as qty, {_d('sum(l_tax::decimal(4,2))')} as tax
from lineitem where l_orderkey < {w.KEY_CUT} group by 1"""
_STAR = """
from lineitem join orders on l_orderkey = o_orderkey join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey"""
_QTY = _d("sum(l_quantity::decimal(12,2))")
_STAR_ALL = f"select p_brand as brand, o_orderpriority as priority, s_nationkey::bigint as nationkey, count(*) as n, {_QTY} as qty {_STAR} group by 1, 2, 3"
_CHAIN = """
from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey
join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"""
_CHAIN4 = f"select n_name as nation, {_QTY} as qty, {_d('sum(c_acctbal::decimal(12,2))', 24, 2)} as bal {_CHAIN} group by 1"
_BUSHY = f"select n_name as nation, count(*) as n, {_d(f'sum({_REV})', 24)} as revenue {_CHAIN} group by 1"
_FLAGS = f"select l_returnflag as flag, count(*) as n, {_QTY} as qty from lineitem group by 1"
_VALUES = "select l_returnflag as value, count(*) as n from lineitem group by 1"
_SETS = f"""
with o as (select o_custkey as custkey from orders where o_totalprice > 200000),
c as (select c_custkey as custkey from customer where c_mktsegment = '{w.SEGMENT}')"""
_WIN = "over (partition by o_custkey order by o_orderdate, o_orderkey"
_ORDERS_AT = "(select row_number() over (order by o_orderkey) - 1 as pos, * from orders)"


def _win(value: str) -> str:
    return f"select o_custkey as custkey, o_orderkey as orderkey, {value} as value from orders"


def _sums(group: str) -> str:
    return f"select l_returnflag as flag, l_linestatus as status, grouping(l_returnflag, l_linestatus)::bigint as gid, {_QTY} as qty from lineitem group by {group}"


def _checksum(key: str, value: str, source: str) -> str:
    return f"select {key} % 10 as bucket, count(*) as n, {_d(f'sum({value}::decimal(12,2))')} as total from {source} group by 1"


def _grid(select: str, more: str = "") -> str:
    f = ", ".join(f"({x!r}::double)" for x in w.GRID_F)
    lengths = ", ".join(f"({x!r}::double)" for x in w.GRID_L)
    return f"""with g as (select f, width from (values {f}) a(f), (values {lengths}) b(width)),
r as (select {w.R.scan!r}::double as rs, {w.R.shuffle!r}::double as rh, {w.R.random!r}::double as rr, {w.GRID_ROWS!r}::double as n) {more}
{select}"""


_COST = _grid(
    """
select f, width, 'scan' as phase, round(n * rs * width, 3) as cost from g, r union all
select f, width, 'shuffle', round(f * n * rh * width, 3) from g, r union all
select f, width, 'random', round(f * n * rr * width, 3) from g, r union all
select f, width, 'delta_map', round(f * n * rr * width - n * rs * width, 3) from g, r union all
select f, width, 'delta_reduce', round(f * n * rr * width - n * rs * width + f * n * rh * 8 - f * n * rh * width, 3) from g, r"""
)
_CHOICE = _grid(
    """
select f, width, phase, case when below > 0 and f > rs * width / below then 'early' else 'late' end as choice
from (select *, rr * width + m * rh * (8 - width) as below from g, r, (values ('map', 0), ('reduce', 1)) p(phase, m))"""
)
_MONTHS = """
select b.band, count(*) as n from orders join (
  select i as band, timestamp '1995-01-01' + to_months(i::int) as low, timestamp '1995-01-01' + to_months(i::int + 1) as high from range(0, 84) t(i)) b
on o_orderdate >= low and o_orderdate < high group by 1"""
_ASOF = """
select e.event_id, s.sid as signup_id from events e left join (
  select e.event_id, arg_max(s.event_id, (s.ts, s.event_id)) as sid from events e
  join events s on s.user_id = e.user_id and s.event_type = 'signup' and s.ts <= e.ts group by 1) s on e.event_id = s.event_id"""
_CLICKS = """
select a.event_id as click_id, b.event_id as purchase_id from events a join events b on a.user_id = b.user_id
where a.event_type = 'click' and b.event_type = 'purchase' and b.ts > a.ts and b.ts <= a.ts + interval 1 hour"""
_SESSIONS = """
with marked as (select user_id, ts, case when ts > lag(ts) over (partition by user_id order by ts) + interval 12 hours then 1 else 0 end as fresh from events),
numbered as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as s from marked)
select min(ts) as window_start, user_id, count(*) as n from numbered group by user_id, s"""

ORACLE: dict[str, str] = {
    "q1_classic": _q1("1998-09-02"),
    **{n: _q1(w.Q1_CUTOFF) for n in ("q1_pricing", "layout_row", "layout_cell", "layout_keyed_columns")},
    **{n: _Q3 for n in ("q3_top_orders", "q3_sequential", "q3_given", "q3_rows", "q3_auto")},
    **{n: _q4("l_returnflag = 'R'") for n in ("q4_priority", "q4_sequential", "q4_given", "q4_rows")},
    **{n: _Q9 for n in ("q9_given", "q9_rows")},
    "q4_residual": _q4("l_shipdate > o_orderdate + interval 30 days"),
    **{f"q9_profit_{n}": _Q9 for n in ("plan_chain", "plan_star", "auto", "sequential")},
    **{f"revenue_{n}": _REVENUE for n in ("early", "late_map", "late_reduce")},
    **{f"keycut_{n}": _KEYCUT for n in ("early", "late_map", "late_reduce", "auto")},
    "docs_late_text": "select doc_id, length(text)::bigint as len, md5(text) as digest from documents where lang = 'en' and source = 'src3' and n_chars < 1500",
    "docs_label_join": "select source, count(*) as n, sum(n_chars)::bigint as chars from documents join labels using (doc_id) where quality = 1 and toxic = 0 group by 1",
    **{f"join_{n}": _SEGMENT for n in ("repartition", "replicate", "map_merge", "merge_seek")},
    **{n: _SEGMENT for n in ("split_read", "sql_over_groups")},
    "join_salted": f"""select p_brand as brand, count(*) as n, {_QTY} as qty
from (select case when l_linenumber % 2 = 0 then 0 else l_partkey end as k, l_quantity from lineitem) l join part on k = p_partkey group by 1""",
    "join_semi_distinct": "select o_orderkey as orderkey from orders where o_orderkey in (select l_orderkey from lineitem)",
    "join_anti": "select o_orderkey as orderkey from orders where o_orderkey not in (select l_orderkey from lineitem)",
    "join_left_outer": "select o_orderkey as orderkey, count(l_orderkey) as n from orders left join lineitem on l_orderkey = o_orderkey group by 1",
    "join_full_outer": """select coalesce(k, l_orderkey) as orderkey, coalesce(c, 0)::bigint as n from (select o_orderkey + 1000 as k from orders) o
full join (select l_orderkey, count(*) as c from lineitem group by 1) l on k = l_orderkey""",
    "join_range": _MONTHS,
    "join_asof": _ASOF,
    **{n: _CLICKS for n in ("join_interval", "stream_join")},
    **{n: _STAR_ALL for n in ("star_join_stream", "star_join_late", "star_join_union", "star_auto")},
    "star_filtered_dims": f"select p_brand as brand, count(*) as n, {_QTY} as qty {_STAR} where o_orderpriority = '1-URGENT' and p_size < 20 and s_acctbal > 0 group by 1",
    "chain3": f"select c_mktsegment as segment, {_QTY} as qty {_CHAIN} group by 1",
    **{f"chain4_{n}": _CHAIN4 for n in ("stream", "late", "late_third", "auto")},
    "chain5_subchains": f"select r_name as region, {_QTY} as qty {_CHAIN} group by 1",
    **{n: _BUSHY for n in ("bushy4", "bushy4_right_deep", "replicated_multiway")},
    "block_get": f"select pos, o_custkey as custkey, o_orderpriority as priority from {_ORDERS_AT} where pos = 777",
    "block_fetch": f"""select o.pos, o_custkey as custkey, o_orderpriority as priority
from (select i * 7919 % (select count(*) from orders) as pos from range(0, 10000) t(i) where i < (select count(*) // 10 from orders)) p join {_ORDERS_AT} o using (pos)""",
    "block_seek": "select o_orderkey as orderkey, o_orderdate as orderdate from orders where o_orderdate = timestamp '1997-05-05'",
    "block_seek_range": "select o_orderkey as orderkey, o_orderdate as orderdate from orders where o_orderdate between timestamp '1997-05-05' and timestamp '1997-06-05'",
    "block_roundtrip": "select * from orders",
    "block_packed_roundtrip": "select o_orderpriority as priority, count(*) as n from orders group by 1",
    "block_index_counts": """select unnest(['o_orderkey', 'o_custkey', 'o_orderstatus', 'o_totalprice', 'o_orderdate', 'o_orderpriority']) as column_name,
ceil(count(*) / 1024)::bigint as blocks, count(*)::bigint as n from orders""",
    **{n: _VALUES for n in ("rle_roundtrip", "bitvector_counts")},
    "base_group_scan": _checksum("l_orderkey", "l_quantity", "lineitem"),
    "link_group_scan": _checksum("o_custkey", "o_totalprice", "orders"),
    "range_group_scan": _checksum("o_orderkey", "o_totalprice", f"orders where o_orderdate >= timestamp '{w.Q4_LOW}' and o_orderdate < timestamp '{w.Q4_HIGH}'"),
    **{n: _FLAGS for n in ("delta_read", "delta_compacted")},
    "sorted_group_by": f"select o_custkey as custkey, count(*) as n, {_d('sum(o_totalprice::decimal(12,2))')} as total from orders group by 1",
    "cost_equation_table": _COST,
    "choose_grid": _CHOICE,
    "agg_rollup": _sums("rollup (l_returnflag, l_linestatus)"),
    "agg_cube": _sums("cube (l_returnflag, l_linestatus)"),
    "agg_grouping_sets": _sums("grouping sets ((l_returnflag), (l_linestatus))"),
    "agg_distinct": "select l_returnflag as flag, count(distinct l_suppkey) as value from lineitem group by 1",
    "agg_two_phase": "select l_returnflag as flag, count(distinct l_partkey) as parts, count(*) as n from lineitem group by 1",
    "agg_percentile": "select l_returnflag as flag, round(quantile_cont(l_quantity, 0.5), 4) as value from lineitem group by 1",
    "win_rank": _win(f"rank() {_WIN})"),
    "win_running_sum": _win(_d(f"sum(o_totalprice::decimal(12,2)) {_WIN} rows unbounded preceding)")),
    "win_lag": _win(f"lag(o_orderkey) {_WIN})"),
    "win_ntile": _win(f"ntile(4) {_WIN})"),
    "topk_per_group": """select custkey, orderkey, value from (select o_custkey as custkey, o_orderkey as orderkey,
row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as value from orders) where value <= 3""",
    "sort_limit": "select o_orderkey as orderkey from orders order by o_totalprice desc, o_orderkey limit 25",
    "set_union": f"{_SETS} select * from o union select * from c",
    "set_intersect": f"{_SETS} select * from o intersect select * from c",
    "set_except": f"{_SETS} select * from c except select * from o",
    "fn_string": """select p_partkey as partkey, upper(p_name) as upper_name, substring(p_name, 2, 3) as sub, length(p_type)::bigint as len,
concat_ws('-', p_brand, p_type) as joined, regexp_replace(p_brand, '[0-9]+', '#', 'g') as masked, split_part(p_name, ' ', 1) as first_word,
p_name like '%blue%' as is_blue, levenshtein(p_name, 'large box')::bigint as distance from part""",
    "fn_date": """select o_orderkey as orderkey, year(o_orderdate)::bigint as y, month(o_orderdate)::bigint as m, quarter(o_orderdate)::bigint as q,
date_trunc('month', o_orderdate)::date as month_start, date_diff('day', date '1995-01-01', o_orderdate::date)::bigint as days,
(o_orderdate::date + interval 1 month)::date as next_month from orders""",
    "fn_math": """select o_orderkey as orderkey, floor(o_totalprice)::bigint as low, ceil(o_totalprice)::bigint as high, (o_orderkey % 7)::bigint as rest,
(o_orderkey // 7)::bigint as whole, round(sqrt(o_totalprice), 4) as root, round(ln(o_totalprice + 1), 4) as ln,
greatest(o_orderkey, o_custkey) as larger, least(o_orderkey, o_custkey) as smaller from orders""",
    "fn_array": """select vec_id, len(v)::bigint as n, v[1] as first, list_max(v) as top, len(list_filter(embedding, lambda x: x > 0))::bigint as positive,
round(list_sum(v), 2) as total, list_sort(v)[-2] as second, len(embedding[3:7])::bigint as part
from (select vec_id, embedding, list_transform(embedding, lambda x: round(x::double, 4)) as v from embeddings)""",
    "fn_map": "select event_id, event_type as kind, 2::bigint as n, upper(event_type) as loud from events",
    "fn_json": "select event_id, (props->>'$.k')::bigint as k, props->>'$.k' as k_text from events",
    "stream_tumbling": f"select date_trunc('day', ts)::timestamp as window_start, event_type, count(*) as n, {_d('sum(value::decimal(18,4))', 28)} as total from events group by 1, 2",
    "stream_sliding": """select d::timestamp as window_start, event_type, count(*) as n from (
select unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) as d, event_type from events) group by 1, 2""",
    "stream_session": _SESSIONS,
    "stream_dedup": "select distinct user_id, event_type, date_trunc('day', ts)::timestamp as day from events",
    "stream_static_join": "select c_mktsegment as segment, count(*) as n from events join customer on user_id = c_custkey group by 1",
    "stream_delta_group": f"select user_id, count(*) as n, {_d('sum(value::decimal(18,4))')} as total from events group by 1",
    "stream_stateful": "select user_id, count(*) as n, max(value) as top from events group by 1",
    "udf_scalar": f"select l_returnflag as key, {_d('sum(round(l_extendedprice * (1 - l_discount), 4)::decimal(18,4))')} as value from lineitem group by 1",
    "udaf_weighted": "select l_returnflag as key, round(sum(l_discount * l_quantity) / sum(l_quantity), 4) as value from lineitem group by 1",
    "udtf_blocks": f"select pos as key, o_orderpriority as value from {_ORDERS_AT}",
    "block_source_scan": f"select pos, o_orderpriority as priority from {_ORDERS_AT}",
    "block_spans": f"select pos, o_orderkey as orderkey, o_custkey as custkey from {_ORDERS_AT}",
    "stream_many_batches": "select user_id, count(*) as n, max(value) as top from events group by 1",
    "late_join_auto": f"""select l_orderkey as orderkey, o_orderdate as orderdate, {_d(f'sum({_REV})')} as revenue, {_QTY} as qty,
{_d('sum(l_tax::decimal(4,2))')} as tax from lineitem join orders on l_orderkey = o_orderkey where o_orderkey < 3 group by 1, 2""",
    "pages_late_html": "select page_id, length(html)::bigint as len, md5(html) as digest from pages where page_id % 10 = 3",
    "embeddings_late": "select vec_id, len(embedding)::bigint as n, round(embedding[1]::double, 4) as first from embeddings where label = 4",
    "join_cross": "select n_name as nation, r_name as region from nation, region",
    "join_theta": """select c_nationkey::bigint as nationkey, count(*) as n from supplier join (
select c_nationkey, avg(c_acctbal::decimal(12,2)) as mean from customer group by 1) on s_acctbal::decimal(12,2) > mean group by 1""",
    "join_lateral": """select c_custkey as custkey, o_orderkey as orderkey from customer left join (
select o_custkey, o_orderkey from orders qualify row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) <= 2) on c_custkey = o_custkey""",
    "join_range_many": """
with b as (select i as band, timestamp '1995-01-01' + to_days(i::int) as low, 1 as days from range(0, 3000) t(i) union all
select 3000 + i, timestamp '1995-01-01' + to_days((i * 200)::int), 365 from range(0, 10) t(i))
select band, count(*) as n from orders join b on o_orderdate >= low and o_orderdate < low + to_days(days) group by 1""",
    "link_all": """
select 'orders' as table_name, 'o_custkey' as fk, count(*) as n, count(distinct o_custkey) as keys from orders union all
select 'lineitem', 'l_partkey', count(*), count(distinct l_partkey) from lineitem union all
select 'lineitem', 'l_suppkey', count(*), count(distinct l_suppkey) from lineitem""",
    "range_after_append": _checksum("o_orderkey", "o_totalprice", f"orders where o_orderdate >= timestamp '{w.Q4_LOW}' and o_orderdate < timestamp '{w.Q4_HIGH}'"),
    "block_checked": _checksum("o_custkey", "o_totalprice", "orders"),
    "reader_positions": f"select pos, o_orderkey as orderkey from {_ORDERS_AT}",
    "text_roundtrip": "select * from orders",
    "orc_group_scan": _checksum("o_custkey", "o_totalprice", "orders"),
    "choose_fast_grid": _grid("select f, case when f > rs / rr then 'early' else 'late' end as choice from (select distinct f from g), r"),
    "cost_blocks_table": _grid(
        """
select f, width, 'blocks' as phase, round(n / 1024 * (1 - pow(1 - f, 1024)) * 1024 * rs * width, 3) as cost from g, r union all
select f, width, 'build', round(2 * f * n * rs * width + f * n * rh * width, 3) from g, r union all
select f, width, 'output', round(f * n * rs * width, 3) from g, r"""
    ),
    "agg_shares": """select l_returnflag as flag, max(l_extendedprice::decimal(12,2))::double as price,
-max({'p': l_extendedprice::decimal(12,2), 'o': -l_orderkey}).o as orderkey, count(*) as n from lineitem group by 1""",
    "win_percent_rank": _win(f"round(percent_rank() {_WIN}), 6)"),
    "win_cume_dist": _win(f"round(cume_dist() {_WIN}), 6)"),
    "win_nth_value": _win(f"nth_value(o_orderkey, 2) {_WIN} rows between unbounded preceding and unbounded following)"),
    "win_range": _win("count(*) over (partition by o_custkey order by date_diff('day', date '1990-01-01', o_orderdate::date) range between 90 preceding and current row)"),
}
