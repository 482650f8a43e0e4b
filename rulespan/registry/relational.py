"""Relational operators around the learners. Both engines run the same SQL, unless a DataFrame form is given."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..sources.tables import TABLES, sql, table

QUERIES: dict = {}
ORACLES: dict = {}


def _run(query, spark, d):
    return sql(spark, d, query)


def _plain(query: str) -> str:
    for t in TABLES:
        query = query.replace(f"{{{t}}}", t)
    return query


def _both(name: str, query: str, fn=None) -> None:
    QUERIES[name] = fn or partial(_run, query)
    ORACLES[name] = _plain(query)


_SHARED = {
    "op_project_bands": "select l_orderkey, l_linenumber, l_partkey, l_suppkey, case when l_discount < 0.04 then 'd0' when l_discount < 0.08 then 'd1' else 'd2' end as disc from {lineitem}",
    "op_filter_predicates": "select o_orderkey from {orders} where o_totalprice between 1000 and 300000 and o_orderstatus in ('F', 'O') and o_orderpriority like '1%' and not o_orderkey = 7",
    "op_null_safe_match": "select count(*) as n from {orders} a join (select case when o_orderstatus = 'P' then null else o_orderstatus end as st, count(*) as c from {orders} group by 1) b on a.o_orderstatus is not distinct from b.st",
    "op_join_inner": "select o_orderpriority, count(*) as n, cast(sum(l_linenumber) as bigint) as s from {lineitem} join {orders} on l_orderkey = o_orderkey group by o_orderpriority",
    "op_join_left": "select c_custkey, count(o_orderkey) as n from {customer} left join {orders} on c_custkey = o_custkey group by c_custkey",
    "op_join_right": "select c_custkey, count(o_orderkey) as n from {orders} right join {customer} on c_custkey = o_custkey group by c_custkey",
    "op_join_full": "select count(*) as n, count(o_orderkey) as orders, count(c_custkey) as customers from {orders} full join {customer} on c_custkey = o_custkey",
    "op_join_semi": "select doc_id from {documents} d where exists (select 1 from {labels} l where l.doc_id = d.doc_id)",
    "op_join_anti": "select doc_id from {documents} d where not exists (select 1 from {labels} l where l.doc_id = d.doc_id)",
    "op_join_cross": "select r_name, l_returnflag from {region} cross join (select distinct l_returnflag from {lineitem})",
    "op_join_theta": "select b.band, count(*) as n from {lineitem} join (select 'q0' as band, 0 as lo, 17 as hi union all select 'q1', 17, 34 union all select 'q2', 34, 1000) b on l_quantity > b.lo and l_quantity <= b.hi group by b.band",
    "op_join_self": "select a.n_name as a, b.n_name as b from {nation} a join {nation} b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey",
    "op_agg_hash": "select l_returnflag, l_linestatus, count(*) as n, cast(sum(l_linenumber) as bigint) as s, round(avg(l_quantity), 6) as q from {lineitem} group by l_returnflag, l_linestatus",
    "op_agg_distinct": "select count(distinct o_custkey) as customers, count(distinct o_orderpriority) as priorities from {orders}",
    "op_agg_having": "select o_custkey, count(*) as n from {orders} group by o_custkey having count(*) >= 15",
    "op_agg_conditional": "select event_type, count(*) filter (where value < 20) as low, sum(case when value >= 60 then 1 else 0 end) as high from {events} group by event_type",
    "op_agg_cube": "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by cube (l_returnflag, l_linestatus)",
    "op_agg_rollup": "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by rollup (l_returnflag, l_linestatus)",
    "op_agg_grouping_sets": "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by grouping sets ((l_returnflag), (l_linestatus))",
    "op_grouping_id": "select l_returnflag, l_linestatus, cast(grouping_id(l_returnflag, l_linestatus) as bigint) as mask, count(*) as n from {lineitem} group by cube (l_returnflag, l_linestatus)",
    "op_agg_stddev_corr": "select round(stddev_samp(l_quantity), 6) as s, round(corr(l_quantity, l_discount), 6) as c from {lineitem}",
    "op_agg_max_by": "select o_custkey, max_by(o_orderkey, struct_pack) as last_order from (select o_custkey, o_orderkey, o_orderkey as struct_pack from {orders}) group by o_custkey",
    "op_win_rank": "select n_nationkey, rank() over (order by n_regionkey) as r, dense_rank() over (order by n_regionkey) as dr, row_number() over (order by n_regionkey, n_nationkey) as rn from {nation}",
    "op_win_ntile": "select o_orderkey, ntile(4) over (partition by o_orderstatus order by o_totalprice, o_orderkey) as band from {orders}",
    "op_win_percent_rank": "select n_nationkey, round(percent_rank() over (order by n_regionkey), 6) as p, round(cume_dist() over (order by n_regionkey), 6) as c from {nation}",
    "op_win_lag_lead": "select event_id, lag(event_type) over (partition by user_id order by ts, event_id) as before, lead(event_type) over (partition by user_id order by ts, event_id) as after from {events}",
    "op_win_first_last_nth": "select event_id, first_value(event_type) over w as f, last_value(event_type) over w as l, nth_value(event_type, 2) over w as s from {events} window w as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)",
    "op_win_rows_frame": "select event_id, count(*) over (partition by user_id order by ts, event_id rows between 4 preceding and current row) as n from {events}",
    "op_win_range_frame": "select n_nationkey, count(*) over (order by n_regionkey range between 1 preceding and current row) as n from {nation}",
    "op_win_cumulative": "select o_orderkey, count(*) over (partition by o_custkey order by o_orderdate, o_orderkey) as n from {orders}",
    "op_topk_per_group": "select * from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as place from {orders}) x where place <= 2",
    "op_topk": "select o_orderkey from {orders} order by o_totalprice desc, o_orderkey limit 20",
    "op_limit_offset": "select o_orderkey from {orders} order by o_orderkey limit 10 offset 5",
    "op_sort_nulls": "select k from (select case when n_nationkey % 5 = 0 then null else n_nationkey end as k from {nation}) x order by k nulls last limit 7",
    "op_union_all": "select l_returnflag as x from {lineitem} union all select o_orderstatus from {orders}",
    "op_union": "select l_linestatus as x from {lineitem} union select o_orderstatus from {orders}",
    "op_intersect": "select l_linestatus as x from {lineitem} intersect select o_orderstatus from {orders}",
    "op_intersect_all": "select n_regionkey as x from {nation} intersect all select r_regionkey from {region}",
    "op_except": "select o_orderstatus as x from {orders} except select l_linestatus from {lineitem}",
    "op_except_all": "select n_regionkey as x from {nation} except all select r_regionkey from {region}",
    "op_distinct": "select distinct l_returnflag, l_linestatus from {lineitem}",
    "op_str": "select n_nationkey, lower(n_name) as l, upper(n_name) as u, substring(n_name, 1, 3) as s, length(n_name) as n, replace(n_name, 'A', '_') as r, concat_ws('-', n_name, cast(n_regionkey as varchar(10))) as c, trim(n_name) as t from {nation}",
    "op_regex": "select page_id, regexp_replace(url, '^[a-z]+://', '') as bare from {pages}",
    "op_hash_draw": "select doc_id, substr(md5(concat('7:', cast(doc_id as varchar(20)))), 1, 8) as draw from {documents}",
    "op_date": "select o_orderkey, year(o_orderdate) as y, month(o_orderdate) as m, quarter(o_orderdate) as q from {orders}",
    "op_math": "select l_orderkey, l_linenumber, l_partkey, l_suppkey, round(sqrt(l_quantity), 6) as s, round(ln(l_quantity + 1), 6) as l, cast(floor(l_quantity / 10) as bigint) as f, abs(l_linenumber - 4) as a, greatest(l_linenumber, 3) as g from {lineitem}",
    "op_case": "select doc_id, case when quality = 1 and toxic = 0 then 'good' when toxic = 1 then 'toxic' else 'poor' end as kind from {labels}",
    "op_coalesce": "select d.doc_id, coalesce(l.quality, -1) as quality, nullif(coalesce(l.toxic, 0), 0) as toxic from {documents} d left join {labels} l on d.doc_id = l.doc_id",
    "op_scalar_subquery": "select n_nationkey from {nation} where n_regionkey = (select max(r_regionkey) from {region})",
    "op_exists": "select c_custkey from {customer} c where exists (select 1 from {orders} o where o.o_custkey = c.c_custkey and o.o_orderstatus = 'P')",
    "op_in_subquery": "select count(*) as n from {orders} where o_custkey in (select c_custkey from {customer} where c_mktsegment = 'BUILDING')",
    "op_cte": "with a as (select n_regionkey, count(*) as n from {nation} group by n_regionkey), b as (select max(n) as m from a) select n_regionkey from a, b where n = m",
    "op_recursive_cte": "with recursive r(o_orderpriority, i, f) as (select o_orderpriority, 1, count(o_custkey) from {orders} group by o_orderpriority union all select o_orderpriority, i + 1, f * 2 from r where i < 20) select o_orderpriority, i, f from r",
}
for _name, _query in _SHARED.items():
    _both(_name, _query)

for _hint in ("broadcast", "shuffle_hash", "merge"):
    _q = "select {h} r_name, count(*) as n from {supplier} join {nation} on s_nationkey = n_nationkey join {region} on n_regionkey = r_regionkey group by r_name"
    QUERIES[f"op_join_{_hint}"] = lambda s, d, h=_hint: table(s, d, "supplier").join(table(s, d, "nation").hint(h), F.expr("s_nationkey = n_nationkey")).join(table(s, d, "region").hint(h), F.expr("n_regionkey = r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n"))
    ORACLES[f"op_join_{_hint}"] = _plain(_q.replace("{h}", ""))


def _asof(spark, d):
    """Latest earlier event of the same user: one window, no join."""
    from pyspark.sql import Window

    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return table(spark, d, "events").select("event_id", F.last("event_id", True).over(before).alias("earlier"))


QUERIES["op_join_asof"] = _asof
ORACLES["op_join_asof"] = "select event_id, lag(event_id) over (partition by user_id order by ts, event_id) as earlier from events"


def _interval(spark, d):
    """Click followed by a purchase within an hour; hour buckets make it an equi-join."""
    e = table(spark, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    clicks = e.where("event_type = 'click'").withColumn("hour", F.explode(F.array((F.col("us") / 3_600_000_000).cast("bigint"), (F.col("us") / 3_600_000_000).cast("bigint") + 1)))
    buys = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("us").alias("at"), (F.col("us") / 3_600_000_000).cast("bigint").alias("hour"))
    return clicks.join(buys, ["user_id", "hour"]).where("at > us and at <= us + 3600000000").select(F.col("event_id").alias("click"), "purchase")


QUERIES["op_join_interval"] = _interval
ORACLES["op_join_interval"] = "select a.event_id as click, b.event_id as purchase from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts > a.ts and b.ts <= a.ts + interval 1 hour"

_FRAMES = {
    "op_agg_pivot": (lambda s, d: table(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0), 'select o_orderpriority, count(*) filter (where o_orderstatus = \'F\') as "F", count(*) filter (where o_orderstatus = \'O\') as "O", count(*) filter (where o_orderstatus = \'P\') as "P" from orders group by 1'),
    "op_agg_unpivot": (lambda s, d: table(s, d, "labels").unpivot("doc_id", ["quality", "toxic"], "name", "value"), "select doc_id, 'quality' as name, quality as value from labels union all select doc_id, 'toxic', toxic from labels"),
    "op_agg_collect": (lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"), F.size(F.collect_set("n_name")).cast("bigint").alias("n")), "select n_regionkey, string_agg(n_name, ',' order by n_name) as names, count(distinct n_name) as n from nation group by 1"),
    "op_agg_percentile": (lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.expr("percentile(l_quantity, 0.5)"), 6).alias("median")), "select l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) as median from lineitem group by 1"),
    "op_bucket": (lambda s, d: table(s, d, "lineitem").groupBy(F.expr("width_bucket(l_quantity, 0, 50, 5)").cast("bigint").alias("band")).agg(F.count("*").alias("n")), "select cast(least(floor(l_quantity / 10), 5) + 1 as bigint) as band, count(*) as n from lineitem group by 1"),
    "op_array": (lambda s, d: table(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.round(F.array_max("embedding").cast("double"), 6).alias("top"), F.array_contains(F.transform("embedding", lambda x: x > 0), True).alias("any_pos")), "select vec_id, cast(len(embedding) as integer) as n, round(cast(list_max(embedding) as double), 6) as top, list_contains(list_transform(embedding, lambda x: x > 0), true) as any_pos from embeddings"),
    "op_higher_order": (lambda s, d: table(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("pos"), F.exists("embedding", lambda x: x > 0.4).alias("big")), "select vec_id, len(list_filter(embedding, lambda x: x > 0)) as pos, len(list_filter(embedding, lambda x: x > 0.4)) > 0 as big from embeddings"),
    "op_explode": (lambda s, d: table(s, d, "nation").select("n_nationkey", F.explode(F.split("n_name", "A")).alias("part")), "select n_nationkey, unnest(string_split(n_name, 'A')) as part from nation"),
    "op_posexplode": (lambda s, d: table(s, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("i", "x")).where("i < 2").select("vec_id", F.col("i").cast("bigint").alias("i"), F.round(F.col("x").cast("double"), 6).alias("x")), "select vec_id, i, round(cast(embedding[i + 1] as double), 6) as x from embeddings, (select unnest([cast(0 as bigint), 1]) as i)"),
    "op_json": (lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k")), "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events"),
    "op_map": (lambda s, d: table(s, d, "orders").groupBy("o_orderstatus").agg(F.count("*").alias("n")).agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m")).select(F.element_at("m", "F").alias("f"), F.size("m").alias("size")), "select count(*) filter (where o_orderstatus = 'F') as f, cast(count(distinct o_orderstatus) as integer) as size from orders"),
    "op_struct": (lambda s, d: table(s, d, "nation").select(F.struct("n_nationkey", "n_name").alias("x")).select("x.n_nationkey", "x.n_name"), "select n_nationkey, n_name from nation"),
    "op_union_by_name": (lambda s, d: table(s, d, "nation").select("n_name", "n_regionkey").unionByName(table(s, d, "nation").select("n_regionkey", "n_name")), "select n_name, n_regionkey from nation union all select n_name, n_regionkey from nation"),
    "op_drop_duplicates": (lambda s, d: table(s, d, "lineitem").select("l_returnflag", "l_linestatus").dropDuplicates(), "select distinct l_returnflag, l_linestatus from lineitem"),
    "op_lateral": (lambda s, d: s.sql("select r_regionkey, x.n from {r}, lateral (select count(*) as n from {n} where n_regionkey = r_regionkey) x", r=table(s, d, "region"), n=table(s, d, "nation")), "select r_regionkey, (select count(*) from nation where n_regionkey = r_regionkey) as n from region"),
    "op_interval": (lambda s, d: table(s, d, "orders").select("o_orderkey", F.datediff(F.col("o_orderdate") + F.expr("interval 30 days"), F.col("o_orderdate")).cast("bigint").alias("days")), "select o_orderkey, date_diff('day', o_orderdate, o_orderdate + interval 30 day) as days from orders"),
    "op_agg_listagg": (lambda s, d: s.sql("select n_regionkey, listagg(n_name, ',') within group (order by n_name) as names from {n} group by n_regionkey", n=table(s, d, "nation")), "select n_regionkey, string_agg(n_name, ',' order by n_name) as names from nation group by 1"),
    "src_range": (lambda s, d: s.range(0, 1000).select((F.col("id") % 7).alias("k")).groupBy("k").agg(F.count("*").alias("n")), "select i % 7 as k, count(*) as n from range(1000) t(i) group by 1"),
}
for _name, (_fn, _q) in _FRAMES.items():
    QUERIES[_name], ORACLES[_name] = _fn, _q
