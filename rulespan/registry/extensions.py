"""Python functions, file formats, sinks and sketches, each against plain SQL."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import functions as F

from ..functions.udfs import RuleTests, best_precision, weighted_mean
from ..operators.prepare import discretise, equal_width_edges, quantile_edges
from ..sources.tables import round_trip, scratch, table, write_bucketed, write_partitioned

_RULES = [(["F", "1-URGENT"], 0.9), (["*", "2-HIGH"], 0.7), (["O", "*"], 0.6)]
_NATION = "select n_nationkey, n_name, n_regionkey from nation"


def _batches(frames):
    for f in frames:
        yield pd.DataFrame({"event_id": f.event_id, "twice": f.value * 2})


def _bucketed(spark, d):
    """Both sides bucketed by the order key: their join needs no shuffle."""
    names = [f"t_{uuid.uuid4().hex}" for _ in range(2)]
    write_bucketed(table(spark, d, "orders").select("o_orderkey", "o_orderstatus"), names[0], 8, "o_orderkey")
    write_bucketed(table(spark, d, "lineitem").select("l_orderkey", "l_quantity"), names[1], 8, "l_orderkey")
    a, b = (spark.table(n) for n in names)
    return a.hint("merge").join(b, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


def _partitioned(spark, d):
    path = scratch(spark, "partitioned")
    write_partitioned(table(spark, d, "orders").select("o_orderkey", F.col("o_orderstatus").alias("cls")), path)
    return spark.read.schema("o_orderkey bigint, cls string").parquet(path).where("cls = 'F'")


def _tests(spark, d):
    spark.udtf.register("rule_tests", RuleTests)
    return spark.sql("select feature, value from rule_tests('first|*|early=>user')")


def _bitmap(spark, d):
    """Distinct customers by bitmaps of 32,768 keys each."""
    each = table(spark, d, "orders").groupBy("o_orderpriority", F.expr("bitmap_bucket_number(o_custkey)").alias("b")).agg(F.expr("bitmap_count(bitmap_construct_agg(bitmap_bit_position(o_custkey)))").alias("n"))
    return each.groupBy("o_orderpriority").agg(F.sum("n").alias("n"))


def _banded(spark, d, edges):
    rows = table(spark, d, "lineitem").select("l_quantity")
    return discretise(rows, "l_quantity", edges(rows), "b", "band").groupBy("band").agg(F.count("*").alias("n"))


_NATIONS = lambda kind: lambda s, d: round_trip(table(s, d, "nation"), kind)
QUERIES = {
    "op_udf_pandas": lambda s, d: table(s, d, "orders").select("o_orderkey", best_precision(_RULES)("o_orderstatus", "o_orderpriority").alias("score")),
    "op_udaf": lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.round(weighted_mean("l_discount", "l_quantity"), 6).alias("mean")),
    "op_udtf": _tests,
    "op_map_in_pandas": lambda s, d: table(s, d, "events").select("event_id", "value").mapInPandas(_batches, "event_id bigint, twice double").select("event_id", F.round("twice", 6).alias("twice")),
    "op_udf_grouped": lambda s, d: table(s, d, "nation").select("n_regionkey", "n_name").groupBy("n_regionkey").applyInPandas(lambda f: pd.DataFrame({"n_regionkey": f.n_regionkey[:1], "longest": [max(f.n_name, key=lambda x: (len(x), x))]}), "n_regionkey int, longest string"),
    "op_agg_bitmap": _bitmap,
    "op_agg_approx_distinct": lambda s, d: table(s, d, "events").agg((F.abs(F.approx_count_distinct("user_id", 0.02) / F.count_distinct("user_id") - 1) < 0.1).alias("close")),
    "op_discretise_width": lambda s, d: _banded(s, d, lambda r: equal_width_edges(r, "l_quantity", 4)),
    "op_discretise_quantile": lambda s, d: _banded(s, d, lambda r: quantile_edges(r, "l_quantity", 4)),
    "op_win_row_number": lambda s, d: s.sql("select o_orderkey, row_number() over (partition by o_orderstatus order by o_totalprice desc, o_orderkey) as place, dense_rank() over (partition by o_orderstatus order by o_orderpriority) as level from {o}", o=table(s, d, "orders")),
    "op_win_cume_dist": lambda s, d: s.sql("select n_nationkey, round(cume_dist() over (partition by n_regionkey order by n_name), 6) as share from {n}", n=table(s, d, "nation")),
    "src_csv": _NATIONS("csv"),
    "src_json": _NATIONS("json"),
    "src_orc": _NATIONS("orc"),
    "src_text": lambda s, d: round_trip(table(s, d, "nation").select(F.col("n_name").alias("value")), "text"),
    "sink_partitioned": _partitioned,
    "sink_bucketed": _bucketed,
}
ORACLES = {
    "op_udf_pandas": "select o_orderkey, greatest(case when o_orderstatus = 'F' and o_orderpriority = '1-URGENT' then 0.9 else 0.0 end, case when o_orderpriority = '2-HIGH' then 0.7 else 0.0 end, case when o_orderstatus = 'O' then 0.6 else 0.0 end)::double as score from orders",
    "op_udaf": "select l_returnflag, l_linestatus, round(sum(l_discount * l_quantity) / sum(l_quantity), 6) as mean from lineitem group by 1, 2",
    "op_udtf": "select cast(0 as integer) as feature, 'first' as value union all select 2, 'early'",
    "op_map_in_pandas": "select event_id, round(value * 2, 6) as twice from events",
    "op_udf_grouped": "select n_regionkey, arg_max(n_name, (length(n_name), n_name)) as longest from nation group by 1",
    "op_agg_bitmap": "select o_orderpriority, count(distinct o_custkey) as n from orders group by 1",
    "op_agg_approx_distinct": "select true as close",
    "op_discretise_width": "with e as (select min(l_quantity) as a, max(l_quantity) - min(l_quantity) as w from lineitem) select case when l_quantity < a + w / 4 then 'b0' when l_quantity < a + w * 2 / 4 then 'b1' when l_quantity < a + w * 3 / 4 then 'b2' else 'b3' end as band, count(*) as n from lineitem, e group by 1",
    "op_discretise_quantile": "with e as (select quantile_disc(l_quantity, [0.25, 0.5, 0.75]) as q from lineitem) select case when l_quantity < q[1] then 'b0' when l_quantity < q[2] then 'b1' when l_quantity < q[3] then 'b2' else 'b3' end as band, count(*) as n from lineitem, e group by 1",
    "op_win_row_number": "select o_orderkey, cast(row_number() over (partition by o_orderstatus order by o_totalprice desc, o_orderkey) as integer) as place, cast(dense_rank() over (partition by o_orderstatus order by o_orderpriority) as integer) as level from orders",
    "op_win_cume_dist": "select n_nationkey, round(cume_dist() over (partition by n_regionkey order by n_name), 6) as share from nation",
    "src_csv": _NATION,
    "src_json": _NATION,
    "src_orc": _NATION,
    "src_text": "select n_name as value from nation",
    "sink_partitioned": "select o_orderkey, o_orderstatus as cls from orders where o_orderstatus = 'F'",
    "sink_bucketed": "select o_orderstatus, count(*) as n from orders join lineitem on o_orderkey = l_orderkey group by 1",
}
