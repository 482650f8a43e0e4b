"""Classification tasks on the given tables: key, categorical features and a label.

Each task is one SQL query that both Spark and DuckDB run; {rlike} is the engine's regular
expression test and {table} a table.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from .tables import TABLES, sql


@dataclass(frozen=True)
class Task:
    name: str
    features: tuple[str, ...]
    query: str
    positive: str

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return sql(spark, sf_dir, self.query.replace("{rlike}", "rlike").replace("{elem}", "element_at(embedding, "))

    def twin(self) -> str:
        out = self.query.replace("{rlike}", "regexp_matches").replace("{elem}", "list_extract(embedding, ")
        for t in TABLES:
            out = out.replace(f"{{{t}}}", t)
        return out


def _flag(test: str) -> str:
    return f"case when {test} then 'y' else 'n' end"


_CHAT = """select concat(cast(conv_id as varchar(20)), ':', cast(turn as varchar(20))) as key,
case when turn = 0 then 'first' when turn % 2 = 1 then 'odd' else 'even' end as turn_pos,
case when length(text) < 100 then 's' when length(text) < 400 then 'm' else 'l' end as len_band,
case when turn <= 2 then 'early' else 'late' end as phase, {cls} as cls from {conversations}"""
_LINE = """select concat(cast(l_orderkey as varchar(20)), ':', cast(l_linenumber as varchar(20)), ':', cast(l_partkey as varchar(20)), ':', cast(l_suppkey as varchar(20))) as key,
case when l_extendedprice < 30000 then 'p0' when l_extendedprice < 60000 then 'p1' else 'p2' end as price,
case when l_discount < 0.04 then 'd0' when l_discount < 0.08 then 'd1' else 'd2' end as disc,
case when l_quantity <= 17 then 'q0' when l_quantity <= 34 then 'q1' else 'q2' end as qty,
l_returnflag, l_linestatus,
case when l_tax < 0.03 then 't0' when l_tax < 0.06 then 't1' else 't2' end as tax, o_orderpriority {more},
case when l_extendedprice * (1 - l_discount) >= 50000 then 'high' else 'low' end as cls
from {lineitem} l join {orders} o on l.l_orderkey = o.o_orderkey {joins}"""
_LINE_FEATURES = ("price", "disc", "qty", "l_returnflag", "l_linestatus", "tax", "o_orderpriority")
_WIDE = " join {customer} c on o.o_custkey = c.c_custkey join {nation} n on c.c_nationkey = n.n_nationkey join {region} r on n.n_regionkey = r.r_regionkey join {part} p on l.l_partkey = p.p_partkey"
_DOC = """select cast(d.doc_id as varchar(20)) as key, d.lang, case when d.n_chars < 500 then 's' when d.n_chars < 3000 then 'm' else 'l' end as size,
{has_at} as has_at, {has_license} as has_license, cast(x.{other} as varchar(20)) as {other}, cast(x.{label} as varchar(20)) as cls
from {documents} d join {labels} x on d.doc_id = x.doc_id"""


def _doc(label: str, other: str) -> str:
    out = _DOC.replace("{label}", label).replace("{other}", other)
    return out.replace("{has_at}", _flag("d.text like '%@%'")).replace("{has_license}", _flag("lower(d.text) like '%license%'"))


def _match(pattern: str) -> str:
    return _flag("{rlike}(text, '" + pattern + "')")


TASKS = {
    t.name: t
    for t in (
        Task("chat_user", ("turn_pos", "len_band", "phase"), _CHAT.replace("{cls}", "case when role = 'user' then 'user' else 'other' end"), "user"),
        Task("chat_role", ("turn_pos", "len_band", "phase"), _CHAT.replace("{cls}", "role"), "user"),
        Task("line_value", _LINE_FEATURES, _LINE.replace("{more}", "").replace("{joins}", ""), "high"),
        Task("line_value_wide", (*_LINE_FEATURES, "c_mktsegment", "r_name", "p_type", "p_brand"), _LINE.replace("{more}", ", c_mktsegment, r_name, p_type, p_brand").replace("{joins}", _WIDE), "high"),
        Task("doc_lang", ("german", "french", "spanish", "th"), f"select cast(doc_id as varchar(20)) as key, {_match('[äöüß]')} as german, {_match('[éèêàç]')} as french, {_match('[ñíóá]')} as spanish, {_match('(^| )th')} as th, lang as cls from {{documents}}", "en"),
        Task("doc_quality", ("lang", "size", "has_at", "has_license", "toxic"), _doc("quality", "toxic"), "1"),
        Task("doc_toxic", ("lang", "size", "has_at", "has_license", "quality"), _doc("toxic", "quality"), "1"),
        Task("event_kind", ("hour_band", "weekday", "value_band"), "select cast(event_id as varchar(20)) as key, case when hour(ts) < 8 then 'h0' when hour(ts) < 16 then 'h1' else 'h2' end as hour_band, concat('w', cast(datediff({day}) % 7 as varchar(20))) as weekday, case when value < 20 then 'v0' when value < 60 then 'v1' else 'v2' end as value_band, event_type as cls from {events}", "click"),
        Task("vector_label", tuple(f"s{i}" for i in range(1, 8)), "select cast(vec_id as varchar(20)) as key, " + ", ".join(f"case when {{elem}}{i}) >= 0 then 'pos' else 'neg' end as s{i}" for i in range(1, 8)) + ", cast(label as varchar(20)) as cls from {embeddings}", "0"),
    )
}
_events = TASKS["event_kind"]
# Monday 2024-01-01 is day 0; the engines order datediff's arguments differently.
TASKS["event_kind"] = Task(_events.name, _events.features, _events.query.replace("{day}", "cast(ts as date), date '2024-01-01'"), _events.positive)
_EVENT_TWIN = _events.query.replace("{day}", "'day', date '2024-01-01', cast(ts as date)").replace("{events}", "events")


def twin(name: str) -> str:
    return _EVENT_TWIN if name == "event_kind" else TASKS[name].twin()
