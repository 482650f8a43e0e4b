"""Preparation, mining, candidates, objective, learners, scoring, measures, tuning, baselines."""

from __future__ import annotations

from functools import partial
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.draws import draw_twin
from ..operators import candidates, metrics, mining, trees
from ..operators.patterns import compact, merge_patterns
from ..operators.prepare import item_dictionary, itemise, sample_fraction, split
from ..plans import baselines, cost, experiments, tuning
from ..plans.blocks import block_double_greedy
from ..plans.learners import DecisionSetModel, bounded_from, domain_of, learn, model_of
from ..plans.optimise import Domain, Limits, RowEvaluator, State, double_greedy, greedy_forward, local_search
from ..plans.recursive import double_greedy_sql
from ..sources.tasks import TASKS, twin

SMALL = ("chat_user", "chat_role", "doc_lang", "doc_quality", "doc_toxic", "event_kind", "vector_label")
QUERIES: dict = {}
ORACLES: dict = {}


def _add(name: str, fn, oracle: str | None = None) -> None:
    QUERIES[name] = fn
    if oracle:
        ORACLES[name] = oracle


# ---- SQL twins ---------------------------------------------------------------


def _base(name: str, most: int | None = None) -> str:
    """CTEs t (rows), pat, cc (class counts), cm (class map), gm (global map); itemsets of at most `most` items."""
    fs = TASKS[name].features
    cols, star = ", ".join(fs), ", ".join(f"coalesce({f}, '*') as {f}" for f in fs)
    clean = ", ".join(f"coalesce({f}, '∅') as {f}" for f in fs)
    sets = ["(cls, " + ", ".join(c) + ")" for n in range(1, (most or len(fs)) + 1) for c in combinations(fs, n)]
    length = " + ".join(f"(case when {f} = '*' then 0 else 1 end)" for f in fs)
    return f"""with recursive t as ({twin(name)}), t2 as (select {clean}, coalesce(cls, '∅') as cls from t),
pat as (select {cols}, cls, count(*) as n from t2 group by {cols}, cls),
cc as (select cls, cast(sum(n) as bigint) as n_c from pat group by cls),
cm0 as (select cls, {star}, cast(sum(n) as bigint) as n from pat group by grouping sets ({", ".join(sets)})),
cm as (select *, cast({length} as integer) as len from cm0),
gm as (select {cols}, len, cast(sum(n) as bigint) as n from cm group by {cols}, len)"""


def _domain_twin(name: str, pct: int, kind: str = "classwise") -> str:
    """Adds CTE dom with rule statistics."""
    fs = TASKS[name].features
    cols = ", ".join(fs)
    pairs = f"select {', '.join('cm.' + f for f in fs)}, cm.len, cm.cls from cm join cc using (cls) where cm.n * 100 >= cc.n_c * {pct}"
    if kind == "cross":
        pairs = f"select {', '.join('gm.' + f for f in fs)}, gm.len, cc.cls from gm, cc where gm.n * 100 >= (select sum(n_c) from cc) * {pct}"
    on = " and ".join(f"p.{f} = x.{f}" for f in fs)
    return f""", pairs as ({pairs}), dom as (select {', '.join('p.' + f for f in fs)}, p.len, p.cls, g.n as support, coalesce(c.n, 0) as correct, g.n - coalesce(c.n, 0) as incorrect,
round(coalesce(c.n, 0) / g.n, 6) as precision, concat_ws('|', {', '.join('p.' + f for f in fs)}) || '=>' || p.cls as rule_key
from pairs p join gm g on {on.replace('x.', 'g.')} left join cm c on {on.replace('x.', 'c.')} and p.cls = c.cls)"""


def _fixed_twin(name: str, pct: int = 20) -> str:
    """Adds CTE fix: the two rules of each class with the highest precision."""
    return _domain_twin(name, pct) + ", fix as (select * from (select *, row_number() over (partition by cls order by precision desc, support desc, rule_key) as place from dom) where place <= 2)"


def _match_twin(name: str, rule: str, row: str) -> str:
    return " and ".join(f"({rule}.{f} = '*' or {rule}.{f} = {row}.{f})" for f in TASKS[name].features)


# ---- frames ------------------------------------------------------------------


def _rows(name, spark, d):
    return TASKS[name].frame(spark, d)


def _patterns(name, spark, d) -> DataFrame:
    return compact(_rows(name, spark, d), TASKS[name].features)


def _fixed_rules(name, spark, d, pct=20) -> DataFrame:
    dom = candidates.domain_classwise(_patterns(name, spark, d), TASKS[name].features, pct)
    place = F.row_number().over(Window.partitionBy("cls").orderBy(F.desc("precision"), F.desc("support"), "rule_key"))
    return dom.withColumn("place", place).where("place <= 2").drop("place")


def _fixed_model(name, spark, d):
    """(model, domain, rule numbers) of the fixed set."""
    task, patterns = TASKS[name], _patterns(name, spark, d)
    dom = Domain.collect(_fixed_rules(name, spark, d), patterns, task.features)
    return model_of(dom, range(dom.k)), dom, list(range(dom.k))


def _long(spark: SparkSession, rows, names="name string, value double") -> DataFrame:
    return spark.createDataFrame([(a, round(float(b), 6)) for a, b in rows], names)


# ---- preparation and mining --------------------------------------------------

for _name in (*SMALL, "line_value", "line_value_wide"):
    _t = TASKS[_name]
    _add(f"q_task_{_name}", lambda s, d, n=_name: _rows(n, s, d), twin(_name))
    if _name == "line_value_wide":
        continue
    _cols = ", ".join(_t.features)
    _add(f"q_compact_{_name}", lambda s, d, n=_name: _patterns(n, s, d), _base(_name) + f" select {_cols}, cls, n from pat")
    _add(f"q_mine_cube_{_name}", lambda s, d, n=_name: mining.mine_cube(_patterns(n, s, d), TASKS[n].features, 20), _base(_name) + f" select {_cols}, n, len from gm where n >= 20")
    for _pct in (10, 20):
        _add(f"q_mine_per_class_{_name}_{_pct}", lambda s, d, n=_name, p=_pct: candidates.mine_per_class(_patterns(n, s, d), TASKS[n].features, p), _base(_name) + f" select cls, {', '.join('cm.' + f for f in _t.features)}, cm.n, cm.len from cm join cc using (cls) where cm.n * 100 >= cc.n_c * {_pct}")
    _add(f"q_global_map_{_name}", lambda s, d, n=_name: candidates.global_support_map(_patterns(n, s, d), TASKS[n].features, 10), _base(_name) + f" select {_cols}, n, len from gm where n * 200 >= (select min(n_c) from cc) * 10")
    for _kind in ("classwise", "cross"):
        _f = candidates.domain_classwise if _kind == "classwise" else candidates.domain_cross
        _add(f"q_domain_{_kind}_{_name}", lambda s, d, n=_name, f=_f: f(_patterns(n, s, d), TASKS[n].features, 10), _base(_name) + _domain_twin(_name, 10, _kind) + " select * from dom")

for _name in ("chat_user", "doc_lang", "doc_quality"):
    _t, _cols = TASKS[_name], ", ".join(TASKS[_name].features)
    _mined = _base(_name) + f" select {_cols}, n, len from gm where n >= 20"
    _add(f"q_mine_levelwise_{_name}", lambda s, d, n=_name: mining.mine_levelwise(_patterns(n, s, d), TASKS[n].features, 20), _mined)
    _add(f"q_mine_growth_{_name}", lambda s, d, n=_name: mining.mine_growth(_rows(n, s, d), TASKS[n].features, 20), _mined)
    _add(f"q_mine_vertical_{_name}", lambda s, d, n=_name: mining.mine_vertical(_patterns(n, s, d), TASKS[n].features, 20), _mined)
    _inside = " and ".join(f"(a.{f} = '*' or a.{f} = b.{f})" for f in _t.features)
    _add(f"q_closed_{_name}", lambda s, d, n=_name: mining.mine_closed(mining.mine_cube(_patterns(n, s, d), TASKS[n].features, 20), TASKS[n].features), _base(_name) + f" select {_cols}, n, len from gm a where n >= 20 and not exists (select 1 from gm b where b.n >= 20 and b.n = a.n and b.len > a.len and {_inside})")
    _add(f"q_items_{_name}", lambda s, d, n=_name: item_dictionary(_rows(n, s, d), TASKS[n].features), f"with t as ({twin(_name)}) " + " union all ".join(f"select '{f}' as feature, {f} as value, count(*) as n from t group by {f}" for f in _t.features))
    _u = draw_twin(7, "key")
    _add(f"q_split_{_name}", lambda s, d, n=_name: split(_rows(n, s, d)).select("key", "split"), f"with t as ({twin(_name)}) select key, case when {_u} < 0.6 then 'train' when {_u} < 0.8 then 'valid' else 'test' end as split from t")
    _add(f"q_mine_len2_{_name}", lambda s, d, n=_name: mining.mine_cube(_patterns(n, s, d), TASKS[n].features, 20, 2), _mined + " and len <= 2")
    _add(f"q_prefix_rollup_{_name}", lambda s, d, n=_name: trees.prefix_rollup(_patterns(n, s, d), TASKS[n].features), _base(_name) + f" select cls, {_cols}, cast(sum(n) as bigint) as n from pat group by rollup (cls, {_cols}) having cls is not null and {_t.features[0]} is not null")

for _part, _f in (("100", 0.01), ("10", 0.1)):
    _add(f"q_sample_{_part}", lambda s, d, f=_f: compact(sample_fraction(_rows("line_value", s, d), f), TASKS["line_value"].features), f"with t as ({twin('line_value')}) select {', '.join(TASKS['line_value'].features)}, cls, count(*) as n from t where {draw_twin(7, 'key')} < {_f} group by all")

_add("q_merge_patterns", lambda s, d: merge_patterns(_patterns("chat_user", s, d), _patterns("chat_user", s, d)), _base("chat_user") + " select turn_pos, len_band, phase, cls, 2 * n as n from pat")


def _domain_sizes(spark, d):
    rows = []
    for name in ("chat_user", "doc_lang", "doc_quality"):
        p, fs = _patterns(name, spark, d), TASKS[name].features
        for pct in (10, 20):
            rows += [(f"{name}:{pct}:classwise", candidates.domain_classwise(p, fs, pct).count()), (f"{name}:{pct}:cross", candidates.domain_cross(p, fs, pct).count())]
    return _long(spark, rows)


def _sizes_twin() -> str:
    parts = []
    for name in ("chat_user", "doc_lang", "doc_quality"):
        for pct in (10, 20):
            for kind in ("classwise", "cross"):
                parts.append(f"select '{name}:{pct}:{kind}' as name, (select cast(count(*) as double) from ({_base(name)}{_domain_twin(name, pct, kind)} select * from dom)) as value")
    return " union all ".join(parts)


_add("q_domain_sizes", _domain_sizes, _sizes_twin())

for _name in ("chat_user", "doc_lang"):
    _two = f", a as (select rule_key from ({_base(_name)}{_domain_twin(_name, 20)} select rule_key from dom)), b as (select rule_key from ({_base(_name)}{_domain_twin(_name, 20, 'cross')} select rule_key from dom))"
    _keys = lambda s, d, n, f: f(_patterns(n, s, d), TASKS[n].features, 20).select("rule_key")
    _add(f"q_domain_common_{_name}", lambda s, d, n=_name: _keys(s, d, n, candidates.domain_classwise).intersect(_keys(s, d, n, candidates.domain_cross)), "with" + _two[1:] + " select rule_key from a intersect select rule_key from b")
    _add(f"q_domain_diff_{_name}", lambda s, d, n=_name: _keys(s, d, n, candidates.domain_cross).exceptAll(_keys(s, d, n, candidates.domain_classwise)), "with" + _two[1:] + " select rule_key from b except select rule_key from a")
    _add(
        f"q_support_lookup_{_name}",
        lambda s, d, n=_name: candidates.support_lookup(candidates.domain_classwise(_patterns(n, s, d), TASKS[n].features, 20), candidates.global_support_map(_patterns(n, s, d), TASKS[n].features, 20), TASKS[n].features),
        _base(_name) + _domain_twin(_name, 20) + f" select rule_key, g.n as found from dom left join (select * from gm where n * 200 >= (select min(n_c) from cc) * 20) g using ({', '.join(TASKS[_name].features)})",
    )

# miners of tens of attributes give the domain of the cube
for _name, _miner in (("chat_user", "levelwise"), ("chat_user", "growth"), ("doc_quality", "levelwise"), ("doc_quality", "growth"), ("line_value", "levelwise")):
    for _kind in ("classwise", "cross"):
        _f = candidates.domain_classwise if _kind == "classwise" else candidates.domain_cross
        _add(f"q_domain_{_kind}_{_miner}_{_name}", lambda s, d, n=_name, f=_f, m=_miner: f(_patterns(n, s, d), TASKS[n].features, 20, miner=m), _base(_name) + _domain_twin(_name, 20, _kind) + " select * from dom")
_add("q_domain_classwise_levelwise_line_value_wide", lambda s, d: candidates.domain_classwise(_patterns("line_value_wide", s, d), TASKS["line_value_wide"].features, 25, 3, "levelwise"), _base("line_value_wide", 3) + _domain_twin("line_value_wide", 25) + " select * from dom")

# ---- rules, objective --------------------------------------------------------


def _pairs(name, spark, d):
    model, dom, _ = _fixed_model(name, spark, d)
    rows = [(dom.keys[a], dom.keys[b], int(dom.n[dom.cover[a] & dom.cover[b]].sum())) for a in range(dom.k) for b in range(dom.k) if dom.keys[a] < dom.keys[b]]
    return spark.createDataFrame(rows, "rule_a string, rule_b string, overlap bigint")


def _pairs_frame(name, spark, d):
    """Exact overlaps of the fixed rules by one broadcast join of patterns and rules per side."""
    fs, rules, pats = TASKS[name].features, _fixed_rules(name, spark, d), _patterns(name, spark, d)
    dense = pats.groupBy(*fs).agg(F.sum("n").alias("n"))
    hit = dense
    match = lambda r: " and ".join(f"({r}.{f} = '*' or {r}.{f} = p.{f})" for f in fs)
    two = rules.alias("a").join(rules.alias("b"), F.expr("a.rule_key < b.rule_key")).select(*(F.col(f"a.{f}").alias(f"a_{f}") for f in fs), *(F.col(f"b.{f}").alias(f"b_{f}") for f in fs), F.col("a.rule_key").alias("rule_a"), F.col("b.rule_key").alias("rule_b"))
    cond = " and ".join(f"(a_{f} = '*' or a_{f} = p.{f}) and (b_{f} = '*' or b_{f} = p.{f})" for f in fs)
    return F.broadcast(two).join(hit.alias("p"), F.expr(cond), "left").groupBy("rule_a", "rule_b").agg(F.coalesce(F.sum("p.n"), F.lit(0)).alias("overlap"))


for _name in ("chat_user", "doc_lang"):
    _m = lambda r, n=_name: _match_twin(n, r, "p")
    _cols = ", ".join(TASKS[_name].features)
    _dense = f", dense as (select {_cols}, cast(sum(n) as bigint) as n from pat group by {_cols})"
    _pair_sql = _base(_name) + _fixed_twin(_name) + _dense + f", pr as (select a.rule_key as rule_a, b.rule_key as rule_b, a.cls = b.cls as same, coalesce((select cast(sum(p.n) as bigint) from dense p where {_m('a')} and {_m('b')}), 0) as overlap from fix a join fix b on a.rule_key < b.rule_key)"
    _add(f"q_pair_overlap_exact_{_name}", partial(_pairs_frame, _name), _pair_sql + " select rule_a, rule_b, overlap from pr")
    _contra = " or ".join(f"(a.{f} <> '*' and b.{f} <> '*' and a.{f} <> b.{f})" for f in TASKS[_name].features)
    _add(f"q_contradictions_{_name}", lambda s, d, n=_name, c=_contra: _fixed_rules(n, s, d).alias("a").join(_fixed_rules(n, s, d).alias("b"), F.expr(f"a.rule_key < b.rule_key and ({c})")).select(F.col("a.rule_key").alias("rule_a"), F.col("b.rule_key").alias("rule_b")), _base(_name) + _fixed_twin(_name) + f" select a.rule_key as rule_a, b.rule_key as rule_b from fix a join fix b on a.rule_key < b.rule_key and ({_contra})")

    def _terms(spark, d, name=_name):
        dom = domain_of(_patterns(name, spark, d), TASKS[name].features, 20)
        fixed = {r.rule_key for r in _fixed_rules(name, spark, d).select("rule_key").collect()}
        return _long(spark, zip([f"f{i}" for i in range(1, 8)], dom.terms([i for i, k in enumerate(dom.keys) if k in fixed])))

    _tot = "(select sum(n_c) from cc)"
    _k = "(select count(*) from dom)"
    _add(
        f"q_terms_{_name}",
        _terms,
        _pair_sql
        + f""", v as (select 'f1' as name, {_k} - count(*) as value from fix
union all select 'f2', (select max(len) from dom) * {_k} - sum(len) from fix
union all select 'f3', {_tot} * {_k} * {_k} - coalesce((select sum(overlap) from pr where same), 0)
union all select 'f4', {_tot} * {_k} * {_k} - coalesce((select sum(overlap) from pr where not same), 0)
union all select 'f5', count(distinct cls) from fix
union all select 'f6', {_tot} * {_k} - sum(incorrect) from fix
union all select 'f7', sum(p.n) from pat p where exists (select 1 from fix r where r.cls = p.cls and {_m('r')}))
select name, cast(value as double) as value from v""",
    )

    def _terms_rows(spark, d, name=_name):
        fs, dom = TASKS[name].features, candidates.domain_classwise(_patterns(name, spark, d), TASKS[name].features, 20)
        k, longest = dom.agg(F.count("*"), F.max("len")).first()
        return _long(spark, metrics.objective_rows(_rows(name, spark, d), [r.asDict() for r in _fixed_rules(name, spark, d).collect()], fs, k, longest).items())

    _add(f"q_terms_rows_{_name}", _terms_rows, ORACLES[f"q_terms_{_name}"])
    _add(
        f"q_rule_confidence_{_name}",
        lambda s, d, n=_name: candidates.rule_confidence(_fixed_rules(n, s, d), _patterns(n, s, d)),
        _base(_name) + _fixed_twin(_name) + " select rule_key, round(correct / support, 6) as confidence, round(correct / support * (select sum(n_c) from cc) / n_c, 6) as lift from fix join cc using (cls)",
    )

    def _marginals(spark, d, name=_name):
        """Summed gains of adding each candidate to the empty set and of dropping it from the full one."""
        dom = domain_of(_patterns(name, spark, d), TASKS[name].features, 20)
        state = State(dom)
        rows = [(dom.keys[r], float(a.sum()), float(b.sum())) for r in range(dom.k) for a, b in [state.gains(r)]]
        return spark.createDataFrame(rows, "rule_key string, add_gain double, drop_gain double")

    _add(
        f"q_marginals_{_name}",
        _marginals,
        _base(_name)
        + _domain_twin(_name, 20)
        + _dense
        + f""" select r.rule_key, cast(1 - 1 - r.len - r.incorrect + r.correct as double) as add_gain,
cast(1 + r.len + r.incorrect - (case when (select count(*) from dom o where o.cls = r.cls) = 1 then 1 else 0 end)
+ coalesce((select sum(p.n) from dom o join dense p on {_m('o')} and {_m('r')} where o.rule_key <> r.rule_key), 0)
- coalesce((select sum(p.n) from pat p where p.cls = r.cls and {_m('r')} and not exists (select 1 from dom o where o.cls = r.cls and o.rule_key <> r.rule_key and {_m('o')})), 0) as double) as drop_gain from dom r""",
    )


def _bounded(name, spark, d):
    """Overlap of every candidate with all others by the look-up map, against the exact one."""
    from ..plans.optimise import bounded_overlaps

    pats = _patterns(name, spark, d)
    dom = domain_of(pats, TASKS[name].features, 20, bounded=True)
    least, rows = bounded_from(pats, 20), []
    for r in range(dom.k):
        same, cross = bounded_overlaps(dom, r, range(dom.k), least)
        exact = sum(int(dom.n[dom.cover[r] & dom.cover[o]].sum()) for o in range(dom.k) if o != r)
        rows.append((dom.keys[r], round(same + cross, 4), float(exact)))
    return spark.createDataFrame(rows, "rule_key string, bounded double, exact double")


def _bounded_twin(name: str) -> str:
    fs = TASKS[name].features
    joint = ", ".join(f"case when r.{f} = '*' then o.{f} else r.{f} end as {f}" for f in fs)
    contra = " or ".join(f"(r.{f} <> '*' and o.{f} <> '*' and r.{f} <> o.{f})" for f in fs)
    on = " and ".join(f"j.{f} = g.{f}" for f in fs)
    return _base(name) + _domain_twin(name, 20) + f""", ml as (select min(n_c) as m from cc),
jo as (select r.rule_key, {joint}, {contra} as contra from dom r join dom o on r.rule_key <> o.rule_key)
select rule_key, round(cast(sum(case when contra then 0 when g.n * 200 >= m * 20 then g.n else m * 0.1 end) as double), 4) as bounded,
cast(sum(case when contra then 0 else coalesce(g.n, 0) end) as double) as exact from jo j left join gm g on {on}, ml group by rule_key"""


for _name in ("chat_user", "doc_lang"):
    _add("q_pair_overlap_bounded" + ("" if _name == "chat_user" else f"_{_name}"), partial(_bounded, _name), _bounded_twin(_name))

# ---- learners ----------------------------------------------------------------


def _fast(name, pct, spark, d, **options):
    model = learn(_rows(name, spark, d), TASKS[name].features, pct, **options)[0]  # its rules are there, too, if it was learned in blocks
    return spark.createDataFrame([("|".join(r["values"]) + "=>" + r["cls"], r["support"], r["correct"]) for r in model.rules], "rule_key string, support bigint, correct bigint")


def _fast_twin(name: str, pct: int, trace: bool = False) -> str:
    """The greedy as a recursive query: one row of kept and remaining rule numbers for each step."""
    shown = "select rule_key, support, correct from ord where list_contains((select a from st order by step desc limit 1), step)"
    if trace:
        shown = "select cast(step - 1 as integer) as step, rule_key, ga as gain_add, gd as gain_drop, u as draw, kept as added from st where step > 0"
    cols = ", ".join(TASKS[name].features)
    m = lambda r: _match_twin(name, r, "p")
    return (
        _base(name)
        + _domain_twin(name, pct)
        + f""", dense as (select {cols}, cast(sum(n) as bigint) as n from pat group by {cols}),
ord as (select *, {draw_twin(7, 'rule_key')} as u, row_number() over (order by {draw_twin(7, 'rule_key')}, rule_key) as step from dom),
po as (select a.step as s1, b.step as s2, cast(sum(p.n) as bigint) as o from ord a join ord b on a.step <> b.step join dense p on {m('a')} and {m('b')} group by all),
cov as (select r.step, r.cls, concat_ws('|', {', '.join('p.' + f for f in TASKS[name].features)}) as pid, p.n as own from ord r join pat p on p.cls = r.cls and {m('r')}),
st as (select cast(0 as bigint) as step, cast([] as bigint[]) as a, (select list(step order by step) from ord) as b, cast('' as varchar) as rule_key, cast(0 as double) as ga, cast(0 as double) as gd, cast(0 as double) as u, false as kept
union all select g.step, case when g.kept then list_append(g.a, g.step) else g.a end, case when g.kept then g.b else list_filter(g.b, lambda x: x <> g.step) end, g.rule_key, cast(g.ga as double), cast(g.gd as double), g.u, g.kept
from (select *, ga + gd = 0 or u * (ga + gd) < ga as kept from (select r.step, r.rule_key, s.a, s.b, r.u,
greatest(0, -1 - r.len - r.incorrect - coalesce((select sum(o) from po where s1 = r.step and list_contains(s.a, s2)), 0)
+ (case when exists (select 1 from ord o where o.cls = r.cls and list_contains(s.a, o.step)) then 0 else 1 end)
+ coalesce((select sum(c.own) from cov c where c.step = r.step and not exists (select 1 from cov e where e.pid = c.pid and e.cls = c.cls and list_contains(s.a, e.step))), 0)) as ga,
greatest(0, 1 + r.len + r.incorrect + coalesce((select sum(o) from po where s1 = r.step and list_contains(s.b, s2)), 0)
- (case when exists (select 1 from ord o where o.cls = r.cls and o.step <> r.step and list_contains(s.b, o.step)) then 0 else 1 end)
- coalesce((select sum(c.own) from cov c where c.step = r.step and not exists (select 1 from cov e where e.pid = c.pid and e.cls = c.cls and e.step <> c.step and list_contains(s.b, e.step))), 0)) as gd
from st s join ord r on r.step = s.step + 1) x) g)
{shown}"""
    )


for _name, _pct in (("chat_user", 20), ("chat_user", 10), ("chat_role", 20), ("doc_lang", 10), ("line_value", 10)):
    _add(f"q_fast_{_name}_{_pct}", partial(_fast, _name, _pct), _fast_twin(_name, _pct) if _name != "line_value" else None)


for _name, _pct in (("chat_user", 20), ("chat_user", 10), ("doc_lang", 10)):
    _add(f"q_fast_trees_{_name}_{_pct}", partial(_fast, _name, _pct, gains="trees"), _fast_twin(_name, _pct))
for _miner in ("levelwise", "growth"):
    _add(f"q_fast_{_miner}_chat_user_20", partial(_fast, "chat_user", 20, miner=_miner), _fast_twin("chat_user", 20))
_add("q_fast_line_value_wide", partial(_fast, "line_value_wide", 25, miner="levelwise", max_len=3))


def _blocks(name, pct, spark, d):
    fs, pats = TASKS[name].features, _patterns(name, spark, d)
    rules = candidates.domain_classwise(pats, fs, pct)
    keys = block_double_greedy(rules, pats, fs)[1]
    return rules.where(F.col("rule_key").isin(keys)).select("rule_key", "support", "correct")


def _recursive(name, pct, spark, d):
    fs, pats = TASKS[name].features, _patterns(name, spark, d)
    return double_greedy_sql(candidates.domain_classwise(pats, fs, pct), pats, fs)


for _name, _pct in (("chat_user", 20), ("doc_lang", 10)):
    _add(f"q_fast_blocks_{_name}_{_pct}", partial(_blocks, _name, _pct), _fast_twin(_name, _pct))
    _add(f"q_fast_sql_{_name}_{_pct}", partial(_recursive, _name, _pct), _fast_twin(_name, _pct))


def _trace(name, pct, gains, spark, d):
    dom = domain_of(_patterns(name, spark, d), TASKS[name].features, pct)
    return spark.createDataFrame([(s, k, float(a), float(b), float(u), bool(x)) for s, k, a, b, u, x in double_greedy(dom, gains=gains)[1]], "step int, rule_key string, gain_add double, gain_drop double, draw double, added boolean")


_add("q_fast_trace", partial(_trace, "chat_user", 20, "counters"), _fast_twin("chat_user", 20, trace=True))
_add("q_fast_trees_trace", partial(_trace, "chat_user", 20, "trees"), _fast_twin("chat_user", 20, trace=True))
_add("q_fast_trees_trace_doc_lang", partial(_trace, "doc_lang", 10, "trees"), _fast_twin("doc_lang", 10, trace=True))


def _local(spark, d, **options):
    _, dom, chosen, status = learn(_rows("chat_user", spark, d), TASKS["chat_user"].features, 20, domain="cross", maximiser="local_search", limits=Limits(200_000, 60), **options)
    return spark.createDataFrame([(dom.keys[r], status) for r in chosen] or [("", status)], "rule_key string, status string")


_add("q_local_search_chat_user", _local)
# the comparator as published: level-wise mining of the whole table, every class, evaluation on rows
_add("q_comparator_chat_user", partial(_local, miner="levelwise", evaluator="rows"))


def _row_terms(spark, d):
    """The row evaluator of the comparator on the fixed rules, against the terms in SQL."""
    dom = domain_of(_patterns("chat_user", spark, d), TASKS["chat_user"].features, 20)
    fixed = {r.rule_key for r in _fixed_rules("chat_user", spark, d).select("rule_key").collect()}
    return _long(spark, zip([f"f{i}" for i in range(1, 8)], RowEvaluator(dom).terms([i for i, k in enumerate(dom.keys) if k in fixed])))


_add("q_terms_comparator_chat_user", _row_terms, ORACLES["q_terms_chat_user"])


def _ablation(spark, d):
    """Objective of every choice of domain, miner, maximiser, overlap and gains, all weights 1."""
    rows = []
    for domain in ("classwise", "cross"):
        pats = _patterns("chat_user", spark, d).persist()
        bound = bounded_from(pats, 20)
        for miner in ("cube", "levelwise", "growth"):
            dom = domain_of(pats, TASKS["chat_user"].features, 20, domain, miner=miner, bounded=True)
            for how, chosen in (
                ("double_greedy", double_greedy(dom)[0]),
                ("trees", double_greedy(dom, gains="trees")[0]),
                ("deterministic", double_greedy(dom, randomized=False)[0]),
                ("bounded", double_greedy(dom, bounded_from=bound)[0]),
                ("forward", greedy_forward(dom)),
                ("plain_search", local_search(dom, smooth=False, limits=Limits(100_000, 5))[0]),
                ("plain_search_rows", local_search(dom, smooth=False, limits=Limits(2_000, 5), evaluate=RowEvaluator(dom))[0]),
            ):
                rows.append((f"{domain}:{miner}:{how}", dom.objective(chosen, [1] * 7)))
        pats.unpersist()
    return _long(spark, rows)


_add("q_ablation", _ablation)


def _reward(spark, d):
    """Terms of both learners over one shared domain, same weights."""
    dom = domain_of(_patterns("chat_user", spark, d), TASKS["chat_user"].features, 20)
    fast, slow = dom.terms(double_greedy(dom)[0]), dom.terms(local_search(dom, samples=3, limits=Limits(100_000, 30))[0])
    return _long(spark, [(f"f{i + 1}", a / b if b else 0.0) for i, (a, b) in enumerate(zip(fast, slow))])


_add("q_reward_ratio", _reward)


def _costs(spark, d):
    """Predicted operations for the small task at 20 %: candidates, chosen rules, rows and attributes of the table."""
    dom = domain_of(_patterns("chat_user", spark, d), TASKS["chat_user"].features, 20)
    size, n, m = len(double_greedy(dom)[0]), int(dom.n.sum()), len(dom.features)
    return _long(spark, [(kind, cost.predicted_cost(kind, dom.k, size, n, m, len(dom.n))) for kind in ("objective", "opt_estimate", "local_search_low", "local_search_high", "fast", "counters")])


_add("q_cost_model", _costs)

# ---- scoring and measures ----------------------------------------------------


def _score_twin(name: str) -> str:
    """Adds CTE sc: row number, cls, covered, score of each class, predicted."""
    m = _match_twin(name, "r", "p")
    cols = ", ".join(TASKS[name].features)
    return (
        _base(name)
        + _fixed_twin(name)
        + f""", feat as (select {cols}, row_number() over (order by {cols}) as pid from (select distinct {cols} from pat)),
hit as (select p.pid, r.cls, max(r.precision) as best from feat p join fix r on {m} group by p.pid, r.cls),
tot as (select sum(n_c) as n from cc),
opened as (select p.cls, sum(p.n) as n from pat p join feat f using ({cols}) where f.pid not in (select pid from hit) group by p.cls),
def as (select cls from (select cls, n from opened union all select cls, n_c from cc where not exists (select 1 from opened)) order by n desc, cls limit 1),
sco as (select f.pid, cc.cls as candidate, exists (select 1 from hit h where h.pid = f.pid) as covered,
case when exists (select 1 from hit h where h.pid = f.pid) then coalesce((select best from hit h where h.pid = f.pid and h.cls = cc.cls), 0.0) else cc.n_c / (select n from tot) end as score from feat f, cc),
prd as (select pid, any_value(covered) as covered, case when any_value(covered) then (list(candidate order by score desc, candidate))[1] else (select cls from def) end as predicted from sco group by pid),
sc as (select {cols}, p.cls, p.n, f.pid, prd.covered, prd.predicted from pat p join feat f using ({cols}) join prd using (pid))"""
    )


def _scored(name, spark, d):
    model, dom, _ = _fixed_model(name, spark, d)
    return model, model.score(_rows(name, spark, d)), dom


for _name in ("chat_user", "doc_lang", "line_value"):
    _cols = ", ".join(TASKS[_name].features)
    _add(f"q_match_rules_{_name}", lambda s, d, n=_name: F.broadcast(_fixed_rules(n, s, d)).alias("r").join(_patterns(n, s, d).alias("p"), F.expr(_match_twin(n, "r", "p"))).groupBy("r.rule_key").agg(F.sum("p.n").alias("n")), _base(_name) + _fixed_twin(_name) + f" select r.rule_key, cast(sum(p.n) as bigint) as n from fix r join pat p on {_match_twin(_name, 'r', 'p')} group by r.rule_key")
    _add(f"q_predict_top_rules_{_name}", lambda s, d, n=_name: _scored(n, s, d)[1].groupBy("cls", "predicted", "covered").agg(F.count("*").alias("n")), _score_twin(_name) + " select cls, predicted, covered, cast(sum(n) as bigint) as n from sc group by all")
    _add(f"q_uncovered_{_name}", lambda s, d, n=_name: _scored(n, s, d)[1].where("not covered").groupBy("cls").agg(F.count("*").alias("n")), _score_twin(_name) + " select cls, cast(sum(n) as bigint) as n from sc where not covered group by cls")
    _add(f"q_accuracy_{_name}", lambda s, d, n=_name: metrics.accuracy(_scored(n, s, d)[1]), _score_twin(_name) + " select round(sum(case when cls = predicted then n else 0 end) / sum(n), 6) as accuracy from sc")
    _pos = TASKS[_name].positive
    _add(f"q_f1_{_name}", lambda s, d, n=_name: metrics.f1(_scored(n, s, d)[1], TASKS[n].positive), _score_twin(_name) + f", q as (select sum(case when cls = '{_pos}' and predicted = '{_pos}' then n else 0 end) as tp, sum(case when cls = '{_pos}' or predicted = '{_pos}' then n else 0 end) as either from sc) select round(2 * tp / (tp + either), 6) as f1 from q")
    _auc_sql = _score_twin(_name) + ", pr as (select o.score, p.n, case when p.cls = o.candidate then 1 else 0 end as y from sc p join sco o using (pid) {w}), bs as (select score, sum(case when y = 1 then n else 0 end) as pos, sum(case when y = 0 then n else 0 end) as neg from pr group by score), cu as (select *, coalesce(sum(neg) over (order by score rows between unbounded preceding and 1 preceding), 0) as below from bs) select round(sum(pos * (below + neg / 2)) / (sum(pos) * sum(neg)), 6) as auc from cu"
    _add(f"q_auc_micro_{_name}", lambda s, d, n=_name: (lambda r: metrics.auc_micro(r[1], r[0].classes))(_scored(n, s, d)), _auc_sql.replace("{w}", ""))
    _add(f"q_auc_{_name}", lambda s, d, n=_name: (lambda r: metrics.auc(r[1].select(F.col(f"score_{r[0].classes.index(TASKS[n].positive)}").alias("score"), F.when(F.col("cls") == TASKS[n].positive, 1).otherwise(0).alias("target"))))(_scored(n, s, d)), _auc_sql.replace("{w}", f"where o.candidate = '{_pos}'"))
    _add(f"q_ceiling_{_name}", lambda s, d, n=_name: metrics.ceiling(_patterns(n, s, d), TASKS[n].features), _base(_name) + f" select round(sum(b) / sum(n), 6) as ceiling from (select max(n) as b, sum(n) as n from pat group by {_cols})")
    _add(f"q_majority_{_name}", lambda s, d, n=_name: metrics.majority(_patterns(n, s, d)), _base(_name) + " select round(max(n_c) / sum(n_c), 6) as majority from cc")
    _pairs_sum = f"(select coalesce(sum(p.n), 0) from fix a join fix b on a.rule_key < b.rule_key join pat p on {_match_twin(_name, 'a', 'p')} and {_match_twin(_name, 'b', 'p')})"
    _add(
        f"q_interpretability_{_name}",
        lambda s, d, n=_name: (lambda r: _long(s, metrics.interpretability(r[1], r[2]).items()))(_fixed_model(n, s, d)),
        _base(_name) + _fixed_twin(_name) + f""", z as (select count(*) as r, avg(len) as l, count(distinct cls) as c from fix), tt as (select sum(n_c) as n, count(*) as k from cc)
select 'fraction_overlap' as name, round({_pairs_sum} / (z.r * (z.r - 1) / 2) / tt.n, 6) as value from z, tt
union all select 'fraction_uncovered', round((select coalesce(sum(p.n), 0) from pat p where not exists (select 1 from fix r where {_match_twin(_name, 'r', 'p')})) / tt.n, 6) from tt
union all select 'average_length', round(l, 6) from z union all select 'rule_count', cast(r as double) from z union all select 'class_fraction', round(c / k, 6) from z, tt""",
    )

_add("q_confusion", lambda s, d: metrics.confusion(_scored("chat_user", s, d)[1], ["other", "user"]), _score_twin("chat_user") + " select cls, cast(sum(case when predicted = 'other' then n else 0 end) as bigint) as other, cast(sum(case when predicted = 'user' then n else 0 end) as bigint) as \"user\" from sc group by cls")
_add("q_roc", lambda s, d: (lambda r: metrics.roc(r[1].select(F.col("score_1").alias("score"), F.when(F.col("cls") == "user", 1).otherwise(0).alias("target"))))(_scored("chat_user", s, d)), _score_twin("chat_user") + ", bs as (select o.score, sum(case when p.cls = 'user' then n else 0 end) as pos, sum(case when p.cls = 'user' then 0 else n end) as neg from sc p join sco o using (pid) where o.candidate = 'user' group by o.score) select round(score, 6) as threshold, cast(sum(pos) over (order by score desc) as bigint) as tp, cast(sum(neg) over (order by score desc) as bigint) as fp from bs")


def _explain_twin(name: str) -> str:
    tests = ", ".join(f"case when r.{f} <> '*' then '{f} = ' || r.{f} end" for f in TASKS[name].features)
    text = f"'if ' || array_to_string(list_filter([{tests}], lambda x: x is not null), ' and ') || ' then ' || r.cls"
    return _base(name) + _fixed_twin(name) + f", hits as (select p.key, {text} as txt from t p join fix r on {_match_twin(name, 'r', 'p')}) select t.key, coalesce((select array_to_string(list(txt order by txt), '; ') from hits h where h.key = t.key), '') as rules from t"


_add("q_explain", lambda s, d: (lambda r: r[0].explain(r[1]).select("key", F.array_join(F.array_sort("rules"), "; ").alias("rules")))(_scored("chat_user", s, d)[:2]), _explain_twin("chat_user"))


def _tree(spark, d):
    return trees.prefix_tree(_patterns("chat_user", spark, d), TASKS["chat_user"].features, 20).select("cls", F.array_join("path", "&").alias("path"), "n", "depth")


def _counting(spark, d):
    fs = TASKS["chat_user"].features
    rules = itemise(_fixed_rules("chat_user", spark, d), fs).select("cls", F.filter("items", lambda x: ~x.endswith("=*")).alias("items"))
    return trees.attach_reference(trees.prefix_tree(_patterns("chat_user", spark, d), fs), rules).select("cls", F.array_join("path", "&").alias("path"), "n", "depth", "ref")


def _tree_split(spark, d):
    """Rows in the covered and uncovered trees of each class, for the fixed set."""
    model, scored, _ = _scored("chat_user", spark, d)
    own = F.lit(False)
    for r in model.rules:
        own = own | (model._match(r) & (F.col("cls") == r["cls"]))
    return scored.groupBy("cls", own.alias("covered")).agg(F.count("*").alias("n"))


def _tree_twin(least: int) -> str:
    """Adds CTE tr: paths of items in falling frequency."""
    fs = TASKS["chat_user"].features
    items = " union all ".join(f"select cls, {', '.join(fs)}, n, '{f}=' || {f} as item from pat" for f in fs)
    return _base("chat_user") + f""", it as ({items}), rk as (select item, row_number() over (order by sum(n) desc, item) as r from it group by item having sum(n) >= {least}),
ln as (select cls, n, {', '.join(fs)}, list(item order by r) as whole from it join rk using (item) group by all),
br as (select cls, n, unnest(list_transform(range(1, len(whole) + 1), lambda i: whole[:i])) as path from ln),
tr as (select cls, path, cast(sum(n) as bigint) as n, cast(len(path) as integer) as depth from br group by cls, path)"""


_shown = "array_to_string(path, '&') as path"
_add("q_prefix_tree", _tree, _tree_twin(20) + f" select cls, {_shown}, n, depth from tr")
_needs = "list_filter([" + ", ".join(f"case when r.{f} = '*' then '' else '{f}=' || r.{f} end" for f in TASKS["chat_user"].features) + "], lambda x: x <> '')"
_add("q_counting_tree", _counting, _tree_twin(0) + _fixed_twin("chat_user") + f" select cls, {_shown}, n, depth, (select count(*) from fix r where r.cls = tr.cls and list_has_all(tr.path, {_needs})) as ref from tr")
_add("q_tree_split", _tree_split, _base("chat_user") + _fixed_twin("chat_user") + f" select p.cls, exists (select 1 from fix r where r.cls = p.cls and {_match_twin('chat_user', 'r', 'p')}) as covered, cast(sum(p.n) as bigint) as n from pat p group by all")
_add("q_tree_stats", lambda s, d: trees.tree_stats(trees.prefix_tree(_patterns("chat_user", s, d), TASKS["chat_user"].features)), _tree_twin(0) + " select cls, count(*) as nodes, cast(sum(case when depth = 1 then n else 0 end) as bigint) as n_rows, max(depth) as depth from tr group by cls")

for _policy, _worth in (("f1", "max(round(2.0 * r.correct / (r.support + r.n_c), 6))"), ("support", "max(r.support)"), ("vote", "count(*)")):
    for _name in ("chat_user", "doc_lang"):
        _sql = _score_twin(_name).replace("max(r.precision) as best", f"{_worth} as best").replace("join fix r on", "join (select fix.*, cc.n_c from fix join cc using (cls)) r on")
        _add(f"q_policy_{_policy}_{_name}", lambda s, d, n=_name, p=_policy: _fixed_model(n, s, d)[0].score(_rows(n, s, d), p).groupBy("cls", "predicted").agg(F.count("*").alias("n")), _sql + " select cls, predicted, cast(sum(n) as bigint) as n from sc group by all")


def _suite(spark, d):
    """Growing set: the fixed rules; shrinking set: every candidate."""
    fs = TASKS["chat_user"].features
    state = trees.init_suite(_patterns("chat_user", spark, d), candidates.domain_classwise(_patterns("chat_user", spark, d), fs, 20), fs)
    for r in _fixed_rules("chat_user", spark, d).collect():
        state = trees.cover_reference(state, r.asDict(), fs)
    return trees.tree_suite(state)


def _suite_side(tag: str, rules: str) -> str:
    return f"select p.cls, '{tag}_' || case when exists (select 1 from {rules} r where r.cls = p.cls and {_match_twin('chat_user', 'r', 'p')}) then 'covered' else 'uncovered' end as tree, cast(sum(p.n) as bigint) as n from pat p group by all"


_add("q_tree_suite", _suite, _base("chat_user") + _fixed_twin("chat_user") + " " + _suite_side("a", "fix") + " union all " + _suite_side("b", "dom"))

# ---- tuning and baselines ----------------------------------------------------


def _tuned(how, spark, d):
    """Learnt on the training split, scored on the validation split."""
    rows, fs = split(_rows("doc_lang", spark, d)).persist(), TASKS["doc_lang"].features
    dom, held = tuning.validation_domain(compact(rows.where("split = 'train'"), fs), compact(rows.where("split = 'valid'"), fs), fs, 10)
    rows.unpersist()
    fn = tuning.trial(dom, held)
    if how == "random":
        trials = tuning.parallel_trials(spark, fn, tuning.random_points())
    else:
        trials = {"tpe": partial(tuning.tune_tpe, n_trials=30), "coordinate": tuning.tune_coordinate, "grid": tuning.tune_grid}[how](fn)
    return spark.createDataFrame([(i, *map(float, w), float(y)) for i, (w, y) in enumerate(trials)], "trial int, " + ", ".join(f"l{i} double" for i in range(1, 8)) + ", target double")


for _how in ("tpe", "coordinate", "random", "grid"):
    _add(f"q_tune_{_how}", partial(_tuned, _how))


def _baseline(kind, name, spark, d):
    task = TASKS[name]
    rows = split(_rows(name, spark, d)).persist()
    scored = baselines.fit_baseline(kind, rows.where("split = 'train'"), task.features)(rows.where("split = 'test'"))
    found = metrics.f1(scored, task.positive).crossJoin(metrics.accuracy(scored)).collect()  # one row
    rows.unpersist()
    return spark.createDataFrame(found, "f1 double, accuracy double")


for _kind in baselines.BASELINES:
    _add(f"q_ml_{_kind}", partial(_baseline, _kind, "chat_user"))
for _kind in ("lr", "gbt"):
    _add(f"q_ml_{_kind}_doc_lang", partial(_baseline, _kind, "doc_lang"))


# Experiments at a scope that a query can have; `python -m rulespan.plans.experiments` runs them in full.
for _name in ("chat_user", "doc_lang"):
    _add(f"x_compare_{_name}", partial(experiments.compare, workloads=((_name, 1.0),), methods=("fast_10", "fast_20", "search_20", "lr", "dt", "rf", "gbt", "nn"), limits=Limits(10**9, 5)))
_add("x_reward", partial(experiments.reward, seeds=(0, 1), limits=Limits(10**9, 5)))
_add("x_speedup", partial(experiments.speedup, supports=(10, 20), limits=Limits(10**9, 5)))
_add("x_readability", partial(experiments.readability, seeds=(0, 1), limits=Limits(20_000, 2)))
_add("x_feasible", partial(experiments.feasible, limits=Limits(10**9, 5)))
_add("x_footprint", experiments.footprint)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _fast("chat_user", 20, spark, sf_dir)
