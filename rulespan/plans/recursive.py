"""Double greedy as one recursive Spark SQL query.

A reference form for small domains: its rules carry their overlaps with all others, so it grows with
the square of the candidates (`MOST_RULES`). The state is one row of kept and remaining rule numbers.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.draws import draw_column
from ..operators.prepare import FREE
from ..sources.tables import written

MOST_RULES = 500

_SQL = """
with recursive walk(step, kept, open) as (
  select 0L, array_remove(array(0L), 0L), (select sort_array(collect_list(step)) from {rules})
  union all
  select step, if(taken, array_append(kept, step), kept), if(taken, open, array_remove(open, step))
  from (
    select *, gain + loss = 0 or u * (gain + loss) < gain as taken from (
      select r.step, w.kept, w.open, r.u,
        greatest(0L, -1L - r.cost + if(arrays_overlap(r.peers, w.kept), 0L, 1L)
          - aggregate(filter(r.near, x -> array_contains(w.kept, x.step)), 0L, (a, x) -> a + x.n)
          + aggregate(filter(r.held, x -> not arrays_overlap(x.peers, w.kept)), 0L, (a, x) -> a + x.n)) as gain,
        greatest(0L, 1L + r.cost - if(arrays_overlap(r.peers, w.open), 0L, 1L)
          + aggregate(filter(r.near, x -> array_contains(w.open, x.step)), 0L, (a, x) -> a + x.n)
          - aggregate(filter(r.held, x -> not arrays_overlap(x.peers, w.open)), 0L, (a, x) -> a + x.n)) as loss
      from walk w join {rules} r on r.step = w.step + 1)))
select r.rule_key, r.support, r.correct from {rules} r
join (select max_by(kept, step) as kept from walk) on array_contains(kept, r.step)"""


def _numbered(rules: DataFrame, patterns: DataFrame, features, seed: int) -> DataFrame:
    """Rules in visiting order with all that a step needs: near (overlap with each other rule), held
    (own-class rows of each covered pattern and the other rules of the class that cover it), peers."""
    cover = lambda r: F.expr(" and ".join(f"({r}.`{f}` = '{FREE}' or {r}.`{f}` = p.`{f}`)" for f in features))
    u = draw_column(seed, F.col("rule_key"))
    order = Window.orderBy("u", "rule_key")  # at most MOST_RULES rows
    rules = written(rules.withColumn("u", u).withColumn("step", F.row_number().over(order).cast("bigint")), "ordered")
    each = patterns.withColumn("pid", F.concat_ws("|", *features))
    hits = written(F.broadcast(rules.select(*features, "step", F.col("cls").alias("rule_cls"))).alias("r").join(each.alias("p"), cover("r")).select("step", "rule_cls", "pid", "p.cls", "n"), "hits")
    other = hits.select(F.col("step").alias("other"), F.col("rule_cls").alias("other_cls"), "pid", F.col("cls").alias("of"))
    both = hits.join(other, (hits.pid == other.pid) & (hits.cls == other.of) & (hits.step != other.other))
    near = both.groupBy(hits.step, "other").agg(F.sum("n").alias("n")).groupBy("step").agg(F.collect_list(F.struct(F.col("other").alias("step"), "n")).alias("near"))
    own = hits.where("cls = rule_cls").select("step", "rule_cls", "pid", "n")
    rivals = own.select(F.col("step").alias("other"), F.col("rule_cls").alias("c"), F.col("pid").alias("q"))
    held = own.join(rivals, (own.pid == rivals.q) & (own.rule_cls == rivals.c)).groupBy("step", "pid", "n").agg(F.collect_list(F.when(F.col("other") != F.col("step"), F.col("other"))).alias("peers"))
    held = held.groupBy("step").agg(F.collect_list(F.struct("n", "peers")).alias("held"))
    steps = F.collect_list("step").over(Window.partitionBy("cls"))
    out = rules.withColumn("peers", F.array_remove(steps, F.col("step"))).join(near, "step", "left").join(held, "step", "left")
    none = lambda c: F.coalesce(c, F.filter(F.array(F.struct(F.lit(0).cast("bigint").alias("step"), F.lit(0).cast("bigint").alias("n"))), lambda x: F.lit(False)))
    bare = F.filter(F.array(F.struct(F.lit(0).cast("bigint").alias("n"), F.array(F.lit(0).cast("bigint")).alias("peers"))), lambda x: F.lit(False))
    return out.select("step", "rule_key", "support", "correct", "u", (F.col("len") + F.col("incorrect")).cast("bigint").alias("cost"), "peers", none(F.col("near")).alias("near"), F.coalesce("held", bare).alias("held"))


def double_greedy_sql(rules: DataFrame, patterns: DataFrame, features, seed: int = 7) -> DataFrame:
    """rule_key, support and correct of the chosen rules; all weights 1, hashed order. No candidates: empty."""
    spark = rules.sparkSession
    numbered = written(_numbered(rules, patterns, list(features), seed), "numbered")
    k = numbered.count()
    if k > MOST_RULES:
        raise ValueError(f"more than {MOST_RULES} candidate rules; use double_greedy or block_double_greedy")
    limit = "spark.sql.cteRecursionLevelLimit"
    if 0 <= int(spark.conf.get(limit)) <= k:
        spark.conf.set(limit, str(k + 1))
    return spark.sql(_SQL, rules=numbered)
