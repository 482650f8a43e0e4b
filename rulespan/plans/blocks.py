"""Double greedy over a distributed pattern table, in blocks of rules.

For tables whose rules x patterns exceed the driver: counters of the growing and the shrinking set
stay with the patterns. Each block is one aggregation of the patterns its rules cover, grouped by
which of them do (a bit mask), by class and by the shrinking set's count of that class. Patterns of
one group change alike while the block is settled, so the driver settles all its rules from these
sums alone. The outcome equals `double_greedy`'s. State is written to the shared folder after each
block: lineage stays short and a lost executor costs one block.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draws import draw
from ..operators.prepare import FREE
from ..sources.tables import written
from .learners import DecisionSetModel
from .optimise import TERMS, Domain, visiting_order

MOST_RULES = 1_000_000
MOST_COMBINATIONS = 100_000


def _covers(values, features):
    out = F.lit(True)
    for f, v in zip(features, values):
        if v != FREE:
            out = out & (F.col(f) == v)
    return out


def _start(rules: DataFrame, patterns: DataFrame, features, classes) -> DataFrame:
    """Features, rows of each class, and the counters: none grown, every rule left. Patterns are expanded
    over the feature combinations that rules test and joined to them on equal values."""
    wide = patterns.groupBy(*features).pivot("cls", classes).agg(F.sum("n")).na.fill(0, classes)
    wide = wide.select(*features, F.array(*(F.col(f"`{c}`") for c in classes)).alias("own"))
    mask = sum((F.when(F.col(f) != FREE, 1 << i).otherwise(0).cast("bigint") for i, f in enumerate(features)), F.lit(0).cast("bigint"))
    masks = [r.mask for r in rules.select(mask.alias("mask")).distinct().limit(MOST_COMBINATIONS + 1).collect()]
    if len(masks) > MOST_COMBINATIONS:
        raise ValueError(f"rules test more than {MOST_COMBINATIONS} feature combinations; lower max_len")
    each = wide.withColumn("mask", F.explode(F.array(*map(F.lit, masks)) if masks else F.array().cast("array<bigint>")))
    tested = [F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) != 0, F.col(f)).otherwise(F.lit(FREE)).alias(f"_{f}") for i, f in enumerate(features)]
    keys = rules.select(*(F.col(f).alias(f"_{f}") for f in features), F.col("cls").alias("rule_cls"))
    met = each.select(*features, *tested).join(keys, [f"_{f}" for f in features]).groupBy(*features).agg(*(F.count_if(F.col("rule_cls") == c).alias(f"_n{i}") for i, c in enumerate(classes)))
    none = F.lit(0).cast("bigint")
    return wide.join(met, list(features), "left").select(*features, "own", F.array(*(none for _ in classes)).alias("grown"), F.array(*(F.coalesce(f"_n{i}", none) for i in range(len(classes)))).alias("left"))


def _sums(state: DataFrame, block, features) -> list:
    mask = sum((F.when(_covers(v, features), 1 << i).otherwise(0).cast("bigint") for i, v in enumerate(block)), F.lit(0).cast("bigint"))
    n = F.aggregate("own", F.lit(0).cast("bigint"), lambda a, x: a + x)
    hit = state.withColumn("mask", mask).where("mask <> 0").withColumn("n", n)
    each = hit.select("mask", "n", F.posexplode(F.arrays_zip("own", "grown", "left")).alias("c", "x"))
    each = each.select("mask", "c", F.least(F.col("x.left"), F.lit(len(block) + 1)).alias("held"), F.col("n"), (F.col("n") * F.col("x.grown")).alias("n_grown"), (F.col("n") * F.col("x.left")).alias("n_left"), F.when(F.col("x.grown") == 0, F.col("x.own")).otherwise(0).alias("fresh"), F.col("x.own").alias("own"))
    return each.groupBy("mask", "c", "held").agg(*(F.sum(x).alias(x) for x in ("n", "n_grown", "n_left", "fresh", "own"))).collect()  # groups of one block, not rows


def block_double_greedy(rules: DataFrame, patterns: DataFrame, features, weights=(1,) * TERMS, seed: int = 7, order: str = "hashed", block: int = 12):
    """(model, chosen rule keys, trace as of `double_greedy`). `block` rules are settled in each job."""
    features, w = list(features), np.asarray(weights, float)
    rows = rules.select(*features, "cls", "len", "support", "correct", "rule_key").orderBy("rule_key").limit(MOST_RULES + 1).collect()
    if len(rows) > MOST_RULES:
        raise ValueError(f"more than {MOST_RULES} candidate rules; raise the support or lower max_len")
    totals = {r.cls: r.n for r in patterns.groupBy("cls").agg(F.sum("n").alias("n")).collect()}
    classes = sorted(totals)
    place = {c: i for i, c in enumerate(classes)}
    cls, none = np.array([place[r.cls] for r in rows], np.int64), np.zeros((len(rows), 0), bool)
    d = Domain(features, classes, [r.rule_key for r in rows], [[r[f] for f in features] for r in rows], cls, np.array([r.len for r in rows], np.int64), np.array([r.support for r in rows], np.int64), np.array([r.correct for r in rows], np.int64), none, np.zeros(0, np.int64), np.zeros((0, len(classes)), np.int64))
    state = written(_start(rules, patterns, features, classes), "greedy")
    grown, left = np.zeros(len(classes), np.int64), np.bincount(cls, minlength=len(classes))
    turns, chosen, trace = visiting_order(d, order, seed), [], []
    for at in range(0, d.k, block):
        own = turns[at : at + block]
        sums = _sums(state, [d.values[r] for r in own], features)
        kept_bits, dropped_bits = [0] * len(classes), [0] * len(classes)
        for i, r in enumerate(own):
            c, wrong = cls[r], int(d.support[r] - d.correct[r])
            same_a = all_a = same_b = all_b = fresh = last = 0
            for g in sums:
                if not g.mask >> i & 1:
                    continue
                more, fewer = (g.mask & kept_bits[g.c]).bit_count(), (g.mask & dropped_bits[g.c]).bit_count()
                a, b = g.n_grown + g.n * more, g.n_left - g.n * fewer
                all_a, all_b = all_a + a, all_b + b
                if g.c == c:
                    same_a, same_b = same_a + a, same_b + b - g.n
                    fresh += 0 if more else g.fresh
                    last += g.own if g.held - fewer == 1 else 0
            add = np.array([-1, -d.length[r], -same_a, -(all_a - same_a), float(grown[c] == 0), -wrong, fresh], float)
            covered = same_b + sum(g.n for g in sums if g.mask >> i & 1 and g.c == c)
            drop = np.array([1, d.length[r], same_b, all_b - covered, -float(left[c] == 1), wrong, -last], float)
            x, y, u = max(float(add @ w), 0.0), max(float(drop @ w), 0.0), draw(seed, d.keys[r])
            kept = x + y == 0 or u * (x + y) < x
            if kept:
                kept_bits[c] |= 1 << i
                grown[c] += 1
                chosen.append(r)
            else:
                dropped_bits[c] |= 1 << i
                left[c] -= 1
            trace.append((at + i, d.keys[r], x, y, u, kept))

        def moved(name, bits):
            hits = lambda j: sum((_covers(d.values[r], features).cast("bigint") for i, r in enumerate(own) if bits[j] >> i & 1), F.lit(0).cast("bigint"))
            sign = 1 if name == "grown" else -1
            return F.array(*(F.col(name)[j] + sign * hits(j) for j in range(len(classes)))).alias(name)

        state = written(state.select(*features, "own", moved("grown", kept_bits), moved("left", dropped_bits)), "greedy")
    chosen.sort()
    open_rows = state.where(~F.exists("grown", lambda x: x > 0)).agg(*(F.sum(F.col("own")[j]).alias(f"c{j}") for j in range(len(classes)))).first()
    base = [x or 0 for x in open_rows]
    base = base if sum(base) else [totals[c] for c in classes]
    default = classes[max(range(len(classes)), key=lambda i: (base[i], -i))]
    n = sum(totals.values())
    found = [{"values": d.values[r], "cls": classes[cls[r]], "support": int(d.support[r]), "correct": int(d.correct[r]), "precision": round(float(d.correct[r] / d.support[r]), 6)} for r in chosen]
    return DecisionSetModel(features, found, classes, {c: totals[c] / n for c in classes}, default, n), [d.keys[r] for r in chosen], trace
