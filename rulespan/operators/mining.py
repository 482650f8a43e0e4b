"""Frequent itemset miners over the pattern table.

An itemset is a row of the feature columns with '*' where it does not test the feature, plus its
weighted count n. All miners return the same rows for the same threshold.
"""

from __future__ import annotations

from functools import reduce
from itertools import combinations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import written
from .patterns import merge_untested
from .prepare import FREE, itemise


def _length(features):
    return sum((F.when(F.col(f) == FREE, 0).otherwise(1) for f in features), F.lit(0))


def with_length(df: DataFrame, features) -> DataFrame:
    return df.withColumn("len", _length(features).cast("int")).where("len > 0")


def supports(patterns: DataFrame, features, by=(), max_len: int | None = None) -> DataFrame:
    """Counts of every itemset that occurs, for each group of `by`: cube, or grouping sets up to max_len."""
    own = [F.col(f) for f in features]
    if max_len is None or max_len >= len(features):
        sets = [list(c) for n in range(1, len(features) + 1) for c in combinations(features, n)]
    else:
        sets = [list(c) for n in range(1, max_len + 1) for c in combinations(features, n)]
    grouped = patterns.groupingSets([[F.col(c) for c in (*by, *s)] for s in sets], *(F.col(c) for c in by), *own).agg(F.sum("n").alias("n"))
    return with_length(grouped.select(*by, *(F.coalesce(f, F.lit(FREE)).alias(f) for f in features), "n"), features)


def mine_cube(patterns: DataFrame, features, min_count: float, max_len: int | None = None) -> DataFrame:
    return supports(patterns, features, max_len=max_len).where(F.col("n") >= min_count)


def _to_columns(df: DataFrame, features) -> DataFrame:
    """items array to feature columns."""
    found = df.select("n", *(F.get(F.filter("items", _tests(f)), F.lit(0)).alias(f"_{f}") for f in features))
    cols = [F.coalesce(F.expr(f"substring(`_{f}`, {len(f) + 2})"), F.lit(FREE)).alias(f) for f in features]
    return with_length(found.select(*cols, "n"), features)


def _tests(feature: str):
    return lambda x: x.startswith(f"{feature}=")


MOST_COMBINATIONS = 100_000  # feature combinations that frequent itemsets test
MOST_ITEMS = 2_000  # beyond, patterns are expanded as they are


def _merged(patterns: DataFrame, features, items: DataFrame) -> DataFrame:
    """Patterns with the values outside `items` (column i, feature=value) as one, so that the expansion works
    on what frequent itemsets tell apart; written, as levels and counts read them again. Unchanged if the items
    are many."""
    found = [r.i.split("=", 1) for r in items.select("i").distinct().limit(MOST_ITEMS + 1).collect()]
    return patterns if len(found) > MOST_ITEMS else written(merge_untested(patterns, features, {f: sorted(v for g, v in found if g == f) for f in features}), "merged")


def _held(patterns: DataFrame, features, combinations) -> DataFrame:
    """items, n and the other columns: every pattern's itemset over each of the feature combinations."""
    value = F.create_map(*(x for f in features for x in (F.lit(f), F.concat(F.lit(f"{f}="), F.col(f)))))
    each = F.explode(F.array(*(F.array(*map(F.lit, c)) for c in combinations)))
    kept = [c for c in patterns.columns if c not in features]
    return patterns.select(*kept, value.alias("value"), each.alias("tested")).select(*kept, F.array_sort(F.transform("tested", lambda f: F.element_at("value", f))).alias("items"))


def _combinations(itemsets: DataFrame, tested) -> list:
    """The distinct feature combinations; their number is checked, they never grow with the rows."""
    found = [r.tested for r in itemsets.select(tested.alias("tested")).distinct().limit(MOST_COMBINATIONS + 1).collect()]
    if len(found) > MOST_COMBINATIONS:
        raise ValueError(f"more than {MOST_COMBINATIONS} feature combinations; raise the support or lower max_len")
    return found


def count_itemsets(itemsets: DataFrame, patterns: DataFrame, features) -> DataFrame:
    """cls, features, n, len of the given itemsets (feature columns) in each class: patterns are expanded
    over the feature combinations that the itemsets test, and joined on equal items."""
    features = list(features)
    tested = F.filter(F.array(*(F.when(F.col(f) != FREE, F.lit(f)) for f in features)), lambda x: x.isNotNull())
    found = _combinations(itemsets, tested)
    if not found:
        return with_length(patterns.limit(0).select("cls", *features, "n"), features)
    wanted = itemsets.select(*features).distinct().withColumn("items", F.array_sort(F.array_compact(F.array(*(F.when(F.col(f) != FREE, F.concat(F.lit(f"{f}="), F.col(f))) for f in features)))))
    patterns = _merged(patterns, features, wanted.select(F.explode("items").alias("i")))
    hits = _held(patterns.groupBy(*features, "cls").agg(F.sum("n").alias("n")), features, found).groupBy("cls", "items").agg(F.sum("n").alias("n"))
    return with_length(hits.join(wanted, "items").select("cls", *features, "n"), features)


def mine_levelwise(patterns: DataFrame, features, min_count: float, max_len: int | None = None) -> DataFrame:
    """One pass a level: candidates join two sets that share all but their last item, lose those with an
    infrequent subset, and are counted by expanding the patterns, infrequent values merged, over the
    candidates' feature combinations."""
    features = list(features)
    dense = patterns.groupBy(*features).agg(F.sum("n").alias("n"))
    feature = lambda c: F.split(c, "=", 2)[0]
    level = itemise(dense, features).select(F.explode("items").alias("i"), "n").groupBy("i").agg(F.sum("n").alias("n")).where(F.col("n") >= min_count).select(F.array("i").alias("items"), "n")
    level = written(level, "level")
    dense = _merged(dense, features, level.select(F.col("items")[0].alias("i")))
    out, size = [level], 1
    while size < min(max_len or len(features), len(features)):
        a = level.select(F.slice("items", 1, size - 1).alias("head"), F.col("items")[size - 1].alias("x"))
        b = a.withColumnRenamed("x", "y")
        joined = a.join(b, "head").where((F.col("x") < F.col("y")) & (feature(F.col("x")) != feature(F.col("y")))).select(F.concat("head", F.array("x", "y")).alias("items"))
        subsets = joined.select("items", F.explode(F.transform(F.sequence(F.lit(1), F.lit(size + 1)), lambda i: F.filter("items", lambda x, k: k != i - 1))).alias("part"))
        kept = subsets.join(level.select(F.col("items").alias("part")), "part", "left_semi").groupBy("items").count().where(F.col("count") == size + 1).select("items")
        kept = written(kept, "candidates")
        found = _combinations(kept, F.transform("items", lambda x: F.split(x, "=", 2)[0]))
        if not found:
            break
        level = _held(dense, features, found).groupBy("items").agg(F.sum("n").alias("n")).where(F.col("n") >= min_count).join(kept, "items", "left_semi").select("items", "n")
        level = written(level, "level")  # the next level reads it three times
        out.append(level)
        size += 1
    return _to_columns(reduce(DataFrame.unionByName, out), features)


def mine_growth(rows: DataFrame, features, min_count: float, max_len: int | None = None) -> DataFrame:
    """Pattern growth (MLlib's FP-growth). It cannot weight rows: a pattern of count n is repeated n times."""
    from pyspark.ml.fpm import FPGrowth

    if "n" in rows.columns and "n" not in features:
        chunk = F.explode(F.sequence(F.lit(0).cast("bigint"), F.floor((F.col("n") - 1) / F.lit(65536)).cast("bigint")))
        rows = rows.withColumn("_chunk", chunk)
        rows = rows.withColumn("_copy", F.explode(F.array_repeat(F.lit(True), F.least(F.lit(65536), F.col("n") - F.col("_chunk") * 65536).cast("int"))))
    items = itemise(rows, features).select("items")
    total = max(1, items.count())
    found = FPGrowth(itemsCol="items", minSupport=max(0.0, (min_count - 0.5) / total)).fit(items).freqItemsets
    found = found if max_len is None else found.where(F.size("items") <= max_len)
    return _to_columns(found.select("items", F.col("freq").alias("n")).where(F.col("n") >= min_count), features)


def mine_vertical(patterns: DataFrame, features, min_count: float) -> DataFrame:
    """Intersection of pattern-id sets; one task for each first feature's item (prefix class)."""
    import numpy as np

    features = list(features)
    dense = patterns.groupBy(*features).agg(F.sum("n").alias("n"))
    prefix = dense.select("*", F.explode(F.array(*(F.struct(F.lit(i).alias("f"), F.col(f).alias("v")) for i, f in enumerate(features)))).alias("p")).select(*features, "n", "p.f", "p.v")
    schema = pa.schema([*((f, pa.string()) for f in features), ("n", pa.int64())])

    def grow(key, table):
        first, value = key[0].as_py(), key[1].as_py()
        n = table.column("n").to_numpy()
        out = []
        item_rows = []
        for j in range(first + 1, len(features)):
            column = np.array(table.column(features[j]).to_pylist(), object)
            item_rows += [(j, v, column == v) for v in sorted(set(column))]

        def extend(chosen, mask, at):
            count = int(n[mask].sum())
            if count < min_count:
                return
            out.append(([chosen.get(f, FREE) for f in features], count))
            for k in range(at, len(item_rows)):
                j, v, own = item_rows[k]
                if features[j] not in chosen:
                    extend(chosen | {features[j]: v}, mask & own, k + 1)

        extend({features[first]: value}, np.ones(len(n), bool), 0)
        cols = [[r[0][i] for r in out] for i in range(len(features))] + [[r[1] for r in out]]
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema)], schema=schema)

    ddl = ", ".join(f"{f} string" for f in features) + ", n bigint"
    return with_length(prefix.groupBy("f", "v").applyInArrow(grow, ddl), features)


def mine_closed(itemsets: DataFrame, features) -> DataFrame:
    """Itemsets without a longer one of the same count that holds all their items. A set that is not closed
    has an extension by one item with its count, so every itemset is joined, on equal values, with the
    sets left when one of its items is freed: linear in itemsets x features."""
    freed = F.explode(F.array(*(F.struct(*((F.lit(FREE) if g == f else F.col(g)).alias(g) for g in features), (F.col(f) != FREE).alias("tested")) for f in features)))
    shorter = itemsets.select("n", freed.alias("s")).where("s.tested").select("n", *(f"s.{f}" for f in features))
    return itemsets.join(shorter.distinct(), ["n", *features], "left_anti").select(*itemsets.columns)
