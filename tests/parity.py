"""Runs registered queries against their SQL twins: python tests/parity.py DIR [NAME-PREFIX...]"""

import math
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows_of(frame) -> list:
    def cell(x):
        if x is None or (isinstance(x, float) and math.isnan(x)) or str(x) in ("NaT", "<NA>", "nan"):
            return "null"
        if isinstance(x, bool) or type(x).__name__ == "bool_":
            return str(bool(x))
        try:
            return f"{float(x):.6f}" if not isinstance(x, str) else x
        except (TypeError, ValueError):
            return str(x)

    frame = frame[sorted(frame.columns)]
    return sorted(tuple(map(cell, r)) for r in frame.itertuples(index=False, name=None))


def compare(spark, con, fn, sql, sf_dir):
    got = fn(spark, sf_dir).toPandas()
    if sql is None:
        return len(got), None
    want = con.sql(sql).df()
    if sorted(got.columns) != sorted(want.columns):
        return len(got), f"columns {sorted(got.columns)} != {sorted(want.columns)}"
    a, b = rows_of(got), rows_of(want)
    return len(got), None if a == b else f"{len(a)} and {len(b)} rows; " + str([x for x in zip(a, b) if x[0] != x[1]][:2])


def connect(sf_dir):
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


if __name__ == "__main__":
    from pyspark.sql import SparkSession

    import __spark_entry__ as entry

    spark = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    con, bad, sqls = connect(sys.argv[1]), 0, entry.oracle_sql()
    for name, fn in entry.queries().items():
        if len(sys.argv) > 2 and not name.startswith(tuple(sys.argv[2:])):
            continue
        began = time.time()
        try:
            n, why = compare(spark, con, fn, sqls.get(name), sys.argv[1])
        except Exception as e:
            n, why = -1, f"{type(e).__name__}: {str(e)[:400]}"
        bad += why is not None
        print(f"{name} {n} rows {time.time() - began:.1f}s {'rows only' if name not in sqls else 'ok' if why is None else ''}{'' if why is None else 'BAD ' + why}", flush=True)
    print("bad:", bad)
