"""Compare queries with their oracles: python tests/verify.py SF_DIR [name-prefix ...]"""

import math
import os
import sys
import time

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(x):
    if isinstance(x, float):
        return None if math.isnan(x) else round(x, 9) + 0.0
    if isinstance(x, (list, tuple)):
        return tuple(map(plain, x))
    if type(x).__name__ == "Decimal":
        return float(x)
    return x


def compare(spark, con, f, sql, sf_dir):
    df = f(spark, sf_dir)
    cols = sorted(df.columns)
    rows = df.collect()
    mine = sorted((tuple(plain(r[c]) for c in cols) for r in rows), key=repr)
    rel = con.execute(sql)
    names = [c[0] for c in rel.description]
    assert sorted(names) == cols, (sorted(names), cols)
    at = [names.index(c) for c in cols]
    other = rel.fetchall()
    kind = lambda values: {type(v).__name__ for v in values if v is not None}
    for c, i in zip(cols, at):
        assert kind(r[c] for r in rows[:200]) == kind(r[i] for r in other[:200]), (c, kind(r[c] for r in rows[:200]), kind(r[i] for r in other[:200]))
    theirs = sorted((tuple(plain(r[i]) for i in at) for r in other), key=repr)
    assert len(mine) == len(theirs), (len(mine), len(theirs), mine[:3], theirs[:3])
    for a, b in zip(mine, theirs):
        for x, y in zip(a, b):
            if isinstance(x, float) and y is not None:
                assert abs(x - y) <= 2e-6 * max(1.0, abs(y)), (a, b)
            else:
                assert x == y, (a, b)
    return len(mine)


def open_tables(sf_dir):
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        p = f"{sf_dir}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return con


if __name__ == "__main__":
    os.environ["PYTHONPATH"] = ROOT
    from pyspark.sql import SparkSession

    import __spark_entry__ as e

    spark = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.driver.memory", "4g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    con, bad = open_tables(sys.argv[1]), 0
    for name, f in e.queries().items():
        if len(sys.argv) > 2 and not any(name.startswith(p) for p in sys.argv[2:]):
            continue
        if name.startswith("op") or name == "pipeline":
            continue
        began = time.time()
        try:
            n = compare(spark, con, f, e.oracle_sql()[name], sys.argv[1]) if name in e.oracle_sql() else f(spark, sys.argv[1]).count()
            print(f"ok   {name} {n} {time.time() - began:.1f}s", flush=True)
        except Exception as x:
            bad += 1
            print(f"FAIL {name}: {type(x).__name__} {str(x)[:600]}", flush=True)
    print("failed:", bad)
