"""Runs registered queries and their SQL side by side: python tests/oracle.py SF NAME..."""

import math
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(v):
    if v is None:
        return "null"
    if isinstance(v, bool):
        return int(v)
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 6)
    return int(v) if hasattr(v, "as_integer_ratio") and not isinstance(v, int) and v == int(v) else v


def rows_of(names, rows):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return [names[i] for i in order], sorted((tuple(str(plain(r[i])) for i in order) for r in rows))


def compare(spark, con, f, sql, sf_dir):
    df = f(spark, sf_dir)
    a = rows_of(df.columns, [tuple(r) for r in df.collect()])
    got = con.execute(sql)
    b = rows_of([c[0] for c in got.description], got.fetchall())
    return a == b, a, b


def connect(sf_dir):
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    return con


if __name__ == "__main__":
    from pyspark.sql import SparkSession

    import __spark_entry__ as e

    spark = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    d = f"/root/testdata/{sys.argv[1]}"
    con, q, o = connect(d), e.queries(), e.oracle_sql()
    for name in sys.argv[2:] or sorted(q):
        t = time.time()
        try:
            if name in o:
                ok, a, b = compare(spark, con, q[name], o[name], d)
                print(name, "OK" if ok else f"DIFFERS {a[0]} {b[0]} {len(a[1])} {len(b[1])} {a[1][:2]} {b[1][:2]}", len(a[1]), f"{time.time() - t:.1f}s", flush=True)
            else:
                print(name, "rows", q[name](spark, d).count(), f"{time.time() - t:.1f}s", flush=True)
        except Exception as x:
            print(name, "FAILED", str(x)[:400].replace("\n", " "), flush=True)
        spark.catalog.clearCache()
