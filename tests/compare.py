"""Runs registered queries beside their SQL in DuckDB and compares the rows."""

from __future__ import annotations

import math
import os
import sys
import time

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connection(sf_dir: str):
    import duckdb

    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        path = f"{sf_dir}/{t}.parquet"
        path += "/*.parquet" if os.path.isdir(path) else ""
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}'")
    return con


def _cell(x):
    if isinstance(x, float):
        return None if math.isnan(x) else round(x, 9) + 0.0
    if isinstance(x, int) and not isinstance(x, bool):
        return float(x) if abs(x) < 2**53 else x
    if hasattr(x, "isoformat"):
        return x.isoformat()
    return x


def rows(columns, data):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return [columns[i] for i in order], sorted((tuple(_cell(r[i]) for i in order) for r in data), key=str)


def differ(df, con, sql):
    """None where equal, else a short account of the difference."""
    a = rows(df.columns, [tuple(r) for r in df.collect()])
    got = con.execute(sql)
    b = rows([c[0] for c in got.description], got.fetchall())
    if a[0] != b[0]:
        return f"columns {a[0]} and {b[0]}"
    if a[1] != b[1]:
        x, y = set(a[1]), set(b[1])
        return f"{len(a[1])} and {len(b[1])} rows; only here {sorted(x - y, key=str)[:3]}, only there {sorted(y - x, key=str)[:3]}"
    return None


if __name__ == "__main__":
    sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    from pyspark.sql import SparkSession

    import __spark_entry__ as E

    d = os.environ.get("SF_DIR", "/root/testdata/sf0.01")
    spark = SparkSession.builder.master("local[" + os.environ.get("CPUS", "8") + "]").config("spark.sql.shuffle.partitions", os.environ.get("CPUS", "8")).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    con, sql, bad = connection(d), E.oracle_sql(), 0
    for name, run in E.queries().items():
        if len(sys.argv) > 1 and not any(a in name for a in sys.argv[1:]) or len(sys.argv) == 1 and (name.startswith("op") or name == "pipeline"):
            continue
        t = time.time()
        try:
            df = run(spark, d)
            what = differ(df, con, sql[name]) if name in sql else f"rows only: {df.count()}"
        except Exception as e:  # noqa: BLE001  report and go on
            causes = [x for x in str(e).splitlines() if x.startswith("Caused by")]
            what = f"{type(e).__name__}: {str(e)[:400]} {' '.join(causes)[:600]}"
        bad += bool(what) and not what.startswith("rows only")
        print(name, "ok" if what is None else what, f"{time.time() - t:.1f}s", flush=True)
    print("different:", bad)
