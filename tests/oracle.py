"""Compares registered queries with their SQL run by DuckDB on the same tables: python tests/oracle.py [--sf DIR] NAME..."""

from __future__ import annotations

import glob
import math
import os
import sys
import time
from collections import Counter

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    con.execute("SET timezone='UTC'")
    for t in TABLES:
        path = f"{sf_dir}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{path + '/*.parquet' if os.path.isdir(path) else path}')")
    return con


def plain(v):
    """A value in a form that both engines share."""
    if isinstance(v, float):
        return "nan" if math.isnan(v) else float(f"{v:.9g}") + 0.0
    if isinstance(v, (list, tuple)):
        return tuple(plain(x) for x in v)
    if isinstance(v, dict):
        return tuple((k, plain(x)) for k, x in v.items())
    if hasattr(v, "asDict"):
        return tuple((k, plain(x)) for k, x in v.asDict().items())
    if type(v).__name__ == "Decimal":
        return float(v)
    if isinstance(v, (bytes, bytearray)):
        return bytes(v)
    return v


def compare(df, con, sql: str) -> str | None:
    """None if equal as bags of rows, else what differs."""
    names = sorted(df.columns)
    mine = Counter(tuple(plain(r[n]) for n in names) for r in df.select(*[f"`{n}`" for n in names]).collect())
    cur = con.execute(sql)
    theirs_names = [c[0] for c in cur.description]
    if sorted(theirs_names) != names:
        return f"columns {names} against {sorted(theirs_names)}"
    order = [theirs_names.index(n) for n in names]
    theirs = Counter(tuple(plain(r[i]) for i in order) for r in cur.fetchall())
    if mine == theirs:
        return None
    a, b = mine - theirs, theirs - mine
    return f"{sum(mine.values())} rows against {sum(theirs.values())}; only here {sum(a.values())}: {list(a)[:2]}; only in SQL {sum(b.values())}: {list(b)[:2]}"


def session(cpus: int = int(os.environ.get("TEST_CPUS", "8"))):
    from pyspark.sql import SparkSession

    return (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false")
        .config("spark.driver.memory", os.environ.get("TEST_MEMORY", "8g")).config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )


if __name__ == "__main__":
    sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    import __spark_entry__ as e

    args = sys.argv[1:]
    sf = args.pop(1) if args[:1] == ["--sf"] else "/root/testdata/sf0.01"
    args = args[1:] if args[:1] == ["--sf"] else args
    queries, sql = e.queries(), e.oracle_sql()
    spark = session()
    spark.sparkContext.setLogLevel("ERROR")
    con = connect(sf)
    bad = 0
    for name in [n for n in queries if not args or any(glob.fnmatch.fnmatch(n, a) for a in args)]:
        t = time.time()
        try:
            df = queries[name](spark, sf)
            said = compare(df, con, sql[name]) if name in sql else f"(no SQL) {df.count()} rows"
        except Exception as x:
            said = f"{type(x).__name__}: {str(x)[:1500]}"
        bad += said is not None and not said.startswith("(no SQL)")
        print(f"{'ok' if said is None else said} | {name} | {time.time() - t:.1f} s", flush=True)
    print("failed", bad)
