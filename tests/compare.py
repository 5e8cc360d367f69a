"""Side-by-side run of registered queries and their DuckDB SQL: python tests/compare.py SF NAME..."""

import os
import sys
import time

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sf_dir: str):
    con = duckdb.connect()
    for t in TABLES:
        p = f"{sf_dir}/{t}.parquet"
        con.execute(f"create view {t} as select * from '{p if os.path.isfile(p) else p + '/*.parquet'}'")
    return con


def plain(v):
    if isinstance(v, float):
        return round(v, 6)
    if hasattr(v, "asDict"):
        return str(sorted((k, plain(x)) for k, x in v.asDict().items()))
    if isinstance(v, dict):
        return str(sorted((k, plain(x)) for k, x in v.items()))
    if isinstance(v, (list, tuple)):
        return str([plain(x) for x in v])
    return v


def compare(spark, name: str, sf_dir: str) -> str:
    import __spark_entry__ as e

    began = time.time()
    df = e.queries()[name](spark, sf_dir)
    cols = sorted(df.columns)
    got = sorted((repr(tuple(plain(r[c]) for c in cols)) for r in df.collect()))
    took, began = time.time() - began, time.time()
    sql = e.oracle_sql().get(name)
    if not sql:
        return f"{name}: rows {len(got)}, {took:.1f} s, no SQL"
    rel = duck(sf_dir).sql(sql)
    names = list(rel.columns)
    if sorted(names) != cols:
        return f"{name}: COLUMNS {cols} against {sorted(names)}"
    at = [names.index(c) for c in cols]
    want = sorted(repr(tuple(plain(r[i]) for i in at)) for r in rel.fetchall())
    bad = [sorted(set(got) - set(want))[:3], sorted(set(want) - set(got))[:3]]
    verdict = "equal" if got == want else f"DIFFERENT {len(got)} {len(want)} {bad}"
    return f"{name}: {verdict}, rows {len(got)}, {took:.1f} s, SQL {time.time() - began:.1f} s"


if __name__ == "__main__":
    sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    from pyspark.sql import SparkSession

    session = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").getOrCreate()
    session.sparkContext.setLogLevel("ERROR")
    import __spark_entry__

    for query in sys.argv[2:] or sorted(__spark_entry__.queries()):
        try:
            print(compare(session, query, f"/root/testdata/sf{sys.argv[1]}"), flush=True)
        except Exception as error:
            print(f"{query}: ERROR {str(error)[:1500]}", flush=True)
