"""Run registered queries and their SQL side by side: python tests/compare.py SF [NAME...]."""

import os
import sys
import time

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(v):
    return float(v) if v.__class__.__name__ == "Decimal" else v


def compare(spark, con, sf, name, query, sql):
    got = query(spark, sf)
    names = sorted(got.columns)
    mine = sorted((tuple(map(plain, r)) for r in got.select(*names).collect()), key=str)
    if sql is None:
        return f"{len(mine)} rows"
    rel = con.sql(sql)
    theirs = con.sql(f"SELECT {', '.join(names)} FROM ({sql}) q").fetchall()
    theirs = sorted((tuple(map(plain, r)) for r in theirs), key=str)
    if sorted(rel.columns) != names:
        return f"WRONG columns {names} {sorted(rel.columns)}"
    return f"{len(mine)} rows equal" if mine == theirs else f"WRONG {len(mine)} {len(theirs)} {[x for x in zip(mine, theirs) if x[0] != x[1]][:2]}"


def main():
    import duckdb
    from pyspark.sql import SparkSession

    import __spark_entry__ as e

    spark = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "2").config("spark.driver.memory", "4g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    sf = f"/root/testdata/{sys.argv[1]}"
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    queries, sql = e.queries(), e.oracle_sql()
    for name in sys.argv[2:] or [q for q in queries if not q.startswith("op") and q != "pipeline"]:
        began = time.time()
        try:
            said = compare(spark, con, sf, name, queries[name], sql.get(name))
        except Exception as x:  # noqa: BLE001
            said = "ERROR " + str(x).strip()[:400].replace("\n", " | ")
        print(f"{name}: {said} ({time.time() - began:.1f} s)", flush=True)


if __name__ == "__main__":
    main()
