"""Runs registered queries beside their SQL: ``python tests/verify.py [DIR] [NAME PREFIX...]``."""

import math
import os
import sys
import time

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT


def normal(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 5) + 0.0
    return v


def compare(spark, name, query, sql, sf_dir):
    import duckdb

    df = query(spark, sf_dir)
    names = sorted(df.columns)
    got = sorted((tuple(str(normal(r[n])) for n in names) for r in df.collect()))
    if sql is None:
        return f"{len(got)} rows, no SQL"
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    r = c.execute(sql)
    own = [d[0] for d in r.description]
    if sorted(own) != names:
        return f"DIFFERENT columns {sorted(own)} {names}"
    want = sorted(tuple(str(normal(row[own.index(n)])) for n in names) for row in r.fetchall())
    if got == want:
        return f"{len(got)} rows equal"
    return f"DIFFERENT {len(got)} {len(want)} first {next(((a, b) for a, b in zip(got, want) if a != b), None)}"


if __name__ == "__main__":
    import __spark_entry__ as entry
    from pyspark.sql import SparkSession

    sf_dir = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.001"
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "6g").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    bad = 0
    for name, query in entry.queries().items():
        if sys.argv[2:] and not any(name.startswith(p) for p in sys.argv[2:]):
            continue
        began = time.time()
        try:
            said = compare(spark, name, query, entry.oracle_sql().get(name), sf_dir)
        except Exception as e:
            said = f"FAILED {type(e).__name__} {str(e)[:300]}"
        bad += "DIFFERENT" in said or "FAILED" in said
        print(f"{name}: {said} ({time.time() - began:.1f} s)", flush=True)
    sys.exit(bool(bad))
