"""Runs queries beside their DuckDB twins: python tests/compare.py SF_DIR [NAME...]"""

import math
import sys
import time
from pathlib import Path

import duckdb

sys.path.insert(0, str(Path(__file__).parents[1]))


def connect(sf_dir):
    con = duckdb.connect()
    for p in Path(sf_dir).glob("*.parquet"):
        con.execute(f"CREATE VIEW {p.stem} AS SELECT * FROM read_parquet('{p}')")
    con.execute("SET TimeZone = 'UTC'")
    return con


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else f"{v:.6g}"
    if hasattr(v, "as_tuple"):
        return f"{float(v):.6g}"
    if hasattr(v, "isoformat"):
        return v.isoformat()
    return repr(v)


def rows_of(columns, rows):
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    return [columns[k] for k in order], sorted(tuple(plain(r[k]) for k in order) for r in rows)


def compare(spark, con, name, query, oracle, sf_dir):
    """None if alike, else what differs."""
    df = query(spark, sf_dir)
    got = rows_of(df.columns, [tuple(r) for r in df.collect()])
    cur = con.execute(oracle)
    want = rows_of([c[0] for c in cur.description], cur.fetchall())
    if got[0] != want[0]:
        return f"columns {got[0]} and {want[0]}"
    if got[1] != want[1]:
        a, b = set(got[1]), set(want[1])
        return f"{len(got[1])} and {len(want[1])} rows; only here {sorted(a - b)[:3]}, only there {sorted(b - a)[:3]}"
    return None


def main():
    from pyspark.sql import SparkSession

    import __spark_entry__ as entry

    sf_dir, names = sys.argv[1], sys.argv[2:]
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "6g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    con, queries, oracles = connect(sf_dir), entry.queries(), entry.oracle_sql()
    for name in names or queries:
        for full in [q for q in queries if q == name or name.endswith("*") and q.startswith(name[:-1])]:
            began = time.time()
            try:
                if full in oracles:
                    said = compare(spark, con, full, queries[full], oracles[full], sf_dir) or "same"
                else:
                    said = f"{queries[full](spark, sf_dir).count()} rows, no twin"
            except Exception as e:
                said = "ERROR " + str(e).split("JVM stacktrace")[0][-700:]
            print(f"{full}: {said} ({time.time() - began:.1f} s)", flush=True)


if __name__ == "__main__":
    main()
