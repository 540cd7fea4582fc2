"""Run queries beside their SQL and compare rows: python tests/compare.py SF_DIR [NAME...]."""

import sys
import time
from pathlib import Path

import duckdb

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def plain(v):
    return round(float(v), 6) if isinstance(v, float) else v


def rows_of(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(plain(r[i]) for i in order) for r in rows), key=lambda r: tuple((x is None, str(x)) for x in r)), sorted(columns)


def compare(spark, con, f, sql: str, sf_dir: str) -> str:
    """'' if both sides have the same rows, else what differs."""
    df = f(spark, sf_dir)
    got, names = rows_of(df.columns, df.collect())
    rel = con.sql(sql)
    want, other = rows_of(rel.columns, rel.fetchall())
    if names != other:
        return f"columns {names} against {other}"
    if got != want:
        odd = next((i for i, (a, b) in enumerate(zip(got, want, strict=False)) if a != b), min(len(got), len(want)))
        return f"{len(got)} rows against {len(want)}; first: {got[odd : odd + 1]} against {want[odd : odd + 1]}"
    return ""


if __name__ == "__main__":
    from pyspark.sql import SparkSession

    import __spark_entry__ as e

    spark = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "6g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    sf, names = sys.argv[1], sys.argv[2:]
    con, q, s = connect(sf), e.queries(), e.oracle_sql()
    for name in names or [n for n in q if n in s]:
        t = time.time()
        try:
            said = compare(spark, con, q[name], s[name], sf) if name in s else f"rows: {q[name](spark, sf).count()}"
        except Exception as x:
            said = f"{type(x).__name__}: {str(x)[:700]}"
        print(f"{'ok  ' if not said else 'BAD ' if name in s else '    '} {name} {time.time() - t:.1f} s {said}", flush=True)
