"""Compare queries with their oracles: python tests/oracle_compare.py SF_DIR [NAME...]"""

from __future__ import annotations

import sys
import time
import traceback
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))

import duckdb  # noqa: E402
import pandas as pd  # noqa: E402

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    con.execute("set timezone = 'UTC'")
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


def canon(df: pd.DataFrame) -> list[tuple]:
    def cell(x):
        if x is None or x is pd.NA or x is pd.NaT or (isinstance(x, float) and x != x):
            return "~"
        if isinstance(x, float):
            return repr(int(x)) if x == int(x) and abs(x) < 1e15 else f"{x:.9g}"
        return str(x)

    df = df[sorted(df.columns)]
    return sorted(tuple(cell(x) for x in row) for row in df.astype(object).itertuples(index=False))


def compare(got: pd.DataFrame, want: pd.DataFrame) -> str:
    if sorted(got.columns) != sorted(want.columns):
        return f"columns {sorted(got.columns)} against {sorted(want.columns)}"
    a, b = canon(got), canon(want)
    if len(a) != len(b):
        return f"{len(a)} rows against {len(b)}"
    bad = [(x, y) for x, y in zip(a, b) if x != y]
    return f"{len(bad)} of {len(a)} rows differ, first {bad[0]}" if bad else ""


def main(sf_dir: str, names: list[str]) -> int:
    import __spark_entry__ as E
    from pyspark.sql import SparkSession

    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    con, qs, sql, bad = connect(sf_dir), E.queries(), E.oracle_sql(), 0
    picked = [n for n in qs if not names or any(n == x or (x.endswith("*") and n.startswith(x[:-1])) for x in names)]
    for n in picked:
        t = time.time()
        try:
            got = qs[n](spark, sf_dir).toPandas()
            s = time.time() - t
            why = compare(got, con.execute(sql[n]).df()) if n in sql else "(no oracle)" if len(got.columns) else "no columns"
            if not len(got):
                why += " EMPTY"
        except Exception as e:
            s, why, got = time.time() - t, f"{type(e).__name__}: {str(e)[:500]}", []
            if "-v" in sys.argv:
                traceback.print_exc()
        if why and why != "(no oracle)":
            bad += 1
            print(f"BAD {n} {s:.1f}s: {why}", flush=True)
        elif s > 6:
            print(f"slow {n} {s:.1f}s {len(got)}", flush=True)
    print(f"{len(picked)} queries, {bad} bad", flush=True)
    return bad


if __name__ == "__main__":
    sys.exit(main(sys.argv[1], [x for x in sys.argv[2:] if x != "-v"]) > 0)
