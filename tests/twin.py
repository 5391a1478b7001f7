"""Run queries beside their SQL twins: python tests/twin.py DIR [NAME...]"""

from __future__ import annotations

import os
import sys
import time

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    con.execute("SET threads = 4")
    for t in TABLES:
        path = f"{sf_dir}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{path + '/*.parquet' if os.path.isdir(path) else path}')")
    return con


def rows(frame) -> list[tuple]:
    import pandas as pd

    frame = frame[sorted(frame.columns)]

    def cell(v):
        if v is None or (not hasattr(v, "__len__") and pd.isna(v)):
            return ""
        return f"{float(v):.5f}" if isinstance(v, (int, float)) or hasattr(v, "dtype") and not hasattr(v, "__len__") else str(v)

    return sorted(tuple(cell(v) for v in r) for r in frame.astype(object).itertuples(index=False))


def compare(spark, sf_dir: str, f, sql: str, con=None) -> str:
    """'' if both give the same rows and columns, else what differs."""
    a, b = f(spark, sf_dir).toPandas(), (con or duck(sf_dir)).execute(sql).df()
    if sorted(a.columns) != sorted(b.columns):
        return f"columns {sorted(a.columns)} and {sorted(b.columns)}"
    x, y = rows(a), rows(b)
    if len(x) != len(y):
        return f"{len(x)} and {len(y)} rows"
    unlike = [(p, q) for p, q in zip(x, y, strict=True) if p != q]
    return f"{len(unlike)} of {len(x)} rows differ: {unlike[0]}" if unlike else ""


def main() -> None:
    sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    import __spark_entry__ as e
    from conftest import session

    spark, sf_dir, names = session(), sys.argv[1], sys.argv[2:]
    con, oracles = duck(sf_dir), e.oracle_sql()
    for name, f in e.queries().items():
        if names and not any(name.startswith(n) for n in names):
            continue
        t = time.time()
        try:
            said = compare(spark, sf_dir, f, oracles[name], con) if name in oracles else f"no twin, {f(spark, sf_dir).count()} rows"
        except Exception as x:
            said = f"{type(x).__name__}: {str(x)[:600]}"
        print(f"{name:28} {time.time() - t:6.1f} s  {said or 'equal'}", flush=True)


if __name__ == "__main__":
    main()
