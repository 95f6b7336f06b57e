"""Spark results against SQL results, as sorted, typed rows."""

from __future__ import annotations

import os

import duckdb
import pandas as pd

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str) -> duckdb.DuckDBPyConnection:
    c = duckdb.connect()
    c.execute("SET TimeZone='UTC'")
    for t in TABLES:
        p = f"{sf_dir}/{t}.parquet"
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


def rows(frame) -> list[tuple]:
    frame = frame[sorted(frame.columns)]
    out = []
    for r in frame.itertuples(index=False):
        out.append(tuple(None if pd.isna(x) else float(x) if isinstance(x, float) or "float" in type(x).__name__ else int(x) if "int" in type(x).__name__ and not isinstance(x, bool) else bool(x) if "bool" in type(x).__name__ else str(x) for x in r))
    return sorted(out, key=lambda r: tuple((x is None, str(type(x)), x) for x in r))


def difference(spark_df, con, sql: str) -> str:
    a, b = spark_df.toPandas(), con.execute(sql).df()
    if sorted(a.columns) != sorted(b.columns):
        return f"columns {sorted(a.columns)} / {sorted(b.columns)}"
    if len(a) != len(b):
        return f"rows {len(a)} / {len(b)}"
    x, y = rows(a), rows(b)
    bad = [(p, q) for p, q in zip(x, y, strict=True) if p != q]
    return f"{len(bad)} of {len(x)} rows, first {bad[0]}" if bad else ""
