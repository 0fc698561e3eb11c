"""Compare a Spark result with DuckDB on the same Parquet tables."""

from __future__ import annotations

import math
import os

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sf_dir: str):
    con = duckdb.connect()
    for t in TABLES:
        path = f"{sf_dir}/{t}.parquet"
        path = f"{path}/*.parquet" if os.path.isdir(path) else path
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{path}')")
    return con


def canon(value):
    if isinstance(value, bool):
        return f"b{int(value)}"
    if isinstance(value, float):
        return "nan" if math.isnan(value) else f"{value:.9g}"
    if value is None or isinstance(value, (int, str)):
        return str(value)
    if isinstance(value, (list, tuple)):
        return "[" + ",".join(map(canon, value)) + "]"
    if hasattr(value, "asDict"):
        return canon(value.asDict())
    if isinstance(value, dict):
        return "{" + ",".join(f"{k}:{canon(v)}" for k, v in sorted(value.items())) + "}"
    return str(value) if not hasattr(value, "__float__") else f"{float(value):.9g}"


def rows_of_spark(df):
    names = sorted(df.columns)
    return names, sorted(tuple(canon(r[n]) for n in names) for r in df.collect())


def rows_of_duck(con, sql):
    cur = con.execute(sql)
    names = [d[0] for d in cur.description]
    order = sorted(range(len(names)), key=lambda i: names[i])
    return [names[i] for i in order], sorted(tuple(canon(r[i]) for i in order) for r in cur.fetchall())


def assert_equal(df, sf_dir, sql):
    got, want = rows_of_spark(df), rows_of_duck(duck(sf_dir), sql)
    assert got[0] == want[0], (got[0], want[0])
    odd = [(a, b) for a, b in zip(got[1], want[1]) if a != b][:3]
    assert len(got[1]) == len(want[1]) and not odd, (len(got[1]), len(want[1]), odd)
