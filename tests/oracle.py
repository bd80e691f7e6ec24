"""Compares a query with its SQL in DuckDB, as multisets of rows."""

import math
import os

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sf_dir, sql):
    con = duckdb.connect()
    for t in TABLES:
        p = f"{sf_dir}/{t}.parquet"
        con.execute(f"create view {t} as select * from read_parquet('{p + '/*.parquet' if os.path.isdir(p) else p}')")
    r = con.execute(sql)
    return [d[0] for d in r.description], r.fetchall()


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else float(f"{v:.9g}")
    return [plain(x) for x in v] if isinstance(v, (list, tuple)) else v


def rows(names, data):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted((tuple(plain(r[i]) for i in order) for r in data), key=repr)


def assert_same(df, sf_dir, sql):
    names, data = duck(sf_dir, sql)
    assert sorted(names) == sorted(df.columns)
    ours = rows(df.columns, [tuple(r) for r in df.collect()])
    theirs = rows(names, data)
    assert len(ours) == len(theirs)
    bad = [(a, b) for a, b in zip(ours, theirs) if a != b]
    assert not bad, bad[:3]
