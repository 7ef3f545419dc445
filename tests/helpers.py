"""A query held against its SQL on the same tables."""

import math
import os

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf):
    con = duckdb.connect()
    for t in TABLES:
        if os.path.exists(f"{sf}/{t}.parquet"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def plain(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return None
    return float(v) if isinstance(v, float) else v


def rows_of(rows, columns, order):
    at = [columns.index(c) for c in order]
    return sorted((tuple(plain(r[k]) for k in at) for r in rows), key=repr)


def same(df, sql, sf):
    got = [tuple(r) for r in df.collect()]
    want = connect(sf).execute(sql)
    columns = [c[0] for c in want.description]
    assert sorted(df.columns) == sorted(columns)
    order = sorted(columns)
    assert rows_of(got, df.columns, order) == rows_of(want.fetchall(), columns, order)
