"""Rows of a Spark query against rows of its SQL twin."""

import os

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str):
    c = duckdb.connect()
    for name in TABLES:
        p = f"{sf_dir}/{name}.parquet"
        c.execute(f"create view {name} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


def value(v):
    return "nan" if isinstance(v, float) and v != v else repr(v) if isinstance(v, float) else str(v)


def rows_of(df) -> list:
    names = sorted(df.columns)
    return [names] + sorted(tuple(value(r[n]) for n in names) for r in df.collect())


def sql_rows(c, sql: str) -> list:
    got = c.execute(sql)
    names = [x[0] for x in got.description]
    order = sorted(range(len(names)), key=names.__getitem__)
    return [sorted(names)] + sorted(tuple(value(r[k]) for k in order) for r in got.fetchall())
