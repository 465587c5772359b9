"""Rows of a query and of its SQL in DuckDB, made comparable."""

import os

import duckdb
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connection(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        p = f"{sf_dir}/{t}.parquet"
        con.sql(f"create view {t} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return con


def plain(rows):
    return sorted(tuple(str(round(x, 9)) if isinstance(x, float) else str(x) for x in r) for r in rows)


def same(df, con, sql):
    cols = sorted(df.columns)
    got = con.sql(sql)
    assert sorted(got.columns) == cols
    quoted = ", ".join(f'"{c}"' for c in cols)
    want = con.sql(f"select {quoted} from ({sql})").fetchall()
    assert plain(tuple(r) for r in df.select(*[F.col(c) for c in cols]).collect()) == plain(want)
