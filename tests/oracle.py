"""Comparison of a Spark result with DuckDB SQL on the same tables, order left out."""

import glob
import os

import duckdb


def connect(sf_dir):
    con = duckdb.connect()
    for p in glob.glob(f"{sf_dir}/*.parquet"):
        con.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return con


def rows(values, names):
    def plain(v):
        if v is None or v != v:
            return "null"
        if isinstance(v, bool):
            return str(v)
        try:
            return repr(float(v))
        except (TypeError, ValueError):
            return str(v)

    return sorted(tuple(plain(r[n]) for n in sorted(names)) for r in values)


def same(df, con, sql):
    names = df.columns
    result = con.execute(sql)
    other = [c[0] for c in result.description]
    assert sorted(names) == sorted(other)
    found = [dict(zip(other, r, strict=True)) for r in result.fetchall()]
    assert rows([r.asDict() for r in df.collect()], names) == rows(found, names)
