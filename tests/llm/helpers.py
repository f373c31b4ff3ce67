"""Runs an oracle in DuckDB over the same tables."""

import glob

import duckdb


def oracle(sql, sf_dir):
    con = duckdb.connect()
    for path in glob.glob(f"{sf_dir}/*.parquet"):
        con.execute(f"CREATE VIEW {path.split('/')[-1][:-8]} AS SELECT * FROM '{path}'")
    rel = con.sql(sql)
    return sorted(map(str, (dict(sorted(zip(rel.columns, r, strict=True))) for r in rel.fetchall())))


def rows_of(df):
    return sorted(str(dict(sorted(r.asDict().items()))) for r in df.collect())
