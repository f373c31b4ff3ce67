"""Runs a query and its SQL over the same tables."""

import datetime
import glob
import math

import duckdb


def _plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 5) + 0.0
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    return v


def _rows(columns, rows):
    order = sorted(range(len(columns)), key=columns.__getitem__)
    return [columns[i] for i in order], sorted(str([_plain(r[i]) for i in order]) for r in rows)


def from_sql(sql, sf_dir):
    con = duckdb.connect()
    for path in glob.glob(f"{sf_dir}/*.parquet"):
        con.execute(f"CREATE VIEW {path.split('/')[-1][:-8]} AS SELECT * FROM '{path}'")
    rel = con.sql(sql)
    return _rows(list(rel.columns), rel.fetchall())


def from_spark(df):
    return _rows(df.columns, [tuple(r) for r in df.collect()])
