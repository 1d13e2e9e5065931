"""Runs a query in Spark and its SQL equivalent in DuckDB and compares the rows, in any order."""

import datetime
import decimal
import glob
import math
import os

import duckdb


def _plain(v):
    if isinstance(v, decimal.Decimal):
        v = float(v)
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 5) + 0.0
    if isinstance(v, datetime.datetime | datetime.date):
        return str(v)
    return float(v) if isinstance(v, int) and not isinstance(v, bool) else v


def connect(sf):
    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return con


def same(spark, con, query, sql, sf):
    df = query(spark, sf)
    names = sorted(df.columns)
    result = con.execute(sql)
    columns = [c[0] for c in result.description]
    assert names == sorted(columns)
    at = [columns.index(c) for c in names]
    mine = sorted((tuple(_plain(r[c]) for c in names) for r in df.collect()), key=repr)
    theirs = sorted((tuple(_plain(r[i]) for i in at) for r in result.fetchall()), key=repr)
    assert mine == theirs
