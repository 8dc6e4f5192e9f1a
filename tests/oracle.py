"""Compares a query's rows with its SQL's, as bags."""

import glob
import os
from collections import Counter
from decimal import Decimal

import duckdb

SF = "/root/testdata/sf0.01"


def views(sf=SF):
    con = duckdb.connect()
    for path in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(path)[:-8]} AS SELECT * FROM '{path}'")
    return con


def plain(v):
    if isinstance(v, Decimal):
        return v.normalize() + 0
    if isinstance(v, float):
        return round(v, 6)
    return v


def same(df, sql, con):
    names = sorted(df.columns)
    got = Counter(tuple(plain(v) for v in r) for r in df.select(*names).collect())
    rel = con.execute(sql)
    have = [d[0] for d in rel.description]
    assert sorted(have) == names, (have, names)
    place = [have.index(n) for n in names]
    want = Counter(tuple(plain(r[i]) for i in place) for r in rel.fetchall())
    assert got == want, (sum(got.values()), sum(want.values()), list((got - want).items())[:3], list((want - got).items())[:3])
    return sum(got.values())
