"""Compare a query with its SQL on the same tables."""

import glob
import math
import os

import duckdb


def views(sf):
    con = duckdb.connect()
    for path in glob.glob(f"{sf}/*.parquet"):
        name = os.path.basename(path).split(".")[0]
        source = f"{path}/*.parquet" if os.path.isdir(path) else path
        con.execute(f"create view {name} as select * from '{source}'")
    return con


def same(got, sql, sf, places=9):
    names = sorted(got.columns)
    con = views(sf)
    found = con.execute(sql)
    columns = [x[0] for x in found.description]
    assert sorted(columns) == names, (sorted(columns), names)
    order = [columns.index(n) for n in names]
    tidy = lambda x: round(x, places) if isinstance(x, float) and math.isfinite(x) else x
    theirs = sorted((tuple(tidy(r[k]) for k in order) for r in found.fetchall()), key=repr)
    ours = sorted((tuple(tidy(r[n]) for n in names) for r in got.collect()), key=repr)
    assert len(ours) == len(theirs), (len(ours), len(theirs))
    for a, b in zip(ours, theirs):
        assert a == b, (names, a, b)
    return len(ours)
