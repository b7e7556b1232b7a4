"""Hold a query's rows against DuckDB's."""

import math
import os

import duckdb

from kbmatch.plans.fixtures import TABLES


def canon(v):
    import datetime
    import decimal

    if isinstance(v, float):
        return None if math.isnan(v) else float(f"{v:.9g}")
    if isinstance(v, decimal.Decimal):
        return float(v)
    if isinstance(v, (list, tuple)):
        return tuple(canon(x) for x in v)
    return v.replace(tzinfo=None).isoformat() if isinstance(v, datetime.datetime) else v


def same(spark, folder, make, sql):
    frame = make(spark, folder)
    columns = sorted(frame.columns)
    ours = sorted((tuple(canon(r[c]) for c in columns) for r in frame.collect()), key=repr)
    duck = duckdb.connect()
    for t in TABLES:
        path = f"{folder}/{t}.parquet"
        duck.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{path + '/*.parquet' if os.path.isdir(path) else path}')")
    got = duck.execute(sql)
    names = [x[0] for x in got.description]
    assert sorted(names) == columns
    at = [names.index(c) for c in columns]
    theirs = sorted((tuple(canon(r[i]) for i in at) for r in got.fetchall()), key=repr)
    assert ours == theirs
