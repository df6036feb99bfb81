"""Order-free comparison of a Spark result with a DuckDB one."""

import datetime
import math


def _plain(x):
    if x is None or isinstance(x, float) and math.isnan(x):
        return None
    if isinstance(x, bool):
        return x
    if isinstance(x, float):
        return int(x) if x == int(x) else x
    if isinstance(x, datetime.datetime):
        return x.replace(tzinfo=None).isoformat(" ")
    if isinstance(x, datetime.date):
        return x.isoformat()
    return x


def rows_of(df, cols):
    return sorted((tuple(_plain(r[c]) for c in cols) for r in df.collect()), key=repr)


def same(spark_df, con, sql):
    rel = con.sql(sql)
    cols = sorted(rel.columns)
    assert sorted(spark_df.columns) == cols
    at = [rel.columns.index(c) for c in cols]
    want = sorted((tuple(_plain(r[i]) for i in at) for r in rel.fetchall()), key=repr)
    got = rows_of(spark_df, cols)
    assert len(got) == len(want)
    assert got == want
