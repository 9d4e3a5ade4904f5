"""Rows of a Spark query against rows of its SQL, order aside."""

import decimal
import math


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else v if math.isinf(v) else round(v, 9)
    if isinstance(v, decimal.Decimal):
        return round(float(v), 6)
    if isinstance(v, (list, tuple)):
        return tuple(plain(x) for x in v)
    return v


def rows_of(df):
    cols = sorted(df.columns)
    return cols, sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=str)


def rows_of_sql(duck, sql):
    r = duck.execute(sql)
    names = [d[0] for d in r.description]
    cols = sorted(names)
    at = [names.index(c) for c in cols]
    return cols, sorted((tuple(plain(row[i]) for i in at) for row in r.fetchall()), key=str)
