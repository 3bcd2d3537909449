"""Comparing rows of two engines."""

from decimal import Decimal


def plain(v):
    if isinstance(v, Decimal):
        return repr(int(v)) if v == int(v) else repr(float(v))
    return repr(v)


def rows_of(df):
    cols = sorted(df.columns)
    return sorted(tuple(plain(r[c]) for c in cols) for r in df.collect())


def sql_rows(con, sql, columns):
    rel = con.sql(sql)
    at = [rel.columns.index(c) for c in sorted(columns)]
    return sorted(tuple(plain(r[i]) for i in at) for r in rel.fetchall())
