"""Comparison of a query with its SQL, without regard to order."""

import math
from collections import Counter


def plain(v):
    if isinstance(v, float) and math.isnan(v):
        return "nan"
    return v


def assert_same(df, con, sql):
    found = con.execute(sql)
    names = [c[0] for c in found.description]
    assert sorted(df.columns) == sorted(names)
    order = sorted(names)
    want = Counter(tuple(plain(r[names.index(c)]) for c in order) for r in found.fetchall())
    got = Counter(tuple(plain(r[c]) for c in order) for r in df.collect())
    assert got == want, (list((got - want))[:3], list((want - got))[:3])
