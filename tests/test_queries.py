"""Every query of the engine against its oracle, on the smallest tables."""

import datetime
import decimal

import pytest

from tierfold.queries import ORACLES, QUERIES


def plain(v):
    if isinstance(v, datetime.datetime) and v.time() == datetime.time(0):
        return v.date()
    if isinstance(v, decimal.Decimal):
        return int(v) if v == int(v) else float(v)
    return v


def rows_of(names, rows):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted(repr(tuple(plain(r[i]) for i in order)) for r in rows)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_oracle(name, spark, sf, duck):
    df = QUERIES[name](spark, sf)
    want = duck.execute(ORACLES[name])
    names = [d[0] for d in want.description]
    assert sorted(names) == sorted(df.columns)
    assert rows_of(df.columns, df.collect()) == rows_of(names, want.fetchall())


def test_all_oracles_have_queries():
    assert set(ORACLES) <= set(QUERIES)
