"""Every query that SQL can express against DuckDB, on the smallest tables."""

from __future__ import annotations

import math

import pytest

from weighted_sketch import oracles, queries

Q, O = queries.queries(), oracles.oracle_sql()


def norm(v):
    if v is None or isinstance(v, bool):
        return v
    if isinstance(v, float):
        return None if math.isnan(v) else float(f"{v:.8g}")
    return v if isinstance(v, int) else str(v)


def rows_of(names, rows, cols):
    at = [names.index(c) for c in cols]
    return sorted((tuple(norm(r[i]) for i in at) for r in rows), key=lambda r: tuple((x is None, str(x)) for x in r))


def close(a, b):
    return a == b or (isinstance(a, (int, float)) and isinstance(b, (int, float)) and math.isclose(a, b, rel_tol=1e-6, abs_tol=1e-6))


@pytest.mark.parametrize("name", sorted(O))
def test_query_matches_sql(spark, sf, duck, name):
    df = Q[name](spark, sf)
    cols = sorted(df.columns)
    got = rows_of(df.columns, df.collect(), cols)
    res = duck.execute(O[name])
    names = [d[0] for d in res.description]
    assert sorted(names) == cols
    want = rows_of(names, res.fetchall(), cols)
    assert len(got) == len(want)
    assert all(close(x, y) for a, b in zip(got, want, strict=True) for x, y in zip(a, b, strict=True))


@pytest.mark.parametrize("name", sorted(set(Q) - set(O)))
def test_query_without_sql_runs(spark, sf, name):
    assert Q[name](spark, sf).count() > 0
