"""Every registered query of the engine against its SQL on the smallest tables."""

import duckdb
import pytest

from seedrank import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUERIES, SQL = registry.queries(), registry.oracle_sql()


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    c.execute("SET timezone = 'UTC'")
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def key(row):
    return tuple("" if x is None else float(x) if isinstance(x, float) else str(x) for x in row)


def order(row):
    return repr([x for x in row if not isinstance(x, float)]), [x for x in row if isinstance(x, float)]


def alike(a, b):
    """Equal, but for a step of the sixth place in numbers that are rounded there."""
    return all(abs(x - y) <= 1.001e-6 * max(1.0, abs(x)) if isinstance(x, float) and isinstance(y, float) else x == y for x, y in zip(a, b, strict=True))


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    rows, cols = df.collect(), sorted(df.columns)
    if name not in SQL:
        return
    cur = duck.execute(SQL[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == cols
    want = sorted((key([r[names.index(c)] for c in cols]) for r in cur.fetchall()), key=order)
    got = sorted((key([r[c] for c in cols]) for r in rows), key=order)
    assert len(got) == len(want)
    assert all(alike(a, b) for a, b in zip(got, want, strict=True))


def test_flagship_and_sketches(spark, sf):
    assert registry.flagship(spark, sf).count() == 20
    exact = registry.queries()["approx_vertices"](spark, sf).first()[0]
    assert abs(exact - 1000) <= 30
    q = registry.queries()["approx_rank_quantiles"](spark, sf).first()
    assert q["q10"] < q["q50"] < q["q90"]
