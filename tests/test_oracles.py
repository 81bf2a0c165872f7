"""Every query of the rule engine against its SQL in DuckDB, at the smallest scale."""

import math

import pytest

from condrules import registry

duckdb = pytest.importorskip("duckdb")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Variants of the whole discovery on the widest or longest relations; ``test_entry`` runs the main one.
LONG = {f"discover_{k}" for k in ("main", "nostable", "live_conviction", "literal_generalization", "waves", "wide41", "wide102_combinations")}


@pytest.fixture(scope="module")
def db(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def plain(v):
    return None if isinstance(v, float) and math.isnan(v) else v


def in_order(rows):
    return sorted((tuple(plain(v) for v in r) for r in rows), key=repr)


@pytest.mark.parametrize("name", sorted(set(registry.oracle_sql())))
def test_query_equals_sql(spark, sf, db, name):
    df = registry.queries()[name](spark, sf)
    columns = sorted(df.columns)
    mine = in_order(df.select(*[f"`{c}`" for c in columns]).collect())
    found = db.execute(registry.oracle_sql()[name])
    names = [c[0] for c in found.description]
    assert sorted(names) == columns
    order = [names.index(c) for c in columns]
    theirs = in_order([tuple(r[i] for i in order) for r in found.fetchall()])
    assert mine == theirs


@pytest.mark.parametrize("name", sorted(set(registry.queries()) - set(registry.oracle_sql()) - LONG))
def test_query_without_sql_runs(spark, sf, name):
    assert registry.queries()[name](spark, sf).count() > 0


def test_entry(spark):
    import __spark_entry__

    rows = __spark_entry__.entry(spark).collect()
    assert any(r["lhs"].startswith("c_nationkey=") and r["rhs"].startswith("c_nation=") for r in rows)
