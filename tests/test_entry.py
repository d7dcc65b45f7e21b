"""Driver contract, and a sample of queries against their SQL."""

import duckdb
import pytest

import __spark_entry__ as entry
from superlevel.plans import catalog, oracles

SF = "/root/testdata/sf0.01"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def plain(v):
    return float(v) if isinstance(v, (int, float)) and not isinstance(v, bool) else v


def test_entry(spark):
    out = entry.entry(spark)
    assert out.count() > 0 and "mass" in out.columns


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert set(oracles.ORACLE) <= set(catalog.QUERIES)


@pytest.mark.parametrize("name", ["outer_edges_with_components", "components_relay", "branches_flood", "branches_peaks", "count_curve", "halo_catalog", "subhalos", "mass_rollup", "orders_path_branches", "mesh_components_l4_relay", "graph_pages", "daily_halos"])
def test_against_sql(spark, con, name):
    df = catalog.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=str)
    cur = con.execute(oracles.ORACLE[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == cols
    at = [names.index(c) for c in cols]
    assert got == sorted((tuple(plain(r[i]) for i in at) for r in cur.fetchall()), key=str)
