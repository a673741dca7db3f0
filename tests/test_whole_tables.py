"""Registered queries see every region of their table, and agree with brute force on small ones."""

from __future__ import annotations

import itertools

import duckdb
import pytest

from vagueregion import catalog
from vagueregion.plans import workloads as w

SF = "/root/testdata/sf0.001"


def brute(points):
    """Shortest-path edges of squared lengths, ties kept, by Floyd and Warshall on the complete graph."""
    ids = sorted(points)
    w2 = {(a, b): (points[a][0] - points[b][0]) ** 2 + (points[a][1] - points[b][1]) ** 2 for a in ids for b in ids}
    d = dict(w2)
    for k, a, b in itertools.product(ids, ids, ids):
        d[a, b] = min(d[a, b], d[a, k] + d[k, b])
    return {(a, b, w2[a, b]) for a, b in itertools.combinations(ids, 2) if w2[a, b] == d[a, b]}


@pytest.mark.parametrize(("kind", "name"), [("ring", "spg_ring"), ("lake", "spg_lake")])
def test_every_region_is_taken(spark, kind, name):
    regions: dict[int, dict[int, tuple[int, int]]] = {}
    for r in w.SAMPLES[kind](spark, SF).collect():
        own = regions.setdefault(r.region_id, {})
        same = next((k for k, at in own.items() if at == (r.x, r.y)), r.sample_id)
        own.pop(same, None)
        own[min(same, r.sample_id)] = (r.x, r.y)
    got: dict[int, set] = {}
    for r in catalog.queries()[name](spark, SF).collect():
        got.setdefault(r.region_id, set()).add((r.a, r.b, r.w))
    assert set(got) == {k for k, own in regions.items() if len(own) > 1}
    small = sorted(regions, key=lambda k: (len(regions[k]), k))
    for k in [*small[:5], max(regions)]:
        if len(regions[k]) > 1:
            assert got[k] == brute(regions[k])


def test_sessions_of_every_user(spark):
    want = spark.read.parquet(f"{SF}/events.parquet").select("user_id").distinct().count()
    assert catalog.queries()["op_session"](spark, SF).count() == want


@pytest.fixture(scope="module")
def small_tables(tmp_path_factory):
    """A folder with a lattice and some shores small enough for brute force in SQL."""
    folder = tmp_path_factory.mktemp("small")
    db = duckdb.connect()
    db.execute(f"COPY (SELECT * FROM '{SF}/lineitem.parquet' WHERE l_quantity <= 7 AND l_extendedprice < 9000) TO '{folder}/lineitem.parquet'")
    db.execute(f"COPY (SELECT * FROM '{SF}/orders.parquet' WHERE o_custkey % 50 < 8) TO '{folder}/orders.parquet'")
    return str(folder)


@pytest.mark.parametrize("name", catalog.FIXTURE_ONLY)
def test_queries_without_sql_equal_brute_force(spark, small_tables, name):
    db = duckdb.connect()
    for table in ("lineitem", "orders"):
        db.execute(f"CREATE VIEW {table} AS SELECT * FROM '{small_tables}/{table}.parquet'")
    asked = db.execute(catalog.fixture_sql()[name])
    columns = [c[0] for c in asked.description]
    want = sorted(asked.fetchall())
    got = catalog.queries()[name](spark, small_tables)
    assert sorted(got.columns) == sorted(columns)
    assert sorted(tuple(r) for r in got.select(*columns).collect()) == want
    assert want


def test_every_sql_has_its_query():
    names, sql = set(catalog.queries()), set(catalog.oracle_sql())
    assert sql | set(catalog.FIXTURE_ONLY) <= names
    assert not sql & set(catalog.FIXTURE_ONLY)
