"""Every query of the map engine that has SQL, against DuckDB on the smallest tables."""

import glob
import os

import duckdb
import pytest

from schemagrid.queries import registry, routes

from .conftest import SMALL

QUERIES, SQL = registry.queries(), registry.oracle_sql()


@pytest.fixture(scope="module")
def tables(tmp_path_factory):
    """The smallest tables, with vectors for three networks in place of nine, as each is routed on every grid by every solver."""
    folder = str(tmp_path_factory.mktemp("tables"))
    for path in glob.glob(f"{SMALL}/*.parquet"):
        if not path.endswith("/embeddings.parquet"):
            os.symlink(path, f"{folder}/{os.path.basename(path)}")
    duckdb.connect().execute(f"COPY (SELECT * FROM '{SMALL}/embeddings.parquet' WHERE vec_id < 130) TO '{folder}/embeddings.parquet'")
    return folder


@pytest.fixture(scope="module")
def duck(tables):
    con = duckdb.connect()
    for path in glob.glob(f"{tables}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(path)[:-8]} AS SELECT * FROM '{path}'")
    return con


def plain(value):
    if value is None or value != value:
        return None
    if isinstance(value, float):
        return round(value, 6) + 0.0
    return value


def rows(columns, found):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(plain(r[i]) for i in order) for r in found), key=str)


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_sql(spark, duck, tables, name):
    got = QUERIES[name](spark, tables)
    cursor = duck.execute(SQL[name])
    want = cursor.fetchall()
    columns = [c[0] for c in cursor.description]
    assert sorted(got.columns) == sorted(columns)
    assert rows(got.columns, got.collect()) == rows(columns, want)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_runs(spark, tables, name):
    assert QUERIES[name](spark, tables).count() >= 0


def test_flagship(spark):
    out = registry.flagship(spark, SMALL)
    assert out.count() == 13 and out.where("wkt LIKE 'LINESTRING (%'").count() == 13


def test_pivot_takes_all_kinds(spark, tmp_path):
    spark.range(70).selectExpr("id % 3 AS user_id", "lpad(cast(id AS string), 3, '0') AS event_type").write.parquet(f"{tmp_path}/events.parquet")
    got = QUERIES["op_pivot_events"](spark, str(tmp_path)).collect()
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    assert sorted(map(tuple, got)) == sorted(con.execute(SQL["op_pivot_events"]).fetchall())


def test_a_query_routes_only_the_grids_and_nets_that_it_shows(spark, tables, monkeypatch):
    routed = []
    real = routes.problem.solved

    def seen(problems, *rest, **options):
        routed.append({(r.net, r.grid) for r in problems.select("net", "grid").collect()})
        return real(problems, *rest, **options)

    monkeypatch.setattr(routes.problem, "solved", seen)
    routes._kept.cache_clear()
    assert QUERIES["draw_labels"](spark, tables).count()
    assert QUERIES["draw_wkt"](spark, tables).count() and QUERIES["draw_stops"](spark, tables).count()
    assert QUERIES["route_greedy_full"](spark, tables).count()
    assert [{g for _, g in found} for found in routed] == [{"full"}, {"ohg1"}]
    assert QUERIES["draw_svg"](spark, tables).count() == 1
    assert routed[2] == {("nation_net", "pseudo_ortho")}
    got = QUERIES["inv_ohg2_equals_full"](spark, tables).collect()
    assert {n for n, _ in routed[3]} == {r.net for r in got if not r.n_lacking}
