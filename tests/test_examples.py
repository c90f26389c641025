"""Small worked inputs with known results."""

import pytest
from pyspark.sql import functions as F

from schemagrid.operators import drawing, extended, grids, prep
from schemagrid.schema import BEND_COSTS, EDGES, NODES

FRAME = "net string, d bigint, x0 bigint, y0 bigint, cols bigint, rows bigint"


def frame(spark, cols, rows, d=10):
    return spark.createDataFrame([("t", d, 0, 0, cols, rows)], FRAME)


def nodes(spark, places):
    return spark.createDataFrame([("t", i, x, y, True) for i, (x, y) in enumerate(places)], NODES)


def points(spark, places):
    return spark.createDataFrame([("t", x, y) for x, y in places], "net string, gx int, gy int")


def pairs(df):
    return {(r.gx, r.gy) for r in df.collect()}


@pytest.mark.parametrize("limit, keep, degree", [(4, "bounded", 4), (4, "literal", 5), (3, "bounded", 3)])
def test_splitting_a_node_of_six_edges(spark, limit, keep, degree):
    n = nodes(spark, [(0, 0), (10, 1), (5, 9), (-5, 9), (-10, 1), (-5, -9), (5, -9)])
    e = spark.createDataFrame([("t", k, 0, k, [f"l{k}"]) for k in range(1, 7)], EDGES)
    n2, e2, made = prep.split_nodes(n, e, limit, keep)
    deg = {r.node_id: r.deg for r in prep.degrees(e2).collect()}
    assert max(deg.values()) <= degree and deg[0] == degree
    links = {r.edge_id: r for r in e2.where("edge_id < 0").collect()}
    first = links[-1]
    kept = {r.edge_id for r in e2.where("edge_id > 0 AND (u = 0 OR v = 0)").collect()}
    assert set(first.lines) == {f"l{k}" for k in range(1, 7) if k not in kept} and kept == set(range(1, degree))
    assert n2.where("NOT is_station AND x = 0 AND y = 0").count() == made.count() == len(links)
    if keep == "bounded":
        around = prep.split_rotation(n, e, limit)
        ring = [r.edge_id for r in around.where("node_id = 0").orderBy("pos").collect()]
        assert ring == [*range(1, limit), -1]
        assert {(r.node_id, r.edge_id) for r in around.collect()} == {(x, r.edge_id) for r in e2.collect() for x in (r.u, r.v)}


def test_rotation_starts_in_the_east_and_puts_the_west_between_north_and_south(spark):
    places = [(0, 0), (9, 0), (9, 9), (0, 9), (-9, 9), (-9, 0), (-9, -9), (0, -9), (9, -9)]
    e = spark.createDataFrame([("t", 10 - k, 0, k, ["a"]) for k in range(1, 9)], EDGES)
    ring = [r.edge_id for r in prep.rotation(nodes(spark, places), e).where("node_id = 0").orderBy("pos").collect()]
    assert ring == [10 - k for k in range(1, 9)]


def test_ids_stay_apart_when_nodes_and_edges_are_already_negative(spark):
    n, e = nodes(spark, [(0, 0), *[(9 - k, k) for k in range(1, 9)], *[(k - 9, -k) for k in range(1, 9)]]), None
    n = n.selectExpr("net", "-node_id AS node_id", "x", "y", "is_station")
    e = spark.createDataFrame([("t", -k, -k, 0, ["a"]) for k in range(1, 17)], EDGES)
    n2, e2, _ = prep.split_nodes(n, e, 4)
    assert n2.count() == n2.select("node_id").distinct().count() and e2.count() == e2.select("edge_id").distinct().count()
    assert max(r.deg for r in prep.degrees(e2).collect()) == 4


def test_hull_of_one_point_is_a_diamond(spark):
    n = nodes(spark, [(20, 20)])
    hull = grids.convex_hull(grids.padded_points(n, frame(spark, 4, 4)))
    assert {(r.x, r.y) for r in hull.collect()} == {(10, 20), (30, 20), (20, 10), (20, 30)}
    assert pairs(grids.hull_nodes(n, frame(spark, 4, 4))) == {(2, 2), (1, 2), (3, 2), (2, 1), (2, 3)}


def test_quadtree_of_two_points(spark):
    far = grids.quadtree_cells(nodes(spark, [(1, 1), (75, 75)]), frame(spark, 8, 8))
    assert far.where("leaf").count() == 4 and far.count() == 5
    near = grids.quadtree_cells(nodes(spark, [(1, 1), (2, 2)]), frame(spark, 8, 8))
    assert near.agg(F.min("side")).first()[0] == 1 and near.where("leaf AND n > 1").first().side == 1
    p, e = grids.quadtree_grid(nodes(spark, [(1, 1), (75, 75)]), frame(spark, 8, 8))
    assert p.count() == 9 and e.count() == 12 + 8 and {r.span for r in e.collect()} == {4}


def test_sides_are_cut_at_the_corners_of_smaller_neighbours(spark):
    _, e = grids.quadtree_grid(nodes(spark, [(1, 1), (11, 1), (75, 75)]), frame(spark, 8, 8))
    straight = [(r.ax, r.ay, r.bx, r.by) for r in e.where("dir IN (0, 2)").collect()]
    assert len(straight) == len(set(straight))
    points_ = {x for r in straight for x in (r[:2], r[2:])}
    for ax, ay, bx, by in straight:  # no corner lies inside an edge
        assert not any((ax, ay) < p < (bx, by) and (p[0] == ax == bx or p[1] == ay == by) for p in points_)


def test_hanan_grid_grows_to_the_full_lattice(spark):
    f, p = frame(spark, 7, 7), points(spark, [(1, 1), (2, 5), (6, 3)])
    sizes = [grids.hanan_grid(p, f, k)[0].count() for k in (1, 2, 3, 4)]
    assert sizes == sorted(sizes) and sizes[-1] == 64
    assert grids.hanan_grid(p, f, "until_full")[0].count() == 64
    assert grids.hanan_grid(p, f, 4)[1].count() >= grids.full_edges(f).count() - 8


def test_diagonals_between_lattice_points_cross_without_a_node(spark):
    p, e = grids.hanan_grid(points(spark, [(0, 0), (3, 0)]), frame(spark, 3, 3))
    assert (1, 1) not in pairs(p) and (2, 1) not in pairs(p)
    cross = grids.crossing_pairs(e).collect()
    assert len(cross) == 1


def test_rings_double_with_the_radius(spark):
    f = spark.createDataFrame([("t", 10, 0, 0, 8)], "net string, d bigint, cx bigint, cy bigint, rings int")
    n = {r.gx: r["count"] for r in grids.orthoradial_nodes(f).groupBy("gx").count().collect()}
    assert [n[k] for k in (0, 1, 2, 3, 4, 8)] == [1, 8, 16, 16, 32, 64]
    w = {r.ax: r.w for r in grids.orthoradial_edges(f).where("dir = 1").collect()}
    assert [w[k] for k in (1, 2, 3, 4, 8)] == [1, 1, 1.5, 1, 1]
    fixed = grids.orthoradial_edges(f, 8, False).where("dir = 1")
    assert {r.ax: r.w for r in fixed.collect()}[5] == 5.0
    assert grids.orthoradial_edges(f).where("ax = 0").count() == 4


def test_shift_prevents_shortcuts():
    assert extended.bend_shift(BEND_COSTS["octi"], 8) == 1 and extended.bend_shift(BEND_COSTS["hexa"], 6) == 1 and extended.bend_shift(BEND_COSTS["ortho"], 4) == 0


def test_a_long_edge_costs_what_its_units_cost(spark):
    e = spark.createDataFrame([("t", 0, 0, n, 0, 0, n) for n in (1, 2, 5)], "net string, ax int, ay int, bx int, by int, dir int, span int")
    assert [r.w for r in extended.preserve_cost(e, c180=0.5, unit_weight=2.0).orderBy("span").collect()] == [2.0, 4.5, 12.0]


def test_sparse_paths_have_full_counterparts_of_equal_cost(spark):
    f = frame(spark, 9, 7)
    _, e = grids.hanan_grid(points(spark, [(0, 0), (4, 6), (9, 3)]), f)
    unit = extended.edge_weights(grids.full_edges(f), dir_offset={0: 0.25, 1: 0.5}).select("net", "ax", "ay", "dir", "w")
    got = extended.preserve_cost(e, unit, 0.125)
    assert got.count() == e.count()
    assert got.where("abs(w - span * (1 + CASE dir WHEN 0 THEN 0.25 WHEN 1 THEN 0.5 ELSE 0 END) - (span - 1) * 0.125) > 1e-6").count() == 0


def test_contraction_and_stops_put_back(spark):
    n = nodes(spark, [(0, 0), (10, 0), (20, 0), (30, 0), (30, 10), (30, 20)])
    e = spark.createDataFrame([("t", 1, 0, 1, ["a"]), ("t", 2, 1, 2, ["a"]), ("t", 3, 2, 3, ["a"]), ("t", 4, 3, 4, ["b"]), ("t", 5, 4, 5, ["b"])], EDGES)
    n2, e2, gone = prep.contract_degree2(n, e)
    assert {r.node_id for r in n2.collect()} == {0, 3, 5}
    assert {(r.u, r.v) for r in e2.collect()} == {(0, 3), (3, 5)}
    assert {(r.edge_id, r.node_id, r.pos) for r in gone.collect()} == {(1, 1, 1), (1, 2, 2), (4, 4, 1)}
    d = spark.createDataFrame([("t", "full", "A", 1, [(0.0, 0.0), (3.0, 0.0), (3.0, 3.0)])], "net string, grid string, solver string, edge_id bigint, poly array<struct<x:double,y:double>>")
    at = {r.node_id: (r.x, r.y) for r in drawing.reinsert_contracted(d, gone).collect()}
    assert at == {1: (2.0, 0.0), 2: (3.0, 1.0)}


def test_planarise(spark):
    n = nodes(spark, [(0, 0), (10, 10), (0, 10), (10, 0), (20, 20)])
    e = spark.createDataFrame([("t", 1, 0, 1, ["a"]), ("t", 2, 2, 3, ["b"]), ("t", 3, 1, 4, ["a"])], EDGES)
    n2, e2 = prep.planarise(n, e)
    new = n2.where("NOT is_station").collect()
    assert [(r.x, r.y) for r in new] == [(5, 5)] and e2.count() == 5
    assert prep.planarise(n2, e2)[0].count() == n2.count()


def test_shifts_of_a_column_of_cost_tables_equal_those_of_python(spark):
    tables = [(0.0, 1.0, 1.5, 2.0), (0.0, 1.0, 3.0, 9.0), (5.0, 0.0, 0.0, 1.0), (0.0, 0.0, 0.0, 0.0)]
    df = spark.createDataFrame([(k, list(t)) for k, t in enumerate(tables)], "k int, c array<double>")
    for n in (4, 6, 8):
        got = {r.k: r.s for r in df.select("k", extended.bend_shift_of("c", n).alias("s")).collect()}
        assert got == {k: extended.bend_shift(t, n) for k, t in enumerate(tables)}
