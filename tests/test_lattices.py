"""Grids made in the tasks against the grids made as tables."""

import pytest
from pyspark.sql import functions as F

from schemagrid.operators import grids
from schemagrid.plans import experiments, lattices, problem
from schemagrid.queries import routes
from schemagrid.queries.common import base

from .conftest import SMALL


def sorted_rows(p):
    shown = p.select("net", "grid", "layout", *[F.array_sort(c).alias(c) for c in ("nodes", "edges", "around", "points", "grid_edges")])
    return {(r.net, r.grid): r for r in shown.collect()}


@pytest.mark.parametrize("layout", ["octi", "hexa", "ortho", "fixed"])
def test_grids_of_the_tasks_are_those_of_the_tables(spark, layout):
    b = base(spark, SMALL)
    got = sorted_rows(routes.problems(spark, SMALL, layout))
    want = sorted_rows(experiments.octilinear_problems(b) if layout == "octi" else experiments.layout_problems(b, layout))
    assert got.keys() == want.keys() and len(got) == b.frames.count() * (len(grids.GRIDS) if layout == "octi" else 1)
    for k, w in want.items():
        g = got[k]
        assert (g.layout, g.nodes, g.edges, g.around) == (w.layout, w.nodes, w.edges, w.around), k
        assert [p.gid for p in g.points] == [p.gid for p in w.points], k
        assert [tuple(e) for e in g.grid_edges] == [tuple(e) for e in w.grid_edges], k
        assert max(abs(p.px - q.px) + abs(p.py - q.py) for p, q in zip(g.points, w.points)) < 1e-9, k


def test_hanan_grids_of_wide_lattices_need_no_mask(monkeypatch):
    frame, sites = {"d": 7, "x0": -7, "y0": -7, "cols": 30, "rows": 25}, lattices.np.array([[0, 0], [50, 93], [130, 20], [77, 150], [190, 111]])
    masked = [lattices.hanan(frame, sites, k) for k in (1, 2)]
    monkeypatch.setattr(lattices, "MOST_LATTICE", 0)
    for one, two in zip(masked, (lattices.hanan(frame, sites, k) for k in (1, 2))):
        assert all((a == b).all() for a, b in zip((one[0], one[1], *one[2]), (two[0], two[1], *two[2])))


def test_no_grid_is_shuffled_or_grouped_on_its_way_to_the_router(spark):
    p = routes.problems(spark, SMALL)
    text = problem.solved(p, "A", dealt=True)._jdf.queryExecution().executedPlan().toString()
    assert text.count("Exchange") == 1 and "points" not in text.split("Exchange")[1] and "collect_list" not in text


def test_a_step_off_the_grid_is_found():
    gids, edges = lattices.np.array([3, 5, 9]), tuple(lattices.np.array(c) for c in ([3, 5], [0, 2], [5, 9], [4, 6], [1.0, 2.0], [1, 1]))
    there, out, into, w = lattices.found_steps(gids, edges, *map(lattices.np.array, ([9, 3, 3, 5], [5, 9, 4, 3])))
    assert there.tolist() == [True, False, False, True] and (out[0], into[0], w[0], out[3], into[3]) == (6, 2, 2.0, 4, 0)


def test_crossing_uses_are_those_of_all_crossing_pairs(spark):
    from schemagrid.operators import measures
    from schemagrid.operators.extended import key

    b = base(spark, SMALL)
    for kind in ("full", "quadtree", "ohg1"):
        edges = b.grid(kind)[1].where("pmod(xxhash64(ax, ay, dir), 3) > 0")
        want = {r.net: r["count"] for r in grids.crossing_pairs(edges).groupBy("net").count().collect()}
        a, c = key("ax", "ay"), key("bx", "by")
        used = edges.select("net", F.lit(kind).alias("grid"), F.lit("A").alias("solver"), F.lit(0).alias("seed"), F.least(a, c).alias("l"), F.greatest(a, c).alias("h"))
        got = {r.net: r.bad for r in measures.crossing_uses(used).groupBy("net").agg(F.sum("bad").alias("bad")).collect()}
        assert got == want and sum(got.values()) > 0


@pytest.mark.parametrize("layout", ["octi", "hexa", "ortho"])
def test_bounds_of_the_jvm_are_those_of_python(spark, layout):
    from schemagrid.plans import exact, kernel
    from schemagrid.plans.cut import cut

    p = cut(routes.problems(spark, SMALL, layout, ("full", "quadtree") if layout == "octi" else None).where("net IN ('hub_net', 'user_net_0')"))
    plan = problem.bounds(p)
    assert "Python" not in plan._jdf.queryExecution().executedPlan().toString()
    got = {(r.net, r.grid): r.bound for r in plan.collect()}
    for row in p.toPandas().itertuples(index=False):
        grid, net, _, _ = problem.unpacked(row)
        assert abs(got[row.net, row.grid] - exact.bound_anywhere(grid, net, kernel.Options())) < 1e-5
