"""exp_layouts: solvers and bounds of a layout in one pass, with the rows of separate passes."""

from pyspark.sql import functions as F

from schemagrid.plans import lattices, problem
from schemagrid.queries import routes

from .conftest import SMALL


def test_layouts_make_each_grid_once(spark, monkeypatch):
    routes._kept.cache_clear()
    calls, made = [], lattices.gridded
    monkeypatch.setattr(lattices, "gridded", lambda maps: calls.append(1) or made(maps))
    got = {tuple(r) for r in routes.layouts(spark, SMALL).drop("t_ms").collect()}
    assert len(calls) == len(routes.LAYOUTS)
    assert {r[1] for r in got} == set(routes.LAYOUTS.values())
    p = routes.problems(spark, SMALL, "hexa")
    low = {(r.net, r.grid): r.bound for r in problem.bounds(p, dealt=True).collect()}
    for solver in ("A", "A+D"):
        alone = problem.solved(p, solver, dealt=True).select("net", "grid", "solver", "theta", "viol").collect()
        bounds = low if solver == "A" else {}
        want = {(*r, bounds.get((r.net, r.grid))) for r in alone}
        assert want and want == {r[:6] for r in got if r[1] == "triangular" and r[2] == solver}


def test_one_pass_keeps_what_other_queries_ask_for(spark):
    routes.layouts(spark, SMALL)
    assert routes.solved(spark, SMALL, "hexa").where(F.col("bound").isNotNull() | (F.col("solver") != "A")).count() == 0
    assert routes.bounded(spark, SMALL, "hexa").where("bound IS NULL").count() == 0
