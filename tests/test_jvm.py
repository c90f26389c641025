"""The router inside the JVM against the one in Python: the same maps, ties included."""

import pytest
from pyspark.sql import functions as F

from schemagrid.plans import problem
from schemagrid.plans.cut import cut
from schemagrid.queries import routes

from .conftest import SMALL


@pytest.mark.parametrize("layout", ["octi", "hexa", "ortho"])
@pytest.mark.parametrize("solver", ["A", "A+D", "hard"])
def test_both_routers_make_the_same_maps(spark, monkeypatch, layout, solver):
    p = cut(routes.problems(spark, SMALL, layout, ("full", "quadtree") if layout == "octi" else None).where("net IN ('hub_net', 'nation_net', 'user_net_0')"))
    plan = problem.solved(p, solver)
    assert "Python" not in plan._jdf.queryExecution().executedPlan().toString()  # no Python worker routes these maps
    columns = [c for c in problem.COLUMNS if c not in ("t_ms", "rss_mb")]
    got = sorted(map(str, plan.select(*columns).collect()))
    monkeypatch.setattr(problem, "by_jvm", lambda rows, name, chosen: problem.by_python(rows, name, chosen, False))
    want = problem.solved(p, solver).select(*columns)
    assert got == sorted(map(str, want.collect())) and len(got) == p.count()


def test_a_map_of_too_many_points_is_refused(spark, monkeypatch):
    monkeypatch.setattr(problem, "MOST_POINTS", 10)
    p = routes.problems(spark, SMALL, "octi", ("full",)).where("net = 'hub_net'")
    with pytest.raises(Exception, match="hub_net: 100 points are too many for one task"):
        problem.solved(p).agg(F.count("image")).collect()
