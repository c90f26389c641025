"""One row for each map: networks and grids packed as arrays, routed in parallel tasks.

A map (one network in one grid, routed in one order) is the unit of work; its size is bounded by
``MOST_POINTS``, larger ones are for the distributed search in ``operators.bsp``. Rows of many maps are dealt by
(net, grid, seed) into ``TASKS`` tasks for each shuffle partition, as times of maps differ widely and maps that share a
task wait for each other; throughput grows with the number of tasks. Maps by importance are routed and bounded inside the JVM (``jvm``),
random orders in Python workers.
"""

from __future__ import annotations

import resource
import time
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.extended import key
from ..operators.prep import rotation
from ..schema import BEND_COSTS, LAYOUT_DEGREE
from . import exact, jvm, kernel, lattices
from .cut import cut

MOST_POINTS = 200_000
TASKS = 8  # for each shuffle partition
RESULT = (
    "net string, grid string, layout string, solver string, seed int, n_nodes int, n_edges int, n_points int, n_grid_edges int, feasible boolean, theta double, theta_density double, viol int, "
    "greedy_theta double, greedy_viol int, rounds int, bound double, t_ms double, rss_mb double, bends int, length double, disp double, "
    "image array<struct<node_id:bigint,gid:bigint,x:double,y:double>>, paths array<struct<edge_id:bigint,gids:array<bigint>,xs:array<double>,ys:array<double>,cost:double>>"
)

COLUMNS = [
    "net", "grid", "layout", "solver", "seed", "n_nodes", "n_edges", "n_points", "n_grid_edges", "feasible", "theta", "theta_density", "viol",
    "greedy_theta", "greedy_viol", "rounds", "bound", "t_ms", "rss_mb", "bends", "length", "disp", "image", "paths",
]


def planar(points: DataFrame, layout: str, frames: DataFrame) -> DataFrame:
    """(net, gid, px, py): grid points in the plane, in cells from the frame's corner."""
    gid = key("gx", "gy").alias("gid")
    if layout == "octi":
        return points.select("net", gid, F.col("gx").cast("double").alias("px"), F.col("gy").cast("double").alias("py"))
    if layout == "hexa":
        return points.select("net", gid, (F.col("gx") + F.col("gy") / 2).alias("px"), (F.col("gy") * F.sqrt(F.lit(3.0)) / 2).alias("py"))
    # orthoradial: ring and slot around the centre; frames here have cx, cy, slots of a ring in n
    angle = 2 * 3.141592653589793 * F.col("gy") / F.greatest(F.col("n"), F.lit(1))
    at = points.join(frames, "net").withColumn("n", F.expr("CASE WHEN gx = 0 THEN 1 WHEN doubling THEN b * shiftleft(1, length(bin(gx)) - 1) ELSE b END"))
    return at.select("net", gid, (F.col("ox") + F.col("gx") * F.cos(angle)).alias("px"), (F.col("oy") + F.col("gx") * F.sin(angle)).alias("py"))


def grid_rows(edges: DataFrame, layout: str, b: int = 8) -> DataFrame:
    """(net, a, pa, b, pb, w, span): edges with the ports at both ends."""
    n = LAYOUT_DEGREE[layout]
    c180 = BEND_COSTS[layout][0]
    w = F.col("w") if "w" in edges.columns else F.col("span").cast("double") + (F.col("span") - 1) * F.lit(c180)
    if layout == "ortho":  # the centre's four spokes leave by one port each
        pa = F.expr(f"CASE WHEN ax = 0 THEN cast(by * 4 div {b} AS int) ELSE dir END")
    else:
        pa = F.col("dir")
    return edges.select("net", key("ax", "ay").alias("a"), pa.cast("int").alias("pa"), key("bx", "by").alias("b"), F.expr(f"cast((dir + {n // 2}) % {n} AS int)").alias("pb"), w.cast("double").alias("w"), F.col("span").cast("int").alias("span"))


def nets(nodes: DataFrame, edges: DataFrame, frames: DataFrame, around: DataFrame | None = None, contracted: DataFrame | None = None) -> DataFrame:
    """One row for each net: (net, nodes, edges, around), as in ``packed``."""
    rot = rotation(nodes, edges) if around is None else around
    n = nodes.join(frames.select("net", "d", "x0", "y0"), "net").groupBy("net").agg(F.collect_list(F.struct("node_id", ((F.col("x") - F.col("x0")) / F.col("d")).alias("px"), ((F.col("y") - F.col("y0")) / F.col("d")).alias("py"))).alias("nodes"))
    c = edges if contracted is None else edges.join(contracted, ["net", "edge_id"], "left")
    c = c.withColumn("c", F.lit(0) if contracted is None else F.coalesce("c", F.lit(0)))
    e = c.groupBy("net").agg(F.collect_list(F.struct("edge_id", "u", "v", F.col("c").cast("int").alias("c"), F.size("lines").alias("lines"))).alias("edges"))
    r = rot.groupBy("net").agg(F.collect_list(F.struct("node_id", "edge_id", "pos")).alias("around"))
    return n.join(e, "net").join(r, "net")


def packed(nodes: DataFrame, edges: DataFrame, frames: DataFrame, points: DataFrame, grid_edges: DataFrame, grid: str, layout: str = "octi", around: DataFrame | None = None, contracted: DataFrame | None = None) -> DataFrame:
    """One row for each net: (net, grid, layout, nodes, edges, around, points, grid_edges).

    ``around``: (net, node_id, edge_id, pos), the rotation; ``contracted``: (net, edge_id, c), stops of an edge.
    """
    p = planar(points, layout, frames).groupBy("net").agg(F.collect_list(F.struct("gid", "px", "py")).alias("points"))
    g = grid_rows(grid_edges, layout).groupBy("net").agg(F.collect_list(F.struct("a", "pa", "b", "pb", "w", "span")).alias("grid_edges"))
    out = nets(nodes, edges, frames, around, contracted).join(p, "net").join(g, "net")
    return out.withColumns({"grid": F.lit(grid), "layout": F.lit(layout)})


def unpacked(row) -> tuple[kernel.Grid, kernel.Net, dict[int, int], list[int]]:
    """(grid, net, lines by edge, gid of each point) of one packed row; everything in a fixed order."""
    points = sorted(((p["gid"], p["px"], p["py"]) for p in row.points), key=lambda p: p[0])
    edges = sorted(((g["a"], g["pa"], g["b"], g["pb"], g["w"], g["span"]) for g in row.grid_edges), key=lambda g: (g[0], g[2]))
    if len(points) > MOST_POINTS:
        raise ValueError(f"{row.net}: {len(points)} points are too many for one task")
    grid = kernel.grid_of(LAYOUT_DEGREE[row.layout], BEND_COSTS[row.layout], points, edges, row.layout)
    gids = [points[i][0] for i in sorted(range(len(points)), key=lambda i: (points[i][2], points[i][1]))]
    nodes = sorted(row.nodes, key=lambda n: n["node_id"])
    index = {n["node_id"]: k for k, n in enumerate(nodes)}
    rows = sorted(row.edges, key=lambda e: e["edge_id"])
    place = {e["edge_id"]: k for k, e in enumerate(rows)}
    around: list[list[int]] = [[] for _ in nodes]
    for a in sorted(row.around, key=lambda a: (a["node_id"], a["pos"])):
        around[index[a["node_id"]]].append(place[a["edge_id"]])
    net = kernel.Net([n["node_id"] for n in nodes], [(n["px"], n["py"]) for n in nodes], [(e["edge_id"], index[e["u"]], index[e["v"]], e["c"]) for e in rows], around)
    return grid, net, {k: max(1, e["lines"]) for k, e in enumerate(rows)}, gids


def result(row, grid, net, gids, solver: str, out: dict, bound: float | None) -> tuple:
    r = out["router"]
    ok = out["feasible"]
    image = [{"node_id": net.ids[v], "gid": gids[i], "x": grid.at[i][0], "y": grid.at[i][1]} for v, i in sorted(r.image.place.items())] if ok else []
    paths = [{"edge_id": net.edges[e][0], "gids": [gids[i] for i in p], "xs": [grid.at[i][0] for i in p], "ys": [grid.at[i][1] for i in p], "cost": r.path_cost(e)} for e, p in sorted(r.image.path.items())] if ok else []
    length = sum(sum(r.span(k) for k in via) for via in r.image.via.values()) if ok else None
    disp = out["theta"] - out["theta_density"] - sum(p["cost"] for p in paths) if ok else None
    bends = sum(len(turns(p)) for p in paths) if ok else None
    return (
        row.net, row.grid, row.layout, solver, int(row.seed), len(net.ids), len(net.edges), len(grid.at), len(grid.ends), ok, out["theta"], out["theta_density"], out["viol"],
        out["greedy_theta"], out["greedy_viol"], out["rounds"], bound, out["t_ms"], resource.getrusage(resource.RUSAGE_SELF).ru_maxrss / 1024, bends, float(length) if ok else None, round(disp, 6) if ok else None, image, paths,
    )


def turns(path: dict) -> list[int]:
    """Inner points of a path at which the direction changes in the plane."""
    xs, ys = path["xs"], path["ys"]
    return [k for k in range(1, len(xs) - 1) if abs((xs[k] - xs[k - 1]) * (ys[k + 1] - ys[k]) - (ys[k] - ys[k - 1]) * (xs[k + 1] - xs[k])) > 1e-9]


SOLVERS = {"A": {}, "A+D": {"kappa": 0.5}, "greedy": {"rounds": 0}, "hard": {"relax": False, "rounds": 0}, "dijkstra": {"heuristic": "none"}}


def tasks(problems: DataFrame) -> int:
    return TASKS * max(8, int(problems.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def solved(problems: DataFrame, solver: str = "A", seeds: int = 1, bound: bool = False, parallelism: int | None = None, first_seed: int = 0, dealt: bool = False, **options) -> DataFrame:
    """Results of all maps, one row for each seed; seed 0 is the order by importance, others are random orders.

    ``dealt``: the problems stand in their tasks already (``dealt_maps``) and stay there.
    """
    chosen = kernel.Options(**{**SOLVERS[solver], **options})
    rows = problems.withColumn("seed", F.explode(F.sequence(F.lit(first_seed), F.lit(first_seed + seeds - 1))))
    if not dealt:
        rows = rows.repartition(parallelism or tasks(problems), "net", "grid", "seed")
    if seeds == 1 and first_seed == 0 and not bound:
        return by_jvm(rows, solver, chosen)
    return by_python(rows, solver, chosen, bound)


def by_jvm(rows: DataFrame, solver: str, chosen: kernel.Options) -> DataFrame:
    """Results of maps with seed 0, routed inside the JVM; ``rss_mb`` is not measured there and null."""
    out = rows.select("net", "grid", "layout", F.lit(solver).alias("solver"), "seed", F.inline(F.array(jvm.routed(rows.sparkSession, chosen, MOST_POINTS))))
    return out.withColumns({"bound": F.lit(None).cast("double"), "rss_mb": F.lit(None).cast("double")}).select(*COLUMNS)


def by_python(rows: DataFrame, solver: str, chosen: kernel.Options, bound: bool) -> DataFrame:
    """Results of maps with their seeds, routed in Python workers: random orders, and lower bounds beside the maps."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            made = []
            for row in f.itertuples(index=False):
                grid, net, lines, gids = unpacked(row)
                out = kernel.solve(grid, net, chosen, lines, int(row.seed))
                low = round(exact.bound_anywhere(grid, net, chosen), 6) if bound else None
                made.append(result(row, grid, net, gids, solver, out, low))
            yield pd.DataFrame(made, columns=COLUMNS)

    return rows.mapInPandas(run, RESULT)


def dealt_maps(maps: DataFrame) -> DataFrame:
    """Problems of maps (net, grid, layout, frame, sites, nodes, edges, around), dealt into tasks; each task makes the grids of its maps as it goes on."""
    return lattices.gridded(maps.repartition(tasks(maps), "net", "grid"))


def bounds(problems: DataFrame, dealt: bool = False, **options) -> DataFrame:
    """(net, grid, bound): a lower bound of each map's cost, without routing it; inside the JVM."""
    rows = problems if dealt else problems.repartition(tasks(problems), "net", "grid")
    return rows.select("net", "grid", jvm.bound(problems.sparkSession, kernel.Options(**options), MOST_POINTS).alias("bound"))


def solved_and_bounded(problems: DataFrame, solvers: tuple[str, ...]) -> DataFrame:
    """Results of dealt problems by several solvers, each with the map's lower bound; a problem is made once for all of them."""
    spark = problems.sparkSession
    runs = [F.struct(F.lit(s).alias("solver"), jvm.routed(spark, kernel.Options(**SOLVERS[s]), MOST_POINTS).alias("r")) for s in solvers]
    out = problems.select("net", "grid", "layout", F.lit(0).alias("seed"), jvm.bound(spark, kernel.Options(), MOST_POINTS).alias("bound"), F.explode(F.array(*runs)).alias("run"))
    return out.select("net", "grid", "layout", "seed", "bound", "run.solver", "run.r.*", F.lit(None).cast("double").alias("rss_mb")).select(*COLUMNS)


def compared(problems: DataFrame, one: str, two: str, options: dict) -> DataFrame:
    """(net, grid, a, va, b, vb): costs and violations by two solvers, the second with options; each map is unpacked once."""
    first, second = kernel.Options(**SOLVERS[one]), kernel.Options(**{**SOLVERS[two], **options})

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            made = []
            for row in f.itertuples(index=False):
                grid, net, lines, _ = unpacked(row)
                x, y = (kernel.solve(grid, net, o, lines) for o in (first, second))
                made.append((row.net, row.grid, x["theta"], x["viol"], y["theta"], y["viol"]))
            yield pd.DataFrame(made, columns=["net", "grid", "a", "va", "b", "vb"])

    return problems.repartition(tasks(problems), "net", "grid").mapInPandas(run, "net string, grid string, a double, va int, b double, vb int")


def best_of(results: DataFrame) -> DataFrame:
    """The best order of each map: the fewest violations, then the least cost."""
    ok = results.where("feasible")
    worst = F.struct("viol", "theta", "seed")
    return ok.groupBy("net", "grid", "layout", "solver").agg(F.min_by(F.struct(*[c for c in results.columns if c not in ("net", "grid", "layout", "solver")]), worst).alias("r")).select("net", "grid", "layout", "solver", "r.*")


def exact_solved(problems: DataFrame, budget: int = 200_000, **options) -> DataFrame:
    """(net, grid, layout, theta_star, proved, expanded, greedy, bound, t_ms) of tiny maps, by branch and bound in one task each."""
    chosen = kernel.Options(**options)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            made = []
            for row in f.itertuples(index=False):
                grid, net, _, _ = unpacked(row)
                began = time.perf_counter()
                x = exact.search(grid, net, chosen, budget)
                made.append((row.net, row.grid, row.layout, x["theta"], x["proved"], x["expanded"], x["greedy"], x["bound"], (time.perf_counter() - began) * 1e3))
            yield pd.DataFrame(made, columns=["net", "grid", "layout", "theta_star", "proved", "expanded", "greedy", "bound", "t_ms"])

    kind = "net string, grid string, layout string, theta_star double, proved boolean, expanded bigint, greedy double, bound double, t_ms double"
    return problems.repartition(tasks(problems), "net", "grid").mapInPandas(run, kind)


def until_feasible(problems: DataFrame, batch: int = 8, most: int = 64) -> DataFrame:
    """(net, grid, first_feasible, tried): without relaxation, the first order by seed that has an image.

    Orders are tried in batches, each for the maps that have none yet. Null after ``most`` orders: such maps ran out.
    """
    left, out, done = problems, None, 0
    while done < most:
        r = solved(left, "hard", seeds=batch, first_seed=done)
        done += batch
        found = r.groupBy("net", "grid").agg(F.min(F.when(F.col("feasible") & (F.col("viol") == 0), F.col("seed"))).alias("first_feasible")).withColumn("tried", F.lit(done))
        found = cut(found)
        good = found if done >= most else found.where("first_feasible IS NOT NULL")
        out = good if out is None else out.unionByName(good)
        rest = found.where("first_feasible IS NULL").select("net", "grid")
        if done >= most or rest.isEmpty():
            break
        left = problems.join(F.broadcast(rest), ["net", "grid"], "left_semi")
    return out
