"""Grids of single maps as arrays, made in the task that routes the map.

The same points and edges as ``operators.grids`` makes as tables, from a net's frame and stations alone, so that
no grid is shuffled, grouped or written on its way to the router. ``gridded`` adds them to rows of nets.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from ..operators.grids import monotone_chain
from ..schema import BEND_COSTS, HEXA, LAYOUT_DEGREE, OCTI

SLICE = 16  # maps of one batch
MOST_LATTICE = 1 << 20  # wider lattices are not held whole
POINTS = "points array<struct<gid:bigint,px:double,py:double>>"
EDGES = "grid_edges array<struct<a:bigint,pa:int,b:bigint,pb:int,w:double,span:int>>"
Edges = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]  # ax, ay, bx, by, dir, span


def key(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return x * 4194304 + y + 2097152


def joined(parts: list[tuple]) -> tuple:
    return tuple(np.concatenate([np.asarray(p[k], np.int64) for p in parts]) if parts else np.zeros(0, np.int64) for k in range(6))


def rows_between(lo: np.ndarray, hi: np.ndarray, y0: int, table, some) -> tuple[np.ndarray, np.ndarray, Edges]:
    """Points lo..hi of each row from y0 on, and the unit edges between them."""
    n = np.maximum(hi - lo + 1, 0)
    y = np.repeat(np.arange(len(lo)), n)
    x = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + lo[y]
    parts = []
    for k in some:
        dx, dy = table[k]
        to, row = x + dx, y + dy
        ok = (row >= 0) & (row < len(lo))
        at = np.where(ok, row, 0)
        ok &= (to >= lo[at]) & (to <= hi[at])
        parts.append((x[ok], y[ok] + y0, to[ok], row[ok] + y0, np.full(ok.sum(), k), np.ones(ok.sum(), np.int64)))
    return x, y + y0, joined(parts)


def hull_rows(f: dict, sites: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The interval of lattice points of each row inside the padded hull; empty ones have lo > hi."""
    d, x0, y0 = f["d"], f["x0"], f["y0"]
    padded = np.concatenate([sites + np.array([a, b]) * d for a, b in ((1, 0), (-1, 0), (0, 1), (0, -1))])
    c = np.array(monotone_chain([tuple(p) for p in padded.tolist()]), np.int64)
    x, y, (x2, y2) = c[:, 0, None], c[:, 1, None], (v[:, None] for v in np.roll(c, -1, axis=0).T)
    py = y0 + np.arange(f["rows"] + 1) * d
    on = (py >= np.minimum(y, y2)) & (py <= np.maximum(y, y2))
    dy = np.where(y2 == y, 1, np.abs(y2 - y))
    over, step = (x - x0) * dy + (x2 - x) * (py - y) * np.sign(y2 - y), dy * d
    big = 1 << 40
    lo = np.where(on, -(-over // step), big).min(axis=0)
    hi = np.where(on, over // step, -big).max(axis=0)
    return np.maximum(lo, 0), np.minimum(hi, f["cols"])


def quadtree(f: dict, sites: np.ndarray) -> tuple[np.ndarray, np.ndarray, Edges]:
    top = int(np.ceil(np.log2(max(f["cols"], f["rows"], 1)) - 1e-9))
    cell = (sites - np.array([f["x0"], f["y0"]])) // f["d"]
    leaves, open_cells = [], [(top, 0, 0, [tuple(c) for c in cell.tolist()])]
    while open_cells:
        level, cx, cy, inside = open_cells.pop()
        if len(inside) <= 1 or level == 0:
            leaves.append((cx << level, cy << level, 1 << level))
            continue
        parts: dict = {(2 * cx + a, 2 * cy + b): [] for a in (0, 1) for b in (0, 1)}
        for x, y in inside:
            child = (x >> (level - 1), y >> (level - 1))
            if child in parts:
                parts[child].append((x, y))
        open_cells += [(level - 1, *c, p) for c, p in parts.items()]
    corners = sorted({(x + a * s, y + b * s) for x, y, s in leaves for a in (0, 1) for b in (0, 1)})
    on: dict = {}
    for x, y in corners:
        on.setdefault((0, y), []).append(x)
        on.setdefault((2, x), []).append(y)
    for at in on.values():
        at.sort()
    straight = set()
    for x, y, s in leaves:
        for k, line, a in ((0, y, x), (0, y + s, x), (2, x, y), (2, x + s, y)):
            at = on[k, line]
            for i in range(bisect_left(at, a), bisect_right(at, a + s) - 1):
                straight.add((k, line, at[i], at[i + 1]))
    edges = [(p, line, q, line, 0, q - p) if k == 0 else (line, p, line, q, 2, q - p) for k, line, p, q in straight]
    edges += [e for x, y, s in leaves for e in ((x, y, x + s, y + s, 1, s), (x + s, y, x, y + s, 3, s))]
    points = np.array(corners, np.int64)
    return points[:, 0], points[:, 1], tuple(np.array(edges, np.int64).T)


def constants(x: np.ndarray, y: np.ndarray) -> tuple:
    """The line of each of the four families through each point."""
    return y, x - y, x, x + y


def meeting(lines: list[np.ndarray], cols: int, rows: int) -> tuple[np.ndarray, np.ndarray]:
    """Points of the frame where lines of two families meet."""
    if (cols + 1) * (rows + 1) <= MOST_LATTICE:
        x, y = (v.ravel() for v in np.meshgrid(np.arange(cols + 1), np.arange(rows + 1), indexing="ij"))
        hit = sum(on_lines(c, line).astype(np.int8) for c, line in zip(constants(x, y), lines))
        return x[hit >= 2], y[hit >= 2]
    found = []
    for a in range(4):
        for b in range(a + 1, 4):
            p, q = (v.ravel() for v in np.meshgrid(lines[a], lines[b]))
            if (a, b) == (1, 3):
                even = (p + q) % 2 == 0
                p, q = p[even], q[even]
            at = {(0, 1): (p + q, p), (0, 2): (q, p), (0, 3): (q - p, p), (1, 2): (q, q - p), (1, 3): ((p + q) // 2, (q - p) // 2), (2, 3): (p, q - p)}[a, b]
            ok = (at[0] >= 0) & (at[0] <= cols) & (at[1] >= 0) & (at[1] <= rows)
            found.append(np.unique(at[0][ok] * (rows + 1) + at[1][ok]))
    both = np.unique(np.concatenate(found))
    return both // (rows + 1), both % (rows + 1)


def on_lines(c: np.ndarray, line: np.ndarray) -> np.ndarray:
    """Which constants are among the sorted lines."""
    at = np.searchsorted(line, c)
    return (at < len(line)) & (line[np.minimum(at, len(line) - 1)] == c)


def hanan(f: dict, sites: np.ndarray, iterations: int) -> tuple[np.ndarray, np.ndarray, Edges]:
    d = f["d"]
    x, y = (2 * (sites - np.array([f["x0"], f["y0"]])) + d).T // (2 * d)
    for _ in range(iterations):
        lines = [np.unique(c) for c in constants(x, y)]
        x, y = meeting(lines, f["cols"], f["rows"])
    parts = []
    for k, (c, at) in enumerate(zip(constants(x, y), (x, x, y, x))):
        i = np.flatnonzero(on_lines(c, lines[k]))
        i = i[np.lexsort((at[i], c[i]))]
        i, j = i[:-1], i[1:]
        same = c[i] == c[j]
        i, j = i[same], j[same]
        a, b = (j, i) if k == 3 else (i, j)  # family 3 is listed from its right end
        parts.append((x[a], y[a], x[b], y[b], np.full(len(i), k), at[j] - at[i]))
    return x, y, joined(parts)


def octilinear(kind: str, f: dict, sites: np.ndarray) -> tuple[np.ndarray, np.ndarray, Edges]:
    if kind == "full":
        return rows_between(np.zeros(f["rows"] + 1, np.int64), np.full(f["rows"] + 1, f["cols"]), 0, OCTI, (0, 1, 2, 3))
    if kind == "hull":
        return rows_between(*hull_rows(f, sites), 0, OCTI, (0, 1, 2, 3))
    if kind == "quadtree":
        return quadtree(f, sites)
    if kind.startswith("ohg"):
        return hanan(f, sites, int(kind[3:]))
    raise ValueError(kind)


def triangular(f: dict) -> tuple[np.ndarray, np.ndarray, Edges]:
    y = np.arange(int(np.ceil(np.sqrt(4.0 * f["rows"] * f["rows"] / 3))) + 1)
    return rows_between(-(y // 2), (2 * f["cols"] + y) // 2 - y, 0, HEXA, (0, 1, 2))


def orthoradial(f: dict, doubling: bool, b: int = 8) -> tuple[np.ndarray, np.ndarray, np.ndarray, Edges, np.ndarray]:
    """(ring, slot, slots of the ring, edges, weights)."""
    rings = np.arange(1, f["rings"] + 2)
    slots = np.array([b << (int(r).bit_length() - 1) for r in rings]) if doubling else np.full(len(rings), b)
    n = slots[:-1]
    x, at = np.repeat(rings[:-1], n), np.repeat(np.arange(len(n)), n)
    y, own, out = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n), slots[at], slots[at + 1]
    one, zero, inner, four = np.ones(len(x), np.int64), np.zeros(len(x), np.int64), x < f["rings"], np.arange(4)
    parts = [(x, y, x, (y + 1) % own, one, one), tuple(v[inner] for v in (x, y, x + 1, y * (out // own), zero, one)), (four * 0, four * 0, four * 0 + 1, four * b // 4, four * 0, four * 0 + 1)]
    w = np.concatenate([np.floor(x * float(b) / own * 1e6 + 0.5) / 1e6, np.ones(inner.sum()), np.ones(4)])
    return np.append(x, 0), np.append(y, 0), np.append(own, 1), joined(parts), w


def grid_arrays(kind: str, layout: str, f: dict, sites: np.ndarray) -> tuple[tuple, tuple]:
    """((gid, px, py), (a, pa, b, pb, w, span)) of one map."""
    n, c180 = LAYOUT_DEGREE[layout], BEND_COSTS[layout][0]
    if layout == "ortho":
        x, y, own, e, w = orthoradial(f, kind == "pseudo_ortho")
        angle = 2 * 3.141592653589793 * y / own
        px, py = f["ox"] + x * np.cos(angle), f["oy"] + x * np.sin(angle)
        out = np.where(e[0] == 0, e[3] * 4 // 8, e[4])
    else:
        x, y, e = octilinear(kind, f, sites) if layout == "octi" else triangular(f)
        px, py = (x, y) if layout == "octi" else (x + y / 2, y * np.sqrt(3.0) / 2)
        w, out = e[5] + (e[5] - 1) * c180, e[4]
    return (key(x, y), px, py), (key(e[0], e[1]), out, key(e[2], e[3]), (e[4] + n // 2) % n, w, e[5])


def structs(rows: list[tuple], names: tuple[str, ...], kinds: tuple) -> pa.Array:
    """One list of structs for each row of arrays."""
    offsets = np.cumsum([0] + [len(r[0]) for r in rows]).astype(np.int32)
    columns = [pa.array(np.concatenate([r[k] for r in rows]).astype(t)) for k, t in enumerate(kinds)]
    return pa.ListArray.from_arrays(pa.array(offsets), pa.StructArray.from_arrays(columns, list(names)))


def gridded(maps: DataFrame) -> DataFrame:
    """Rows (net, grid, layout, frame, sites, ..) with the points and edges of their grids in place of frame and sites."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, SLICE):
                batch = whole.slice(at, SLICE)
                points, edges = [], []
                for net, kind, layout, frame, sites in zip(*(batch.column(c).to_pylist() for c in ("net", "grid", "layout", "frame", "sites"))):
                    if kind == "full" and (n := (frame["cols"] + 1) * (frame["rows"] + 1)) > MOST_LATTICE:  # the router takes far fewer
                        raise ValueError(f"{net}: {n} points are too many for one task")
                    p, e = grid_arrays(kind, layout, frame, np.array([(s["x"], s["y"]) for s in sites], np.int64).reshape(-1, 2))
                    points.append(p)
                    edges.append(e)
                kept = [c for c in batch.schema.names if c not in ("frame", "sites")]
                made = [structs(points, ("gid", "px", "py"), (np.int64, np.float64, np.float64)), structs(edges, ("a", "pa", "b", "pb", "w", "span"), (np.int64, np.int32, np.int64, np.int32, np.float64, np.int32))]
                yield pa.RecordBatch.from_arrays([batch.column(c) for c in kept] + made, names=[*kept, "points", "grid_edges"])

    kept = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in maps.schema if f.name not in ("frame", "sites"))
    return maps.mapInArrow(run, f"{kept}, {POINTS}, {EDGES}")


def found_steps(points: np.ndarray, edges: tuple, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, ...]:
    """(there, pa, pb, w) of the steps a -> b: the grid edge that each of them takes, if any."""
    gids = np.unique(points)
    place = lambda g: np.minimum(np.searchsorted(gids, g), len(gids) - 1)
    ga, pa_, gb, pb_, w, _ = edges
    codes = np.concatenate([place(ga) * len(gids) + place(gb), place(gb) * len(gids) + place(ga)])
    order = np.argsort(codes, kind="stable")
    codes = codes[order]
    at = np.minimum(np.searchsorted(codes, place(a) * len(gids) + place(b)), len(codes) - 1)
    there = (codes[at] == place(a) * len(gids) + place(b)) & (gids[place(a)] == a) & (gids[place(b)] == b)
    row = order[at]
    return there, np.concatenate([pa_, pb_])[row], np.concatenate([pb_, pa_])[row], np.concatenate([w, w])[row]


def stepped(maps: DataFrame) -> DataFrame:
    """(net, grid, solver, seed, edge_id, k, a, b, pa, pb, w, come): the steps of all paths with the grid edges they take.

    ``maps``: (net, grid, layout, frame, sites, solver, seed, paths), paths being (edge_id, gids). ``come`` is the port by which the step before
    arrived, null at a path's first; pa, pb and w are null for a step that is no grid edge.
    """
    run_by = ("net", "grid", "solver", "seed")
    kinds = {"edge_id": "bigint", "k": "int", "a": "bigint", "b": "bigint", "pa": "int", "pb": "int", "w": "double", "come": "int"}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for start in range(0, whole.num_rows, SLICE):
                batch = whole.slice(start, SLICE)
                for i, (net, kind, layout, frame, sites) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("net", "grid", "layout", "frame", "sites")))):
                    flat = pc.list_flatten(batch.column("paths").slice(i, 1))
                    ids, gids = (pc.struct_field(flat, c) for c in ("edge_id", "gids"))
                    size = pc.list_value_length(gids).to_numpy(zero_copy_only=False).astype(np.int64)
                    every = pc.list_flatten(gids).to_numpy(zero_copy_only=False).astype(np.int64)
                    path = np.repeat(np.arange(len(size)), size)
                    step = np.flatnonzero(path[:-1] == path[1:])
                    if not len(step):
                        continue
                    p, e = grid_arrays(kind, layout, frame, np.array([(s["x"], s["y"]) for s in sites], np.int64).reshape(-1, 2))
                    there, out, into, w = found_steps(p[0], e, every[step], every[step + 1])
                    first = np.append(True, path[step][1:] != path[step][:-1])
                    k = step - np.repeat(np.cumsum(size) - size, size)[step]
                    come, unknown = np.append(0, into[:-1]), first | np.append(True, ~there[:-1])
                    edge_id = ids.to_numpy(zero_copy_only=False)[path[step]]
                    made = [pa.array(edge_id.astype(np.int64)), pa.array(k.astype(np.int32)), pa.array(every[step]), pa.array(every[step + 1])]
                    made += [pa.array(v.astype(t), mask=~there) for v, t in ((out, np.int32), (into, np.int32), (w, np.float64))] + [pa.array(come.astype(np.int32), mask=unknown)]
                    whose = [pa.array([batch.column(c)[i].as_py()] * len(step), type=batch.schema.field(c).type) for c in run_by]
                    yield pa.RecordBatch.from_arrays(whose + made, names=[*run_by, *kinds])

    schema = ", ".join(f"{n} {t}" for n, t in {"net": "string", "grid": "string", "solver": "string", "seed": "int", **kinds}.items())
    return maps.select(*run_by, "layout", "frame", "sites", "paths").mapInArrow(run, schema)
