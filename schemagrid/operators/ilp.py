"""The exact model as an integer program: its size by formula, its rows for small inputs, and LP text.

For m input edges, n input nodes, C candidates, N grid points, M grid edges, xn and xm extended nodes and
edges, K crossing pairs and degrees delta: columns are arcs (both ways over every extended edge, for
each input edge), placements, and rotation positions with wrap flags; rows are listed in ``ROWS``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schema import RADIUS
from .extended import candidates, extended, grid_size, key
from .prep import degrees, rotation

ROWS = {
    "place": "n", "injective": "n_points", "flow_port": "m * (xn - n_points)", "flow_hub": "m * n_points", "own_hub": "m * n_points",
    "disjoint": "n_points", "edge_once": "n_edges", "crossing": "k", "rotation": "2 * d3 + n3",
}


def parameters(nodes: DataFrame, edges: DataFrame, points: DataFrame, grid_edges: DataFrame, crossings: DataFrame, cand: DataFrame) -> DataFrame:
    """One row for each net: m, n, c, n_points, n_edges, xn, xm, k, and d3, n3 over nodes of three edges or more."""
    size = grid_size(points, grid_edges).select("net", F.col("n").alias("n_points"), F.col("m").alias("n_edges"), "xn", "xm")
    deg = degrees(edges).where("deg >= 3").groupBy("net").agg(F.sum("deg").alias("d3"), F.count("*").alias("n3"))
    out = nodes.groupBy("net").agg(F.count("*").alias("n")).join(edges.groupBy("net").agg(F.count("*").alias("m")), "net").join(size, "net")
    for df, name in ((cand, "c"), (crossings, "k")):
        out = out.join(df.groupBy("net").agg(F.count("*").alias(name)), "net", "left")
    return out.join(deg, "net", "left").fillna(0, ["c", "k", "d3", "n3"])


def ilp_sizes(params: DataFrame) -> DataFrame:
    """(net, n_rows, n_cols) by formula."""
    return params.select("net", F.expr(" + ".join(f"({x})" for x in ROWS.values())).alias("n_rows"), F.expr("2 * m * xm + c + 2 * d3").alias("n_cols"))


def model(nodes: DataFrame, edges: DataFrame, points: DataFrame, grid_edges: DataFrame, crossings: DataFrame, frames: DataFrame, radius: float = RADIUS) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(cols, rows, coefs) of the program of each net: (net, col, obj), (net, row, sense, rhs), (net, row, col, a).

    The product of input edges and extended edges is made by joining on the net; it is meant for small nets, sizes of
    large ones come from ``ilp_sizes``.
    """
    xn, xe = extended(points, grid_edges)
    e = edges.select("net", "edge_id", "u", "v")
    arcs = xe.select("net", "kind", "w", F.inline(F.array(F.struct("a", "pa", "b", "pb"), F.struct(F.col("b").alias("a"), F.col("pb").alias("pa"), F.col("a").alias("b"), F.col("pa").alias("pb")))))
    x = e.join(arcs, "net").withColumn("col", F.concat_ws("_", F.lit("x"), "edge_id", "a", F.expr("pa + 1"), "b", F.expr("pb + 1")))
    cand = candidates(nodes, points, frames, radius).withColumn("gid", key("gx", "gy")).withColumn("col", F.concat_ws("_", F.lit("y"), "node_id", "gid"))
    rot = rotation(nodes, edges).where("deg >= 3")
    pi = rot.select("net", "node_id", "edge_id", "pos", "deg", F.concat_ws("_", F.lit("pi"), "node_id", "edge_id").alias("col"), F.concat_ws("_", F.lit("wrap"), "node_id", "edge_id").alias("wrap"))
    cols = x.select("net", "col", F.col("w").alias("obj")).unionByName(cand.select("net", "col", F.col("disp").alias("obj"))).unionByName(pi.select("net", F.inline(F.array(F.struct("col", F.lit(0.0).alias("obj")), F.struct(F.col("wrap").alias("col"), F.lit(0.0).alias("obj"))))))
    hub = points.select("net", key("gx", "gy").alias("gid"))
    parts = []  # (net, row, sense, rhs, col, a)

    def row(df: DataFrame, name, sense: str, rhs, col="col", a=1.0):
        parts.append(df.select("net", name.alias("row"), F.lit(sense).alias("sense"), F.lit(float(rhs)).alias("rhs"), F.col(col).alias("col"), (F.lit(float(a)) if isinstance(a, (int, float)) else a).alias("a")))

    bare: list[DataFrame] = []  # rows without any coefficient count as well
    row(cand, F.concat_ws("_", F.lit("place"), "node_id"), "=", 1)
    row(cand, F.concat_ws("_", F.lit("inj"), "gid"), "<=", 1)
    bare.append(hub.select("net", F.concat_ws("_", F.lit("inj"), "gid").alias("row"), F.lit("<=").alias("sense"), F.lit(1.0).alias("rhs")))
    flow = x.select("net", "edge_id", "u", "v", "kind", "col", F.inline(F.array(F.struct(F.col("a").alias("gid"), F.col("pa").alias("port"), F.lit(1.0).alias("sgn")), F.struct(F.col("b").alias("gid"), F.col("pb").alias("port"), F.lit(-1.0).alias("sgn")))))
    row(flow, F.concat_ws("_", F.lit("flow"), "edge_id", "gid", F.expr("port + 1")), "=", 0, a=F.col("sgn"))
    place = cand.select("net", "node_id", "gid", F.col("col").alias("ycol"))
    for k, sgn in (("u", -1.0), ("v", 1.0)):
        at = e.join(place, (e.net == place.net) & (e[k] == place.node_id)).select(e.net, "edge_id", "gid", "ycol")
        row(at, F.concat_ws("_", F.lit("flow"), "edge_id", "gid", F.lit(0)), "=", 0, "ycol", sgn)
        row(at, F.concat_ws("_", F.lit("own"), "edge_id", "gid"), "<=", 0, "ycol", -1.0)
    row(x.where("kind = 'sink'"), F.concat_ws("_", F.lit("own"), "edge_id", F.col("a")), "<=", 0)
    bare.append(e.join(hub, "net").select("net", F.concat_ws("_", F.lit("own"), "edge_id", "gid").alias("row"), F.lit("<=").alias("sense"), F.lit(0.0).alias("rhs")))
    row(x.where("kind = 'bend'"), F.concat_ws("_", F.lit("dis"), F.col("a")), "<=", 1)
    row(cand, F.concat_ws("_", F.lit("dis"), "gid"), "<=", 1)
    bare.append(hub.select("net", F.concat_ws("_", F.lit("dis"), "gid").alias("row"), F.lit("<=").alias("sense"), F.lit(1.0).alias("rhs")))
    g = x.where("kind = 'grid'").withColumn("lo", F.least("a", "b")).withColumn("hi", F.greatest("a", "b"))
    row(g, F.concat_ws("_", F.lit("once"), "lo", "hi"), "<=", 1)
    c = crossings.select("net", *[F.least(key(f"ax{k}", f"ay{k}"), key(f"bx{k}", f"by{k}")).alias(f"l{k}") for k in (1, 2)], *[F.greatest(key(f"ax{k}", f"ay{k}"), key(f"bx{k}", f"by{k}")).alias(f"h{k}") for k in (1, 2)])
    for k in (1, 2):
        at = g.join(c, (g.net == c.net) & (g.lo == c[f"l{k}"]) & (g.hi == c[f"h{k}"])).select(g.net, "col", "l1", "h1", "l2", "h2")
        row(at, F.concat_ws("_", F.lit("cross"), "l1", "h1", "l2", "h2"), "<=", 1)
    # positions of edges around a node: pi names the port taken, and rises but for one wrap
    link = F.concat_ws("_", F.lit("port"), "node_id", "edge_id")
    row(pi, link, "=", 0, "col", -1.0)
    out = x.where("kind = 'sink'")
    for k, port in (("u", "pb"), ("v", "pa")):
        at = out.where("pa = -1" if k == "u" else "pb = -1").join(pi.select("net", "edge_id", "node_id"), ["net", "edge_id"]).where(F.col("node_id") == F.col(k))
        row(at, link, "=", 0, "col", F.col(port).cast("double"))
    w = Window.partitionBy("net", "node_id").orderBy("pos")
    nxt = pi.withColumn("next", F.coalesce(F.lead("col").over(w), F.first("col").over(w)))
    order = F.concat_ws("_", F.lit("turn"), "node_id", "edge_id")
    for col, a in (("next", 1.0), ("col", -1.0), ("wrap", 9.0)):
        row(nxt, order, ">=", 1, col, a)
    row(pi, F.concat_ws("_", F.lit("wraps"), "node_id"), "=", 1, "wrap")
    every = parts[0]
    for p in parts[1:]:
        every = every.unionByName(p)
    rows = every.select("net", "row", "sense", "rhs")
    for b in bare:
        rows = rows.unionByName(b)
    return cols, rows.distinct(), every.groupBy("net", "row", "col").agg(F.sum("a").alias("a")).where("a != 0")


def lp_lines(cols: DataFrame, rows: DataFrame, coefs: DataFrame) -> DataFrame:
    """(net, section, line): the program in LP text; one line for each row, sections in order."""
    term = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("col", "a"))), lambda s: F.concat(F.when(s["a"] < 0, "- ").otherwise("+ "), F.abs(s["a"]).cast("string"), F.lit(" "), s["col"])), " ")
    body = rows.join(coefs.groupBy("net", "row").agg(term.alias("terms")), ["net", "row"]).select("net", F.lit(2).alias("section"), F.concat(F.lit(" "), "row", F.lit(": "), "terms", F.lit(" "), "sense", F.lit(" "), F.col("rhs").cast("string")).alias("line"))
    goal = cols.where("obj != 0").select("net", F.lit(1).alias("section"), F.concat(F.lit(" + "), F.col("obj").cast("string"), F.lit(" "), "col").alias("line"))
    kinds = cols.select("net", F.when(F.col("col").startswith("pi_"), 4).otherwise(3).alias("section"), F.concat(F.lit(" "), "col").alias("line"))
    return goal.unionByName(body).unionByName(kinds)


def write_lp(lines: DataFrame, path: str) -> None:
    """LP text by net, range-partitioned by section so that each net's files are in order when put together."""
    heads = {1: "Minimize", 2: "Subject To", 3: "Binary", 4: "General"}
    nets = lines.select("net").distinct()
    head = nets.select("net", F.inline(F.array(*[F.struct(F.lit(k).alias("section"), F.lit(v).alias("line")) for k, v in heads.items()]))).withColumn("first", F.lit(0))
    end = nets.select("net", F.lit(9).alias("section"), F.lit("End").alias("line"), F.lit(0).alias("first"))
    whole = lines.withColumn("first", F.lit(1)).unionByName(head).unionByName(end)
    whole.repartitionByRange("net", "section", "first").sortWithinPartitions("net", "section", "first", "line").select("net", "line").write.partitionBy("net").mode("overwrite").text(path)
