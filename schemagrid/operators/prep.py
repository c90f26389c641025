"""Input preparation: cell size, frame, snapping, rotation, contraction, node splitting, planarisation."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.cut import cut


def ends(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges with the positions of both ends (xu, yu, xv, yv)."""
    a, b = (nodes.select("net", F.col("node_id").alias(k), F.col("x").alias(f"x{k}"), F.col("y").alias(f"y{k}")) for k in "uv")
    return edges.join(a, ["net", "u"]).join(b, ["net", "v"])


def cell_size(nodes: DataFrame, edges: DataFrame, stations_only: bool = False, scale: float = 1.0) -> DataFrame:
    """(net, d): mean integer length of the edges, times ``scale``; to be taken before contraction.

    ``stations_only`` counts edges between stations alone.
    """
    at = ends(edges, nodes)
    if stations_only:
        keep = nodes.where("is_station").select("net", "node_id")
        for k in "uv":
            at = at.join(keep.withColumnRenamed("node_id", k), ["net", k], "left_semi")
    return mean_length(at, scale)


def mean_length(at: DataFrame, scale: float = 1.0) -> DataFrame:
    """(net, d) of edges with the positions of both ends."""
    length = F.floor(F.sqrt(((F.col("xu") - F.col("xv")) * (F.col("xu") - F.col("xv")) + (F.col("yu") - F.col("yv")) * (F.col("yu") - F.col("yv"))).cast("double"))).cast("bigint")
    d = F.expr("s div n") if scale == 1.0 else F.floor(F.expr("s div n") * F.lit(scale)).cast("bigint")
    return at.groupBy("net").agg(F.sum(length).alias("s"), F.count("*").alias("n")).select("net", F.greatest(d, F.lit(1).cast("bigint")).alias("d"))


def frame(nodes: DataFrame, d: DataFrame, pad_cells: int = 1) -> DataFrame:
    """(net, d, x0, y0, cols, rows): the padded bounding box in cells; one row for each net.

    Lattice points are 0..cols by 0..rows.
    """
    box = nodes.groupBy("net").agg(F.min("x").alias("a"), F.max("x").alias("b"), F.min("y").alias("c"), F.max("y").alias("e"))
    pad = f"{pad_cells} * d"
    return box.join(d, "net").select(
        "net", "d", F.expr(f"a - {pad}").alias("x0"), F.expr(f"c - {pad}").alias("y0"),
        F.expr(f"(b - a + 2 * {pad} + d - 1) div d").alias("cols"), F.expr(f"(e - c + 2 * {pad} + d - 1) div d").alias("rows"),
    )


def snap(nodes: DataFrame, frames: DataFrame) -> DataFrame:
    """Nodes with the nearest lattice point (gx, gy); ties go up. ``frames`` has one row for each net."""
    at = nodes.join(frames, "net")
    return at.select(*nodes.columns, *[F.expr(f"cast((2 * ({c} - {c}0) + d) div (2 * d) AS int)").alias(f"g{c}") for c in "xy"])


def half_edges(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Each edge once from either end: (net, node_id, other, edge_id, dx, dy)."""
    at = ends(edges, nodes)
    out = at.select("net", "edge_id", F.explode(F.array(F.struct(F.col("u").alias("node_id"), F.col("v").alias("other"), F.expr("xv - xu").alias("dx"), F.expr("yv - yu").alias("dy")), F.struct(F.col("v").alias("node_id"), F.col("u").alias("other"), F.expr("xu - xv").alias("dx"), F.expr("yu - yv").alias("dy")))).alias("h"))
    return out.select("net", "h.node_id", "h.other", "edge_id", "h.dx", "h.dy")


def rotation(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(net, node_id, edge_id, pos, deg): edges around each node against the clock from east; ties by edge id.

    The order is by half plane and then by angle; different directions of integer vectors in a
    box of 10**4 differ by more than 10**-9, far above the error of the angle.
    """
    w = Window.partitionBy("net", "node_id")
    half = F.expr("CASE WHEN dy > 0 OR (dy = 0 AND dx > 0) THEN 0 ELSE 1 END")
    # due west opens the lower half plane, where atan2 would put it last
    angle = F.when(F.expr("dy = 0 AND dx < 0"), -4.0).otherwise(F.round(F.atan2(F.col("dy").cast("double"), F.col("dx").cast("double")), 10))
    order = w.orderBy(half, angle, "edge_id")
    h = half_edges(edges, nodes)
    return h.select("net", "node_id", "edge_id", F.row_number().over(order).alias("pos"), F.count("*").over(w).cast("int").alias("deg"))


def chunks(nodes: DataFrame, edges: DataFrame, max_degree: int, keep: str = "bounded") -> DataFrame:
    """The rotation with the chunk of each edge."""
    first, inner = (max_degree - 1 if keep == "bounded" else max_degree), max_degree - 2
    if inner < 1:
        raise ValueError("a maximum degree of at least 3 is needed")
    # chunks behind the first: all but the last hold ``inner`` edges, the last holds up to inner + 1
    most = f"greatest(1, ((deg - {first} - 1 + {inner} - 1) div {inner}))"
    chunk = f"CASE WHEN deg <= {max_degree} OR pos <= {first} THEN 0 ELSE least(1 + (pos - {first} - 1) div {inner}, {most}) END"
    return rotation(nodes, edges).withColumn("chunk", F.expr(f"cast({chunk} AS int)"))


def chains(nodes: DataFrame, edges: DataFrame, placed: DataFrame) -> DataFrame:
    """A new id for each node and chunk from 1 on; placed: ``chunks``.

    New ids count down, within their net, from the least id there, of nodes and edges, or 0: they meet no other id
    however many edges a node has. The result has (net, node_id, chunk, new_id, before), before being the chunk's
    predecessor in the chain. Only split nodes are numbered, one window for each net over their chunks.
    """
    ids = nodes.select("net", F.col("node_id").alias("i")).unionByName(edges.select("net", F.col("edge_id").alias("i")))
    least = ids.groupBy("net").agg(F.least(F.min("i"), F.lit(0)).alias("least"))
    rank = F.row_number().over(Window.partitionBy("net").orderBy("node_id", "chunk"))
    made = placed.where("chunk > 0").select("net", "node_id", "chunk").distinct().withColumn("rank", rank).join(least, "net")
    made = made.withColumn("new_id", F.col("least") - F.col("rank"))
    before = F.when(F.col("chunk") == 1, F.col("node_id")).otherwise(F.col("new_id") + 1)
    return made.select("net", "node_id", "chunk", "new_id", before.alias("before"))


def split_parts(nodes: DataFrame, edges: DataFrame, max_degree: int, keep: str = "bounded") -> tuple[DataFrame, DataFrame]:
    """What ``split_nodes`` and ``split_rotation`` start from: (``chunks``, ``chains``)."""
    placed = chunks(nodes, edges, max_degree, keep)
    return placed, chains(nodes, edges, placed)


def split_nodes(nodes: DataFrame, edges: DataFrame, max_degree: int, keep: str = "bounded", parts: tuple[DataFrame, DataFrame] | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(nodes, edges, log): nodes of more than ``max_degree`` edges become chains of nodes at the same place.

    The first node of a chain keeps the first edges in rotation order, the last one the last; each
    link between neighbours carries the lines of all edges behind it. With ``keep='bounded'`` the first node keeps
    max_degree - 1 edges and inner ones max_degree - 2, so that links fit in; with ``'literal'`` the first keeps max_degree.
    Everything is arithmetic on the position in the rotation: the chunk of an edge, new ids (see ``chains``), links.
    A link has the id of the new node that it leads to. ``parts``: ``chunks`` and ``chains``, if they are made already.
    """
    placed, made = parts or split_parts(nodes, edges, max_degree, keep)
    moved = placed.where("chunk > 0").join(made, ["net", "node_id", "chunk"]).select("net", "edge_id", "node_id", F.col("new_id").alias("to"))
    pair = moved.groupBy("net", "edge_id").agg(F.map_from_entries(F.collect_list(F.struct("node_id", "to"))).alias("m"))
    kept = edges.join(pair, ["net", "edge_id"], "left")
    a, b = (F.coalesce(F.col("m")[F.col(k)], F.col(k)) for k in "uv")
    kept = kept.select("net", "edge_id", F.least(a, b).alias("u"), F.greatest(a, b).alias("v"), "lines")
    lines = placed.where("chunk > 0").join(edges.select("net", "edge_id", "lines"), ["net", "edge_id"])
    behind = lines.withColumn("chunk", F.explode(F.expr("sequence(1, chunk)"))).groupBy("net", "node_id", "chunk").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("lines")))).alias("lines"))
    links = behind.join(made, ["net", "node_id", "chunk"]).select("net", F.col("new_id").alias("edge_id"), F.least("before", "new_id").alias("u"), F.greatest("before", "new_id").alias("v"), "lines")
    at = made.join(nodes.select("net", "node_id", "x", "y"), ["net", "node_id"])
    out = nodes.unionByName(at.select("net", F.col("new_id").alias("node_id"), "x", "y", F.lit(False).alias("is_station")))
    return out, kept.unionByName(links), made.select("net", "node_id", "new_id")


def split_rotation(nodes: DataFrame, edges: DataFrame, max_degree: int, parts: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """(net, node_id, edge_id, pos, deg) after ``split_nodes``: a link takes the place of the edges behind it.

    Around a node of a chain stand the link back, its own edges in their old order, and the link on.
    """
    placed, made = parts or split_parts(nodes, edges, max_degree)
    own = placed.join(made, ["net", "node_id", "chunk"], "left").select("net", F.coalesce("new_id", "node_id").alias("node_id"), "edge_id", "pos")
    back = made.select("net", F.col("new_id").alias("node_id"), F.col("new_id").alias("edge_id"), F.lit(0).alias("pos"))
    on = made.select("net", F.col("before").alias("node_id"), F.col("new_id").alias("edge_id"), F.lit(2**31 - 1).alias("pos"))
    w = Window.partitionBy("net", "node_id")
    return own.unionByName(back).unionByName(on).select("net", "node_id", "edge_id", F.row_number().over(w.orderBy("pos")).alias("pos"), F.count("*").over(w).cast("int").alias("deg"))


def degrees(edges: DataFrame) -> DataFrame:
    """(net, node_id, deg)."""
    return edges.select("net", F.explode(F.array("u", "v")).alias("node_id")).groupBy("net", "node_id").agg(F.count("*").alias("deg"))


def contract_degree2(nodes: DataFrame, edges: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(nodes, edges, contracted): chains of nodes with two edges of equal lines become one edge.

    ``contracted`` has (net, edge_id, node_id, pos), pos counted from the edge's u. Pointer doubling: each inner node
    holds, for both directions, the node it reaches and the steps to it; each round doubles the steps, so a chain of
    length n takes log2(n) rounds. The new edge has the least id of the edges of its chain, which no other edge has. Rings without an end stay as they are; so do chains whose
    ends already share an edge or a parallel chain, as the result has no parallel edges.
    """
    both = edges.select("net", "edge_id", "lines", F.explode(F.array(F.struct(F.col("u").alias("a"), F.col("v").alias("b")), F.struct(F.col("v").alias("a"), F.col("u").alias("b")))).alias("h")).select("net", "edge_id", "lines", "h.a", "h.b")
    inner = both.groupBy("net", "a").agg(F.count("*").alias("n"), F.count_distinct("lines").alias("k"), F.collect_list(F.struct("b", "edge_id")).alias("h"), F.first("lines").alias("lines")).where("n = 2 AND k = 1")
    inner = cut(inner.select("net", F.col("a").alias("node_id"), F.array_sort("h").alias("h"), "lines"))
    # a pointer goes from an inner node, away from one neighbour, over the other
    hop = inner.select("net", "node_id", "lines", F.explode(F.expr("array(struct(h[0].b AS came, h[1].b AS at, h[1].edge_id AS e), struct(h[1].b AS came, h[0].b AS at, h[0].edge_id AS e))")).alias("p")).select("net", "node_id", "lines", F.col("p.came").alias("came"), F.col("p.at").alias("at"), F.col("node_id").alias("last"), F.lit(1).alias("steps"))
    hop = cut(hop)
    while True:
        nxt = hop.select("net", F.col("node_id").alias("at"), F.col("came").alias("last"), F.col("at").alias("at2"), F.col("last").alias("last2"), F.col("steps").alias("steps2"))
        grown = hop.join(nxt, ["net", "at", "last"], "left").select("net", "node_id", "lines", "came", F.coalesce("at2", "at").alias("at"), F.coalesce("last2", "last").alias("last"), (F.col("steps") + F.coalesce("steps2", F.lit(0))).alias("steps"), F.col("steps2").isNotNull().alias("moved"))
        # a ring never ends: pointers longer than the number of inner nodes go round
        grown = cut(grown)
        longest = inner.groupBy("net").agg(F.count("*").alias("n_inner"))
        alive = grown.join(longest, "net").where("moved AND steps <= n_inner")
        hop = grown.drop("moved")
        if alive.isEmpty():
            break
    heads = inner.select("net", F.col("node_id").alias("at"), F.lit(True).alias("is_inner"))
    done = hop.join(heads, ["net", "at"], "left").where("is_inner IS NULL")
    sides = done.groupBy("net", "node_id").agg(F.array_sort(F.collect_list(F.struct(F.col("at").alias("head"), "steps", F.col("last").alias("last")))).alias("s"), F.first("lines").alias("lines")).where("size(s) = 2 AND s[0].head != s[1].head")
    chain = sides.select("net", "node_id", "lines", F.col("s")[0]["head"].alias("u"), F.col("s")[1]["head"].alias("v"), F.col("s")[0]["steps"].alias("pos"), F.col("s")[0]["last"].alias("first_inner"))
    own = inner.select("net", "node_id", F.least(F.col("h")[0]["edge_id"], F.col("h")[1]["edge_id"]).alias("e"))
    by_ends = chain.join(own, ["net", "node_id"]).groupBy("net", "u", "v").agg(F.count_distinct("first_inner").alias("n"), F.first("lines").alias("lines"), F.min("e").alias("edge_id"))
    direct = edges.select("net", "u", "v", F.lit(True).alias("there"))
    good = by_ends.join(direct, ["net", "u", "v"], "left").where("n = 1 AND there IS NULL").select("net", "edge_id", "u", "v", "lines")
    gone = chain.join(good.select("net", "u", "v", "edge_id"), ["net", "u", "v"])
    contracted = gone.select("net", "edge_id", "node_id", "pos")
    left = edges
    for k in "uv":
        left = left.join(gone.select("net", F.col("node_id").alias(k)), ["net", k], "left_anti")
    out = left.select("net", "edge_id", "u", "v", "lines").unionByName(good)
    return nodes.join(gone.select("net", "node_id"), ["net", "node_id"], "left_anti"), out, contracted


def planarise(nodes: DataFrame, edges: DataFrame, tile: int = 4) -> tuple[DataFrame, DataFrame]:
    """(nodes, edges) without proper crossings: a non-station node at each, at the nearest integer position.

    Candidate pairs meet on tiles of the plane (an equi-join), then the exact integer test of
    orientations decides. An edge is listed on every tile of its bounding box, so each crossing's tile has both.
    New ids count down from the least node id or 0; edges are numbered from 1 in each net.
    """
    e = ends(edges, nodes)
    cells = e.withColumn("tx", F.explode(F.expr(f"sequence(least(xu, xv) div {tile}, greatest(xu, xv) div {tile})"))).withColumn("ty", F.explode(F.expr(f"sequence(least(yu, yv) div {tile}, greatest(yu, yv) div {tile})")))
    cols = ["edge_id", "u", "v", "xu", "yu", "xv", "yv"]
    a, b = (cells.select("net", "tx", "ty", *[F.col(c).alias(f"{k}_{c}") for c in cols]) for k in "ab")
    cross = lambda p, q, r, s, t, w: f"(({r}-{p})*({w}-{q})-({s}-{q})*({t}-{p}))"
    o1, o2 = cross("a_xu", "a_yu", "a_xv", "a_yv", "b_xu", "b_yu"), cross("a_xu", "a_yu", "a_xv", "a_yv", "b_xv", "b_yv")
    o3, o4 = cross("b_xu", "b_yu", "b_xv", "b_yv", "a_xu", "a_yu"), cross("b_xu", "b_yu", "b_xv", "b_yv", "a_xv", "a_yv")
    hit = a.join(b, ["net", "tx", "ty"]).where(f"a_edge_id < b_edge_id AND sign({o1}) * sign({o2}) < 0 AND sign({o3}) * sign({o4}) < 0").dropDuplicates(["net", "a_edge_id", "b_edge_id"])
    t = f"(cast({o3} AS double) / cast({o3} - {o4} AS double))"
    hit = hit.withColumn("t", F.expr(t)).select("net", "a_edge_id", "b_edge_id", *[F.expr(f"cast(round(a_{c}u + t * (a_{c}v - a_{c}u)) AS bigint)").alias(c) for c in "xy"])
    least = nodes.groupBy("net").agg(F.least(F.min("node_id"), F.lit(0)).alias("least"))
    rank = F.row_number().over(Window.partitionBy("net").orderBy("x", "y"))
    at = hit.select("net", "x", "y").distinct().withColumn("rank", rank).join(least, "net").select("net", "x", "y", (F.col("least") - F.col("rank")).alias("node_id"))
    known = nodes.select("net", "x", "y", F.col("node_id").alias("old"))
    at = at.join(known, ["net", "x", "y"], "left").groupBy("net", "x", "y", "node_id").agg(F.min("old").alias("old"))
    points = at.where("old IS NULL").select("net", "node_id", "x", "y", F.lit(False).alias("is_station"))
    on = hit.select("net", F.explode(F.array("a_edge_id", "b_edge_id")).alias("edge_id"), "x", "y").distinct().join(at, ["net", "x", "y"]).select("net", "edge_id", F.coalesce("old", "node_id").alias("node_id"), "x", "y")
    stops = e.select("net", "edge_id", "lines", F.explode(F.array(F.struct(F.col("u").alias("node_id"), F.col("xu").alias("x"), F.col("yu").alias("y")), F.struct(F.col("v").alias("node_id"), F.col("xv").alias("x"), F.col("yv").alias("y")))).alias("p"))
    whole = stops.select("net", "edge_id", "p.node_id", "p.x", "p.y").unionByName(on)
    start = e.select("net", "edge_id", "lines", "xu", "yu")
    order = Window.partitionBy("net", "edge_id").orderBy(F.expr("(x - xu) * (x - xu) + (y - yu) * (y - yu)"), "node_id")
    steps = whole.join(start, ["net", "edge_id"]).withColumn("to", F.lead("node_id").over(order)).withColumn("i", F.row_number().over(order)).where("to IS NOT NULL AND to != node_id")
    out = steps.select("net", F.least("node_id", "to").alias("u"), F.greatest("node_id", "to").alias("v"), "lines").groupBy("net", "u", "v").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("lines")))).alias("lines"))
    order = Window.partitionBy("net").orderBy("u", "v")
    return nodes.unionByName(points), out.select("net", F.row_number().over(order).cast("bigint").alias("edge_id"), "u", "v", "lines")
