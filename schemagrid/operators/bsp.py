"""Shortest paths over grids too large for one task: rounds of frontier joins.

Each round moves only the frontier; what is settled is joined by key. Rounds end in the shared
folder, which cuts the lineage, and ``unroll`` steps go into one round to save on rounds.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.cut import cut
from .extended import key
from .networks import union


def hops(edges: DataFrame, sources: DataFrame, unroll: int = 4) -> DataFrame:
    """(net, gid, hops): least number of grid edges from the sources (net, gid) of each net, until nothing new is reached.

    Edges go both ways, so neighbours of a round's points lie in that round, the one before or the next one: only these
    two are held against new points, and what was settled earlier is neither read nor written again.
    """
    arcs = edges.select("net", F.inline(F.array(F.struct(key("ax", "ay").alias("a"), key("bx", "by").alias("b")), F.struct(key("bx", "by").alias("a"), key("ax", "ay").alias("b")))))
    arcs = cut(arcs.repartition("net", "a"))
    front = cut(sources.select("net", "gid", F.lit(0).alias("hops")).distinct())
    before, parts = front.limit(0), [front]
    while True:
        made = []
        for _ in range(unroll):
            near = front.join(arcs, (front.net == arcs.net) & (front.gid == arcs.a)).select(front.net, F.col("b").alias("gid"), (F.col("hops") + 1).alias("hops")).distinct()
            known = front.select("net", "gid").unionByName(before.select("net", "gid"))
            before, front = front, near.join(known, ["net", "gid"], "left_anti")
            made.append(front)
        whole = cut(union(made))
        parts.append(whole)
        last = whole.agg(F.max("hops")).first()[0]
        if last is None or last < unroll * (len(parts) - 1):
            return union(parts)
        before, front = (whole.where(F.col("hops") == last - k) for k in (1, 0))


def route_bsp(xedges: DataFrame, sources: DataFrame, targets: DataFrame) -> DataFrame:
    """(net, cost): the cheapest path from any source to any target over the extended grid; ends when no label falls.

    xedges as ``extended.extended`` gives them; sources and targets: (net, gid, disp), hubs with the cost of standing there. Sinks
    are passed at the ends only. Labels only fall; a round goes on from labels that fell and are still below the best target.
    """
    back = F.struct(F.col("b").alias("a"), F.col("pb").alias("pa"), F.col("a").alias("b"), F.col("pa").alias("pb"))
    arcs = xedges.where("kind != 'sink'").select("net", "w", F.inline(F.array(F.struct("a", "pa", "b", "pb"), back)))
    arcs = cut(arcs.repartition("net", "a", "pa"))
    ports = xedges.where("kind = 'sink'").select("net", F.col("a").alias("gid"), F.col("pb").alias("port"))
    labels = cut(sources.join(ports, ["net", "gid"]).select("net", "gid", "port", F.col("disp").cast("double").alias("cost")))
    ends = targets.select("net", "gid", F.col("disp").cast("double").alias("end"))
    frontier = labels
    while True:
        best = labels.join(ends, ["net", "gid"]).groupBy("net").agg(F.min(F.col("cost") + F.col("end")).alias("best"))
        alive = frontier.join(F.broadcast(best), "net", "left").where("best IS NULL OR cost < best")
        moved = alive.alias("f").join(arcs.alias("e"), F.expr("f.net = e.net AND f.gid = e.a AND f.port = e.pa")).select("f.net", F.col("b").alias("gid"), F.col("pb").alias("port"), (F.col("cost") + F.col("w")).alias("cost"))
        new = moved.groupBy("net", "gid", "port").agg(F.min("cost").alias("cost"))
        old = labels.select("net", "gid", "port", F.col("cost").alias("old"))
        both = cut(new.join(old, ["net", "gid", "port"], "full").select("net", "gid", "port", F.least("cost", "old").alias("cost"), (F.col("old").isNull() | (F.col("cost") < F.col("old") - 1e-12)).alias("fell")))
        labels, frontier = both.drop("fell"), both.where("fell").drop("fell")
        if frontier.isEmpty():
            break
    return labels.join(ends, ["net", "gid"]).groupBy("net").agg(F.round(F.min(F.col("cost") + F.col("end")), 6).alias("cost"))
