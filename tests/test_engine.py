"""Plans, sources, sinks, independence of partitions."""

import json

import pytest
from pyspark.sql import functions as F

from schemagrid.functions import scalar
from schemagrid.operators import grids, ilp, measures, networks, prep
from schemagrid.plans import experiments, problem
from schemagrid.plans.cut import cut
from schemagrid.queries import registry
from schemagrid.queries.common import base
from schemagrid.queries.maps import frame_of
from schemagrid.schema import LAYOUT_DEGREE
from schemagrid.sources import sinks, tables

from .conftest import SMALL
from .test_examples import frame


def plan(df) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_filters_and_columns_reach_the_scan(spark):
    text = plan(networks.raw_stations(spark, SMALL, "supplier_net"))
    assert "ReadSchema: struct<l_suppkey:bigint,l_extendedprice:double>" in text and "ReadSchema: struct<s_suppkey:bigint,s_acctbal:double>" in text
    text = plan(registry.queries()["op_asof_events"](spark, SMALL))
    assert "PushedFilters: [In(event_type, [click,purchase])]" in text and "props" not in text.split("ReadSchema")[1].split("\n")[0]


@pytest.mark.parametrize("make", [grids.full_nodes, grids.full_edges, grids.triangular_nodes])
def test_lattices_are_made_without_shuffle_or_python(spark, make):
    text = plan(make(frame_of(spark, 50, 50)))
    assert "Exchange" not in text and "Python" not in text and "Pandas" not in text


def test_no_cartesian_products(spark):
    b = base(spark, SMALL)
    for df in (grids.crossing_pairs(b.grid("full")[1]), grids.hanan_grid(prep.snap(b.nodes, b.frames), b.frames)[1], networks.trade(spark, SMALL), prep.rotation(b.nodes, b.edges)):
        assert "CartesianProduct" not in plan(df) and "BroadcastNestedLoopJoin" not in plan(df)


def test_items_are_not_grouped_by_order_before_the_joins(spark):
    assert "keys=[l_orderkey" not in plan(networks.trade(spark, SMALL))


def test_derived_edges_read_no_station_fact_again(spark):
    from schemagrid.schema import NETS

    text = plan(networks.networks(spark, SMALL, NETS)[1])
    assert "l_extendedprice" not in text and "c_acctbal" not in text and "s_acctbal" not in text


def test_cell_sizes_need_no_stops(spark):
    b = base(spark, SMALL)
    d = networks.cell_size(b.nodes, b.edges)
    assert "Union" not in plan(d)
    assert sorted(d.collect()) == sorted(prep.cell_size(b.all_nodes, b.all_edges).collect())


@pytest.mark.parametrize("layout", ["octi", "ortho"])
def test_a_split_orders_the_edges_around_nodes_once(spark, monkeypatch, layout):
    b, made, rotation = base(spark, SMALL), [], prep.rotation
    monkeypatch.setattr(prep, "rotation", lambda *a: made.append(a) or rotation(*a))
    monkeypatch.setattr(b, "parts", {})
    got, limit = b.split(layout), LAYOUT_DEGREE[layout]
    assert len(made) == 1
    want = *prep.split_nodes(b.nodes, b.edges, limit)[:2], prep.split_rotation(b.nodes, b.edges, limit)
    for g, w in zip(got, want):
        assert sorted(map(str, g.collect())) == sorted(map(str, w.collect()))


def test_results_do_not_depend_on_partitions(spark):
    p = experiments.octilinear_problems(base(spark, SMALL), ("ohg1",))
    got = [sorted((r.net, r.theta, r.viol) for r in problem.solved(p, "A", parallelism=n).collect()) for n in (1, 3, 8)]
    assert got[0] == got[1] == got[2]


def test_best_of_orders(spark):
    p = experiments.octilinear_problems(base(spark, SMALL), ("full",))
    every = problem.solved(p, "greedy", seeds=3)
    best = {r.net: (r.viol, r.theta) for r in problem.best_of(every).collect()}
    for r in every.collect():
        assert best[r.net] <= (r.viol, r.theta)


def test_lp_text(spark, tmp_path):
    b = base(spark, SMALL)
    n, e = networks.micro(b.nodes.where("net = 'nation_net'"), b.edges.where("net = 'nation_net'"), 2)
    f = prep.frame(n, n.groupBy("net").agg(F.expr("cast((greatest(max(x) - min(x), max(y) - min(y)) + 1) div 2 AS bigint)").alias("d")))
    n, e, f = cut(n), cut(e), cut(f)
    points, ge = (cut(x) for x in grids.octilinear_grid("full", n, f))
    cols, rows, coefs = (cut(x) for x in ilp.model(n, e, points, ge, grids.crossing_pairs(ge), f))
    ilp.write_lp(ilp.lp_lines(cols, rows, coefs), str(tmp_path / "lp"))
    text = [r.value for r in spark.read.text(str(tmp_path / "lp")).collect()]
    assert {"Minimize", "Subject To", "Binary", "General", "End"} <= set(text)
    assert sum(": " in t for t in text) == coefs.select("net", "row").distinct().count() <= rows.count()
    assert coefs.join(cols, ["net", "col"], "left_anti").count() == 0  # no unknown columns


def test_relaxed_images_are_repaired_by_nodes_where_paths_meet(spark):
    from schemagrid.operators.drawing import insert_crossing_nodes
    from schemagrid.queries.routes import solved

    r = solved(spark, SMALL)
    shared = measures.shared_points(r).select("net", "grid").distinct()
    assert insert_crossing_nodes(r).join(r.where("viol = 0"), ["net", "grid"], "left_semi").count() == 0
    assert insert_crossing_nodes(r).select("net", "grid").distinct().exceptAll(shared).count() == 0


def test_sources(spark, tmp_path):
    (tmp_path / "n.csv").write_text("net,node_id,x,y,is_station\na,1,5,6,true\n")
    assert tables.nodes_from_csv(spark, str(tmp_path / "n.csv")).collect()[0].node_id == 1
    (tmp_path / "e.json").write_text(json.dumps({"net": "a", "edge_id": 1, "u": 7, "v": 2, "lines": ["b", "a", "b"]}) + "\n")
    e = tables.edges_from_json(spark, str(tmp_path / "e.json")).first()
    assert (e.u, e.v, e.lines) == (2, 7, ["a", "b"])
    shapes = [[[0, 0], [5, 5]], [[5, 5], [9, 0]], [[5, 5], [0, 0]]]
    (tmp_path / "f.json").write_text("".join(json.dumps({"type": "Feature", "geometry": {"type": "LineString", "coordinates": c}, "properties": {"lines": [f"l{k}"]}}) + "\n" for k, c in enumerate(shapes)))
    nodes, edges = tables.edges_from_features(spark, str(tmp_path / "f.json"), "a")
    assert nodes.count() == 3 and sorted(r.lines for r in edges.collect()) == [["l0", "l2"], ["l1"]]


def test_sinks(spark, tmp_path):
    points = grids.full_nodes(frame(spark, 3, 3))
    sinks.write_grid(points, str(tmp_path / "g"))
    back = spark.read.parquet(str(tmp_path / "g")).where("net = 't'")
    assert back.count() == 16 and "PartitionFilters: [isnotnull(net" in plan(back)
    sinks.write_bucketed(points, "points_by_place", 4, ("gx", "gy"))
    t = spark.table("points_by_place")
    text = plan(t.join(t.withColumnRenamed("net", "other"), ["gx", "gy"]).hint("merge"))
    assert t.count() == 16 and "hashpartitioning" not in text
    spark.sql("DROP TABLE points_by_place")


def test_sql_functions(spark):
    scalar.register(spark)
    r = spark.sql("SELECT sg_octile(3, -4), sg_snap(26, 1, 10), sg_ring_slots(5, 8), sg_bend(8, 1, 5), sg_preserved_weight(3, 2, 0.5), sg_wkt(array(named_struct('x', 1D, 'y', 2D)))").first()
    assert tuple(r) == (4.0, 3, 32, 0, 7.0, "LINESTRING (1.0 2.0)")


def test_empty_networks(spark):
    b = base(spark, SMALL)
    none = b.nodes.where("false"), b.edges.where("false"), b.frames.where("false")
    for kind in grids.GRIDS:
        points, edges = grids.octilinear_grid(kind, none[0], none[2])
        assert points.count() == edges.count() == 0
    assert problem.solved(problem.packed(*none, points, edges, "full")).count() == 0
    assert prep.contract_degree2(none[0], none[1])[1].count() == 0


def test_state_of_trajectories_crosses_batches(spark, tmp_path):
    from schemagrid.streaming import events as streams

    e = tables.table(spark, SMALL, "events").where("user_id < 5")
    cuts = [r.at for r in e.selectExpr("inline(transform(percentile(unix_micros(cast(ts AS timestamp)), array(0.33, 0.66)), p -> struct(cast(p AS bigint) AS at)))").collect()]
    part = sum(((F.unix_micros(F.col("ts").cast("timestamp")) > c).cast("int") for c in cuts), F.lit(0))
    for k in range(3):
        e.where(part == k).coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")

    def steps(folder):
        found = streams.ran(streams.trajectory_edges(streams.event_stream(spark, folder)), "append")
        return sorted(map(tuple, found.groupBy("user_id", "u", "v").agg(F.sum("n")).collect()))

    whole = f"{tmp_path}/whole"
    e.coalesce(1).write.parquet(f"{whole}/events.parquet")
    assert steps(str(tmp_path)) == steps(whole) != []


def test_late_rows_are_counted_against_the_batches_before(spark):
    from schemagrid.streaming import events as streams

    def part(*times):
        return spark.createDataFrame([(t,) for t in times], "ts string").selectExpr("cast(ts AS timestamp) AS ts")

    parts = [part("2024-01-01 10:00:00", "2024-01-01 01:00:00"), part("2024-01-01 09:00:00", "2024-01-01 08:59:59", None), part(None)]
    assert sorted(map(tuple, streams.audited(spark, parts).collect())) == [(0, 2, 0), (1, 3, 1), (2, 1, 0)]
