"""The router inside the JVM: ``Router.java``, made by the compiler that Spark brings along and sent to the executors as a jar.

It routes as ``kernel.solve`` does with seed 0, without a Python worker. ``bound`` is the lower bound of ``exact.bound_anywhere``. Random orders and the exact search stay in Python.
"""

from __future__ import annotations

import os
import pkgutil
import tempfile
import zipfile
from functools import lru_cache

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import _parse_datatype_string

from ..schema import BEND_COSTS, LAYOUT_DEGREE
from . import kernel

NAME, BOUND = "schemagrid_route", "schemagrid_bound"
ROUTED = (
    "struct<n_nodes:int,n_edges:int,n_points:int,n_grid_edges:int,feasible:boolean,theta:double,theta_density:double,viol:int,greedy_theta:double,greedy_viol:int,rounds:int,"
    "t_ms:double,bends:int,length:double,disp:double,image:array<struct<node_id:bigint,gid:bigint,x:double,y:double>>,"
    "paths:array<struct<edge_id:bigint,gids:array<bigint>,xs:array<double>,ys:array<double>,cost:double>>>"
)


@lru_cache(maxsize=8)
def _registered(app: str, spark: SparkSession) -> None:
    jvm, gateway = spark._jvm, spark.sparkContext._gateway
    source = pkgutil.get_data(__package__, "Router.java").decode()
    compiler = jvm.org.codehaus.janino.SimpleCompiler()
    compiler.setParentClassLoader(jvm.org.apache.spark.util.Utils.getContextOrSparkClassLoader())
    compiler.cook(source)
    made = compiler.getBytecodes()
    jar = os.path.join(tempfile.mkdtemp(prefix="schemagrid-"), "router.jar")
    with zipfile.ZipFile(jar, "w") as z:
        for name in list(made.keySet()):
            z.writestr(name.replace(".", "/") + ".class", bytes(made.get(name)))
    spark.sql(f"ADD JAR '{jar}'")
    loader = jvm.org.apache.spark.util.Utils.getContextOrSparkClassLoader()
    for name, made_by, kind in ((NAME, "schemagrid.Router", ROUTED), (BOUND, "schemagrid.Router$Bound", "double")):
        found = jvm.java.lang.Class.forName(made_by, True, loader)
        udf = found.getDeclaredConstructor(gateway.new_array(jvm.java.lang.Class, 0)).newInstance(gateway.new_array(jvm.java.lang.Object, 0))
        spark._jsparkSession.udf().register(name, udf, spark._jsparkSession.parseDataType(_parse_datatype_string(kind).json()))


def routed(spark: SparkSession, options: kernel.Options, most_points: int) -> Column:
    """The result of a packed map's columns as one struct."""
    return called(spark, NAME, options, most_points)


def bound(spark: SparkSession, options: kernel.Options, most_points: int) -> Column:
    """The lower bound of a packed map's cost."""
    return called(spark, BOUND, options, most_points)


def called(spark: SparkSession, name: str, options: kernel.Options, most_points: int) -> Column:
    _registered(spark.sparkContext.applicationId, spark)
    layout = F.col("layout")

    def by_layout(values: dict) -> Column:
        out = None
        for key, value in values.items():
            out = F.when(layout == key, value) if out is None else out.when(layout == key, value)
        return out

    given = {
        "ports": by_layout({k: F.lit(n) for k, n in LAYOUT_DEGREE.items()}),
        "bends": by_layout({k: F.array(*[F.lit(float(c)) for c in costs]) for k, costs in BEND_COSTS.items()}),
        "octi": layout == "octi",
        "radius": F.lit(float(options.radius)),
        "w_disp": F.lit(float(options.w_disp)),
        "kappa": F.lit(float(options.kappa)),
        "rounds": F.lit(float(options.rounds)),
        "relax": F.lit(options.relax),
        "distance": F.lit(options.heuristic == "distance"),
        "rip": F.lit(options.rip),
        "repairs": F.lit(options.repairs),
        "most_points": F.lit(most_points),
    }
    columns = [F.col(c) for c in ("net", "nodes", "edges", "around", "points", "grid_edges")]
    return F.call_udf(name, F.struct(*columns, *[c.alias(n) for n, c in given.items()]))
