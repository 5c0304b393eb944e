"""The workloads of the study on given and generated graphs. Each returns a frame of measurements."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.semiring import OR_AND
from ..operators.multiply import multiply_bfs, multiply_dense
from ..operators.vector import densify
from ..sources import generate, views
from ..sources.files import sink_noop
from ..sources.graph import Graph
from . import cost
from .traverse import Trace, bfs, bfs_direction_switch, bfs_fused

KERNELS: dict[str, Callable] = {
    "sfm_auto": lambda g, s, d=None: bfs(g, s, d),
    "sfm_scatter": lambda g, s, d=None: bfs(g, s, d, merge="scatter"),
    "sfm_comparison": lambda g, s, d=None: bfs(g, s, d, merge="comparison"),
    "sfm_radix": lambda g, s, d=None: bfs(g, s, d, merge="radix"),
    "sfm_hash": lambda g, s, d=None: bfs(g, s, d, merge="hash"),
    "spmv": lambda g, s, d=None: bfs(g, s, d, kernel="spmv"),
    "direction_switch": lambda g, s, d=None: bfs_direction_switch(g, s, max_depth=d),
    "direction_off": lambda g, s, d=None: bfs_direction_switch(g, s, alpha=None, max_depth=d),
    "idempotence_off": lambda g, s, d=None: bfs_direction_switch(g, s, idempotent=False, max_depth=d),
    "fused": lambda g, s, d=None: bfs_fused(g, s, d),
}


def graph_views(spark: SparkSession, sf_dir: str) -> dict[str, Graph]:
    v = {n: getattr(views, n)(spark, sf_dir) for n in ("catalog", "trade", "hierarchy", "timeline", "dialog", "mesh", "coactive")}
    return v | {n: getattr(views, n)(spark, sf_dir)[0] for n in ("weblink", "hubs")}


def describe_views(spark: SparkSession, sf_dir: str, diameter: str | None = None) -> DataFrame:
    """W1: vertices, edges and greatest degree of every view."""
    out = None
    for name, g in graph_views(spark, sf_dir).items():
        row = cost.describe_graph(g, diameter).withColumn("view", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def runtimes(graphs: dict[str, Graph], kernels: list[str], repeat: int = 3, depth: int | None = None, sources: dict[str, list[int]] | None = None) -> DataFrame:
    """W2, W3, W5, W7, W8, W9: milliseconds, edges traversed and edge rate of kernels on graphs, from the hub or given starts; graphs are cached first."""
    rows, spark = [], None
    for name, g in graphs.items():
        g = g.cached()
        spark = g.spark
        for s in (sources or {}).get(name, [g.hub()]):
            edges = cost.edges_traversed(g, bfs(g, s, depth)).first()[0]
            for k in kernels:
                t = cost.timed(lambda k=k, g=g, s=s: sink_noop(KERNELS[k](g, s, depth)), 1, repeat)["mean"]
                rows.append((name, s, k, g.n(), g.m(), edges, t, cost.mteps(edges, t)))
        g.release()
    return spark.createDataFrame(rows, "graph string, source long, kernel string, n long, m long, edges long, ms double, mteps double")


def speedups(times: DataFrame, kernel: str, baseline: str = "spmv") -> DataFrame:
    """Speed-up over a baseline by graph, with the geometric mean over graphs."""
    a = times.where(F.col("kernel") == kernel).groupBy("graph").agg(F.avg("ms").alias("ms"))
    b = times.where(F.col("kernel") == baseline).groupBy("graph").agg(F.avg("ms").alias("base"))
    each = a.join(b, "graph").select("graph", (F.col("base") / F.col("ms")).alias("speedup"))
    return each.unionByName(each.agg(cost.geo_mean_of(F.col("speedup")).alias("speedup")).select(F.lit("geometric mean").alias("graph"), "speedup"))


def scaling(spark: SparkSession, scales: range = range(12, 18), starts: int = 10, kernels=("sfm_auto", "sfm_scatter", "spmv", "sfm_radix", "sfm_comparison"), repeat: int = 1) -> DataFrame:
    """W5 and W7: the Kronecker series from several starts."""
    graphs = {f"kron{s}": generate.kron(spark, s) for s in scales}
    return runtimes(graphs, list(kernels), repeat, None, {n: [r.id for r in g.degrees().orderBy("id").limit(starts).collect()] for n, g in graphs.items()})


def exponents(times: DataFrame) -> DataFrame:
    """Slope of ln(ms) on ln(edges) for each kernel."""
    return times.groupBy("kernel").agg(cost.scaling_exponent_of(F.col("ms"), F.col("edges").cast("double")).alias("exponent"))


def phases(graphs: dict[str, Graph], methods=("scatter", "radix", "comparison")) -> DataFrame:
    """W4: milliseconds of each phase of each merge, summed over the levels of a run from the hub."""
    rows, spark = [], None
    for name, g in graphs.items():
        g = g.cached()
        spark = g.spark
        d = bfs(g, g.hub(), fill_unreached=False)
        levels = [r[0] for r in d.select("dist").distinct().orderBy("dist").collect()]
        for m in methods:
            total = {"common": 0.0, "sort": 0.0, "scatter": 0.0}
            for level in levels:
                for k, v in cost.phase_breakdown(g, d.where(F.col("dist") == level).select(F.col("v").alias("i")), m).items():
                    total[k] += v
            rows.append((name, m, *total.values()))
    return spark.createDataFrame(rows, "graph string, merge string, common double, sort double, scatter double")


def density_sweep(g: Graph, repeat: int = 3, seed: int = 5) -> DataFrame:
    """W6: one product of each kernel from frontiers of 1, 2, 4, ... n vertices: (nf, f, share, sfm_ms, spmv_ms)."""
    g = g.cached()
    order = g.vertices.select(F.col("id").alias("i")).withColumn("h", F.md5(F.concat(F.lit(f"{seed}:"), F.col("i").cast("string")).cast("binary")))
    rows, nf = [], 1
    while nf <= g.n():
        x = order.orderBy("h").limit(nf).select("i", F.lit(True).alias("val")).persist()
        f = x.join(g.degrees().withColumnRenamed("id", "i"), "i").agg(F.sum("deg")).first()[0] or 0
        dense = densify(x, g.vertices, False).persist()
        dense.count()
        a = cost.timed(lambda x=x, nf=nf: sink_noop(multiply_bfs(g, x, "scatter", nf=nf)), 1, repeat)["mean"]
        b = cost.timed(lambda d=dense: sink_noop(multiply_dense(g, d, OR_AND)), 1, repeat)["mean"]
        rows.append((nf, f, f / g.m(), a, b))
        x.unpersist()
        dense.unpersist()
        nf *= 2
    return g.spark.createDataFrame(rows, "nf long, f long, share double, sfm_ms double, spmv_ms double")


def level_trace(g: Graph, source: int, kernel: str = "sfm", merge: str = "auto", depth: int | None = None) -> DataFrame:
    """Counters and time of every level of a run."""
    t = Trace()
    bfs(g, source, depth, kernel, merge, trace=t, run_id=f"{kernel}/{merge}")
    return t.frame(g.spark)
