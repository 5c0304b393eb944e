"""Measures of work and time, and the rule that picks a kernel for a level."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.gather import gather_rows
from ..operators.merge import merge, sorter
from ..operators.vector import running_index
from ..functions.semiring import OR_AND
from ..session import count_of
from ..sources.files import sink_noop
from ..sources.graph import Graph


@dataclass(frozen=True)
class CostModel:
    """Seconds for each row unit of a kernel, and for a job; the defaults are a guess for one machine; ``fit_model`` takes them from a density sweep."""

    sfm: float = 1.0e-7
    spmv: float = 2.5e-7
    job: float = 0.3


def row_units(nf: int, f: int, n: int, m: int) -> dict[str, float]:
    """Modelled work of one level, in rows: f entries gathered from nf rows of a matrix of n rows and m entries."""
    bits = math.ceil(math.log2(max(n, 2)))
    return {"scatter": nf + f, "comparison": nf + f * math.log2(max(f, 2)), "radix": nf + bits * f, "spmv": n + m}


def choose_kernel(nf: int, f: int, n: int, m: int, model: CostModel | None = None, open_: int | None = None) -> str:
    """The cheapest kernel of a level. sfm unless the frontier's edges are so large a share of all that another is cheaper: a rule in f / m, not in f. With ``open_``,
    the edges of unvisited vertices, pull is an option, at a dense pass's price for each of them; it is two jobs' plan, so small levels don't switch."""
    c = model or CostModel()
    u = row_units(nf, f, n, m)
    price = {"sfm": c.job + c.sfm * u["scatter"], "spmv": c.job + c.spmv * u["spmv"]}
    if open_ is not None:
        price["pull"] = 2 * c.job + c.spmv * open_
    return min(price, key=price.get)


def fit_model(sfm: list[tuple[float, float]], spmv: list[tuple[float, float]]) -> CostModel:
    """Slopes through measured (row units, seconds), with a common fixed cost."""
    job = min(s for _, s in [*sfm, *spmv])

    def slope(points):
        top = sum(u * max(0.0, s - job) for u, s in points)
        return max(1e-12, top / max(1e-9, sum(u * u for u, _ in points)))

    return CostModel(slope(sfm), slope(spmv), job)


def level_costs(trace: DataFrame, n: int) -> DataFrame:
    """The modelled costs of the levels of a trace."""
    bits = math.ceil(math.log2(max(n, 2)))
    log_f = F.log2(F.greatest(F.col("f"), F.lit(2)).cast("double"))
    return trace.select("run_id", "level", "nf", "f", "m", (F.col("nf") + F.col("f")).alias("scatter"), (F.col("nf") + F.col("f") * log_f).alias("comparison"), (F.col("nf") + bits * F.col("f")).alias("radix"), (F.lit(n) + F.col("m")).alias("spmv"))


def level_sizes(g: Graph, dist: DataFrame) -> DataFrame:
    """(level, nf, f): vertices at each distance, and the edges that leave them."""
    d = dist.where("dist >= 0").join(g.degrees().withColumnRenamed("id", "v"), "v", "left")
    return d.groupBy(F.col("dist").alias("level")).agg(F.count("*").alias("nf"), F.coalesce(F.sum("deg"), F.lit(0)).cast("long").alias("f"))


def work_counts(g: Graph, dist: DataFrame) -> DataFrame:
    """Multiplications of each level under both kernels, and how many of the dense one's are by zero."""
    m = g.m()
    return level_sizes(g, dist).select("level", "nf", "f", F.col("f").alias("sfm_products"), F.lit(0).cast("long").alias("sfm_zero_products"), F.lit(m).cast("long").alias("spmv_products"), (F.lit(m) - F.col("f")).cast("long").alias("spmv_zero_products"))


def edges_traversed(g: Graph, dist: DataFrame) -> DataFrame:
    """(edges): out-degrees of the reached vertices, summed. The same for every kernel."""
    d = g.degrees().withColumnRenamed("id", "v").join(dist.where("dist >= 0").select("v"), "v", "left_semi")
    return d.agg(F.coalesce(F.sum("deg"), F.lit(0)).cast("long").alias("edges"))


def mteps(edges: float, ms: float) -> float:
    """Millions of edges a second."""
    return edges / ms / 1e3


def speedup(baseline_ms: float, ms: float) -> float:
    return baseline_ms / ms


def geo_mean(values: Iterable[float]) -> float:
    v = list(values)
    return math.exp(sum(map(math.log, v)) / len(v))


def geo_mean_of(c: Column) -> Column:
    return F.exp(F.avg(F.ln(c)))


def scaling_exponent(points: Iterable[tuple[float, float]]) -> float:
    """Slope of ln(time) on ln(edges): 1 is linear."""
    p = [(math.log(x), math.log(y)) for x, y in points]
    mx, my = sum(x for x, _ in p) / len(p), sum(y for _, y in p) / len(p)
    return sum((x - mx) * (y - my) for x, y in p) / sum((x - mx) ** 2 for x, _ in p)


def scaling_exponent_of(ms: Column, edges: Column) -> Column:
    return F.regr_slope(F.ln(ms), F.ln(edges))


def crossing_point(a: list[tuple[float, float]], b: list[tuple[float, float]]) -> float | None:
    """The least share f/m at which b takes no longer than a; both as (share, time) of the same levels."""
    times = dict(b)
    return min((share for share, t in a if share in times and times[share] <= t), default=None)


def timed(run: Callable[[], object], warmup: int = 1, repeat: int = 10) -> dict[str, float]:
    """Wall time in ms: mean, least, most. The graph is to be cached before, so that loading doesn't count."""
    for _ in range(warmup):
        run()
    ms = []
    for _ in range(repeat):
        t = time.perf_counter()
        run()
        ms.append((time.perf_counter() - t) * 1000)
    return {"mean": sum(ms) / len(ms), "min": min(ms), "max": max(ms), "repeat": repeat}


def phase_breakdown(g: Graph, frontier: DataFrame, method: str) -> dict[str, float]:
    """Milliseconds of one level's phases: common (the gather), sort (what ordering the list adds), scatter (writing the result); each phase is run to a sink."""
    x = frontier.select("i", F.lit(True).alias("val"))
    t = time.perf_counter()
    listed, _ = count_of(gather_rows(g.edges, x).select("dst", "src"))
    common = time.perf_counter() - t
    sort = 0.0
    with sorter(g.spark, method):
        if method in ("comparison", "radix"):
            t = time.perf_counter()
            sink_noop(listed.repartition("dst").sortWithinPartitions("dst"))
            sort = time.perf_counter() - t
        t = time.perf_counter()
        sink_noop(merge(listed, OR_AND, method, g.vertices))
        rest = time.perf_counter() - t
    return {"common": common * 1e3, "sort": sort * 1e3, "scatter": max(0.0, rest - sort) * 1e3}


def dominant_levels(trace: DataFrame) -> DataFrame:
    """Each level's share of its run's time."""
    total = trace.groupBy("run_id").agg(F.sum("ms").alias("total"))
    return trace.join(F.broadcast(total), "run_id").select("run_id", "level", "f", (F.col("ms") / F.col("total")).alias("share"))


def describe_shared(seats: DataFrame, span: int = 1 << 17, slice_: int = 4096, chunk: int = 4096) -> DataFrame:
    """describe_graph of the graph in which two users are neighbours if they share a slot, of distinct pairs (user, slot), without its edges.

    Users are numbered. Of each slot a row of bits is made, for a span of the numbers at a time; a user's neighbours are the OR of the rows of their slots. A task takes a slice of the users
    and one span, and holds the rows of ``chunk`` slots, so its memory has a bound that no slot's size changes.
    """
    ids = running_index(seats.select("user").distinct(), ["user"], "at").select("user", "at")
    t, n = count_of(seats.join(ids, "user").select("at", "slot"))
    last = ids.agg(F.max("at")).first()[0] if n else 0
    spans, slices = last // span + 1, last // slice_ + 1
    lists = t.groupBy("slot", F.floor(F.col("at") / span).alias("span")).agg(F.collect_list((F.col("at") % span).cast("int")).alias("who"))
    lists = lists.withColumn("slice", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(slices - 1).cast("long"))))
    rows = t.withColumns({"slice": F.floor(F.col("at") / slice_), "span": F.explode(F.sequence(F.lit(0).cast("long"), F.lit(spans - 1).cast("long")))})

    def run(own: pa.Table, slots: pa.Table) -> pa.Table:
        at, slot = own["at"].to_numpy(), own["slot"].to_numpy()
        users, at = np.unique(at, return_inverse=True)
        met = np.zeros((len(users), -(-span // 64)), np.uint64)
        slots = slots.filter(pc.is_in(slots["slot"], own["slot"].combine_chunks()))
        names, who = slots["slot"].to_numpy(), slots["who"].combine_chunks() if slots.num_rows else None
        for lo in range(0, len(names), chunk):
            some, part = names[lo : lo + chunk], who.slice(lo, chunk)
            bits = np.zeros((len(some), met.shape[1]), np.uint64)
            for i, w in enumerate(part):
                flag = np.zeros(met.shape[1] * 64, np.uint8)
                flag[w.values.to_numpy()] = 1
                bits[i] = np.packbits(flag, bitorder="little").view(np.uint64)
            by = np.argsort(some)
            k = np.minimum(np.searchsorted(some[by], slot), len(some) - 1)
            hit = some[by][k] == slot
            u, r = at[hit], by[k[hit]]
            order = np.argsort(u, kind="stable")
            u, r = u[order], r[order]
            edge = np.searchsorted(u, np.arange(len(users) + 1))
            for i in np.flatnonzero(np.diff(edge)):
                met[i] |= np.bitwise_or.reduce(bits[r[edge[i] : edge[i + 1]]], axis=0)
        return pa.table({"at": pa.array(users, pa.int64()), "k": pa.array(np.bitwise_count(met).sum(axis=1), pa.int64())})

    near = rows.groupBy("slice", "span").cogroup(lists.groupBy("slice", "span")).applyInArrow(run, "at long, k long")
    each = near.groupBy("at").agg((F.sum("k") - 1).alias("deg"))  # a user is in their own slots
    return each.agg(F.count("*").alias("vertices"), F.coalesce(F.sum("deg"), F.lit(0)).cast("long").alias("edges"), F.coalesce(F.max("deg"), F.lit(0)).cast("long").alias("max_degree"))


def describe_graph(g: Graph, diameter: str | None = None) -> DataFrame:
    """One row: vertices, edges, max_degree, and with diameter 'exact' (all sources; small graphs) or 'double_sweep' (a lower bound) the diameter."""
    e = g.edges.agg(F.count("*").alias("edges"))
    v = g.vertices.agg(F.count("*").alias("vertices"))
    d = g.degrees().agg(F.coalesce(F.max("deg"), F.lit(0)).alias("max_degree"))
    out = v.join(F.broadcast(e)).join(F.broadcast(d))  # three rows of one each
    if diameter is None:
        return out
    from .traverse import bfs, bfs_many

    if diameter == "exact":
        far = bfs_many(g, g.vertices).agg(F.max("dist")).first()[0]
    else:
        start = g.hub()
        far, v = 0, start
        for _ in range(2):
            r = bfs(g, v, fill_unreached=False).agg(F.max(F.struct("dist", -F.col("v")))).first()[0]
            far, v = r[0], -r[1]
    return out.withColumn("diameter", F.lit(far).cast("int"))


def diff_count(a: DataFrame, b: DataFrame) -> int:
    """Rows that only one of two frames has."""
    return a.exceptAll(b).unionByName(b.exceptAll(a)).count()


def plan_metrics(df: DataFrame) -> dict[str, float]:
    """Runs df into a sink and sums Spark's own counts over the physical plan: rows scanned, shuffle bytes and records written, rows put out by joins."""
    qe = df._jdf.queryExecution()
    qe.toRdd().count()
    out: dict[str, float] = {}

    def walk(p):
        if p.getClass().getSimpleName() == "AdaptiveSparkPlanExec":
            return walk(p.executedPlan())
        name = p.getClass().getSimpleName()
        if name.endswith("QueryStageExec"):
            return walk(p.plan())
        metrics, it = p.metrics(), None
        it = metrics.iterator()
        while it.hasNext():
            kv = it.next()
            key = kv._1()
            if key in ("shuffleBytesWritten", "shuffleRecordsWritten", "spillSize") or (key == "numOutputRows" and ("Scan" in name or "Join" in name)):
                out[f"{name}.{key}"] = out.get(f"{name}.{key}", 0) + kv._2().value()
        kids = p.children().iterator()
        while kids.hasNext():
            walk(kids.next())
        return None

    walk(qe.executedPlan())
    return out


def compute_access_ratio(nf: int, f: int, n: int, m: int, method: str, rows_written: int) -> float:
    """Modelled comparisons for each row written: a stand-in for the ratio of computing to memory access."""
    return row_units(nf, f, n, m)[method] / max(1, rows_written)
