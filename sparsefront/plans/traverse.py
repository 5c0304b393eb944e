"""Breadth-first search as repeated products with a frontier, and the baselines it is measured against.

A level takes the frontier (vertices at distance i) and the visited set, and gives the targets of the frontier's edges less the visited ones. Each level is one
job whose result is written to the shared folder; counters come from the same job, and the driver sees only them.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import OR_AND
from ..operators.gather import BROADCAST_ROWS, gather_rows
from ..operators.merge import choose, sorter
from ..operators.multiply import multiply_bfs, multiply_dense
from ..operators.vector import densify, expand_words, mask_words, words
from ..session import conf_scope, count_of, cut, drop
from ..sources.graph import Graph

COMPACT_EVERY = 8


@dataclass
class Trace:
    """What each level did: one dict for each level."""

    rows: list[dict] = field(default_factory=list)

    def add(self, **row) -> None:
        self.rows.append(row)

    def frame(self, spark) -> DataFrame:
        names = ["run_id", "level", "kernel", "merge", "nf", "f", "m", "new", "ms"]
        rows = [tuple(r.get(k) for k in names) for r in self.rows]
        return spark.createDataFrame(rows, "run_id string, level int, kernel string, merge string, nf long, f long, m long, new long, ms double")


def start_frame(g: Graph, source) -> DataFrame:
    """(i) of one vertex id, a list, or a frame whose first column holds ids; those that aren't vertices drop out."""
    if isinstance(source, DataFrame):
        s = source.select(F.col(source.columns[0]).cast("long").alias("i"))
    else:
        ids = [source] if isinstance(source, int) else list(source)
        s = g.spark.createDataFrame([(int(i),) for i in ids], "i long")
    return s.distinct().join(g.vertices.select(F.col("id").alias("i")), "i", "left_semi")


def _degrees(g: Graph) -> DataFrame:
    """(id, deg) for the levels of a run: as the graph holds them, else made once."""
    return cut(g.degrees())[0] if g.held is None else g.held


def finish(g: Graph, dist: DataFrame, fill: bool = True) -> DataFrame:
    """(v, dist) for every vertex, -1 where none was found; or the reached ones alone."""
    if not fill:
        return dist
    return g.vertices.select(F.col("id").alias("v")).join(dist, "v", "left").select("v", F.coalesce("dist", F.lit(-1)).cast("int").alias("dist"))


class _Visited:
    """The levels so far, put together anew now and then, so that plans stay short on deep graphs; and as bit words, of which only the last levels' are made
    anew."""

    def __init__(self, first: DataFrame):
        self.frames = [first]
        self.words, self.recent = None, [first]

    def add(self, level: DataFrame) -> None:
        self.frames.append(level)
        self.recent.append(level)
        if len(self.frames) > COMPACT_EVERY:
            self.frames = [cut(self.union())[0]]

    def union(self) -> DataFrame:
        return _union(self.frames)

    def mask(self) -> DataFrame:
        """(word, bits) of all visited vertices."""
        new = words(_union(self.recent).select("i"))
        both = new if self.words is None else self.words.unionByName(new).groupBy("word").agg(F.expr("bit_or(bits)").alias("bits"))
        if len(self.recent) >= COMPACT_EVERY:
            self.words, self.recent = cut(both)[0], []
            return self.words
        return both


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def push(g: Graph, frontier: DataFrame, visited: _Visited, merge: str, nf: int | None) -> DataFrame:
    """One level by the sparse product: (i)."""
    x = frontier.select("i", F.lit(True).alias("val"))
    if merge == "scatter":
        listed = gather_rows(g.edges, x, nf=nf).select(F.col("dst").alias("i"))
        return expand_words(mask_words(words(listed), visited.mask()))
    return multiply_bfs(g, x, merge, mask=visited.union().select("i"), nf=nf, lazy=True).select("i")


def pull(g: Graph, frontier: DataFrame, visited: DataFrame, nf: int | None = None) -> DataFrame:
    """One level from the other side: unvisited vertices with an edge from the frontier. Only the rows of unvisited vertices are read further, each of which ends up once. For
    undirected graphs a vertex's own row serves; else in-edges."""
    open_ = g.vertices.select(F.col("id").alias("i")).join(visited.select("i"), "i", "left_anti")
    if g.directed:
        rows = g.edges.select(F.col("dst").alias("i"), F.col("src").alias("p"))
    else:
        rows = g.edges.select(F.col("src").alias("i"), F.col("dst").alias("p"))
    front = frontier.select(F.col("i").alias("p"))
    front = F.broadcast(front) if nf is not None and nf <= BROADCAST_ROWS else front.hint("shuffle_hash")
    return rows.join(open_, "i", "left_semi").join(front, "p", "left_semi").select("i").distinct()


def dense_level(g: Graph, frontier: DataFrame, visited: DataFrame) -> DataFrame:
    """One level by the dense product."""
    x = densify(frontier.select("i", F.lit(True).alias("val")), g.vertices, False)
    w = multiply_dense(g, x, OR_AND)
    return w.where("val").select("i").join(visited.select("i"), "i", "left_anti")


def bfs(g: Graph, source, max_depth: int | None = None, kernel: str = "sfm", merge: str = "auto", early_stop: bool = True, frontier_form: str = "sparse", fill_unreached: bool = True, trace: Trace | None = None, run_id: str = "", model=None) -> DataFrame:
    """Hop distances (v, dist) from the source or sources.

    kernel: sfm (sparse product), spmv (dense product), pull, or auto (the cheapest by the cost model for each level). merge: see operators.merge.
    early_stop=False runs max_depth levels whatever comes. frontier_form='dense' hands a dense vector from level to level, as an ablation.
    """
    if not early_stop and max_depth is None:
        raise ValueError("a fixed number of levels needs max_depth")
    counted = trace is not None or kernel == "auto"
    deg = _degrees(g) if counted else None
    frontier, nf = count_of(start_frame(g, source))
    seen = _Visited(frontier.select("i", F.lit(0).alias("dist")))
    f = frontier.join(deg.withColumnRenamed("id", "i"), "i").agg(F.sum("deg")).first()[0] or 0 if counted else None
    level = explored = 0
    while (max_depth is None or level < max_depth) and (nf or not early_stop):
        began = time.perf_counter()
        use, how = kernel, choose(f, g.m() if counted else None, OR_AND) if merge == "auto" else merge
        if kernel == "auto":
            from .cost import choose_kernel

            explored += f
            use = choose_kernel(nf, f, g.n(), g.m(), model, None if g.directed else g.m() - explored)
        front = frontier
        if frontier_form == "dense":
            front = densify(frontier.withColumn("val", F.lit(True)), g.vertices, False).where("val").select("i")
        with sorter(g.spark, how):
            if use == "spmv":
                new = dense_level(g, front, seen.union())
            elif use == "pull":
                new = pull(g, front, seen.union(), nf)
            elif use == "sfm":
                new = push(g, front, seen, how, nf)
            else:
                raise ValueError(f"unknown kernel {use}")
            counters = {"n": F.count(F.lit(1))}
            new = new.select("i")
            if counted:
                new = new.join(deg.withColumnRenamed("id", "i"), "i", "left")
                counters["f"] = F.sum("deg")
            new, got = cut(new, **counters)
        level += 1
        if trace is not None:
            trace.add(run_id=run_id, level=level, kernel=use, merge=how, nf=nf, f=f, m=g.m(), new=int(got["n"] or 0), ms=(time.perf_counter() - began) * 1000)
        frontier, nf, f = new.select("i"), int(got["n"] or 0), int(got.get("f") or 0)
        seen.add(frontier.select("i", F.lit(level).alias("dist")))
    return finish(g, seen.union().select(F.col("i").alias("v"), F.col("dist").cast("int").alias("dist")), fill_unreached)


def bfs_many(g: Graph, sources: DataFrame | list[int], max_depth: int | None = None) -> DataFrame:
    """(run, v, dist) of reached vertices, for every source apart, in one chain of jobs: levels carry the run as a second key."""
    s = start_frame(g, sources)
    level = 0
    front, n = count_of(s.select(F.col("i").alias("run"), F.col("i").alias("v")))
    seen = _Visited(front.withColumn("dist", F.lit(0)))
    edges = g.edges.select(F.col("src").alias("v"), "dst")
    while n and (max_depth is None or level < max_depth):
        side = F.broadcast(front) if n <= 500_000 else front.hint("shuffle_hash")
        new = edges.join(side, "v").select("run", F.col("dst").alias("v")).distinct()
        front, n = count_of(new.join(seen.union().select("run", "v"), ["run", "v"], "left_anti"))
        level += 1
        seen.add(front.withColumn("dist", F.lit(level)))
    return seen.union().select("run", "v", F.col("dist").cast("int").alias("dist"))


def bfs_direction_switch(g: Graph, source, alpha: float | None = 6, beta: float = 24, idempotent: bool = True, max_depth: int | None = None, trace: Trace | None = None) -> DataFrame:
    """Baseline: pushes from the frontier, pulls from the unvisited side while the frontier's edges outweigh the unexplored ones / alpha, and goes back when the
    frontier is smaller than n / beta. An idempotent frontier may hold a vertex more than once; distances don't change. alpha=None: push only."""
    deg = _degrees(g).withColumnRenamed("id", "i")
    front, got = cut(start_frame(g, source).join(deg, "i", "left"), n=F.count(F.lit(1)), f=F.sum("deg"))
    nf, f, unexplored = int(got["n"] or 0), int(got["f"] or 0), g.m()
    seen = _Visited(front.select("i", F.lit(0).alias("dist")))
    level, pulling = 0, False
    while nf and (max_depth is None or level < max_depth):
        began = time.perf_counter()
        unexplored -= f
        if alpha is not None:
            pulling = (nf >= g.n() / beta) if pulling else f * alpha > unexplored
        visited = seen.union()
        if pulling:
            new = pull(g, front.select("i"), visited, nf)
        else:
            new = gather_rows(g.edges, front.select("i", F.lit(True).alias("val")), nf=nf).select(F.col("dst").alias("i")).join(visited.select("i"), "i", "left_anti")
            if not idempotent:
                new = new.distinct()
        before = nf, f
        front, got = cut(new.join(deg, "i", "left"), n=F.count(F.lit(1)), f=F.sum("deg"))
        nf, f = int(got["n"] or 0), int(got["f"] or 0)
        level += 1
        if trace is not None:
            trace.add(run_id="direction_switch", level=level, kernel="pull" if pulling else "push", merge="none" if idempotent else "distinct", nf=before[0], f=before[1], m=g.m(), new=nf, ms=(time.perf_counter() - began) * 1000)
        if idempotent and not pulling:  # repeats are tolerated inside a level; they would multiply from level to level
            front = front.dropDuplicates(["i"])
        seen.add(front.select("i", F.lit(level).alias("dist")))
    dist = seen.union().groupBy(F.col("i").alias("v")).agg(F.min("dist").cast("int").alias("dist"))
    return finish(g, dist)


def bfs_fused(g: Graph, source, max_depth: int | None = None, unroll: int = 2) -> DataFrame:
    """Baseline: several levels are planned as one job, each on the unmaterialised result of the one before."""
    front, n = count_of(start_frame(g, source))
    seen = _Visited(front.select("i", F.lit(0).alias("dist")))
    edges = g.edges.select(F.col("src").alias("i"), "dst")
    level = 0
    while n and (max_depth is None or level < max_depth):
        steps = unroll if max_depth is None else min(unroll, max_depth - level)
        visited, now, parts, held = seen.union().select("i"), front.select("i"), None, []
        for s in range(1, steps + 1):
            now = edges.join(F.broadcast(now) if s == 1 and n <= BROADCAST_ROWS else now.hint("shuffle_hash"), "i").select(F.col("dst").alias("i")).distinct().join(visited, "i", "left_anti").persist()
            held.append(now)  # read by the next level, by its mask and by the result
            part = now.withColumn("dist", F.lit(level + s))
            parts = part if parts is None else parts.unionByName(part)
            visited = visited.unionByName(now)
        new, got = cut(parts, n=F.count(F.when(F.col("dist") == level + steps, 1)))
        for h in held:
            h.unpersist()
        level += steps
        n = int(got["n"] or 0)
        front = new.where(F.col("dist") == level).select("i")
        seen.add(new)
    return finish(g, seen.union().select(F.col("i").alias("v"), F.col("dist").cast("int").alias("dist")))


def bfs_shared(seats: DataFrame, source: int | None = None, max_depth: int | None = None) -> DataFrame:
    """Hop distances (v, dist) where two vertices are neighbours if they share a seat, of pairs (user, slot), from the source or the least user: two levels of the graph of users and slots are
    one, so the edges between users, which may be as many as pairs of them, are never made."""
    pairs = seats.select((F.col("user") * 2).alias("a"), (F.col("slot") * 2 + 1).alias("b"), F.lit(1).cast("long").alias("w"))
    e, _ = cut(pairs.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w").unionByName(pairs.select(F.col("b").alias("src"), F.col("a").alias("dst"), "w")))
    g = Graph(e, cut(e.select(F.col("src").alias("id")).distinct())[0])
    if source is None:
        source = g.vertices.where("id % 2 = 0").agg(F.min("id")).first()[0] // 2
    d = bfs(g, 2 * source, None if max_depth is None else 2 * max_depth)
    return d.where("v % 2 = 0").select(F.shiftright("v", 1).alias("v"), F.expr("if(dist < 0, -1, dist div 2)").cast("int").alias("dist"))


def bfs_sql(g: Graph, source: int, depth: int) -> DataFrame:
    """Baseline in one statement: a recursive query over walks, as deep as it says, whose rows Spark counts in vain: its bounds of levels and rows are lifted while the
    result is written. The number of walks is that of an acyclic graph's paths, so this is no way for graphs with many."""
    g.edges.createOrReplaceTempView("_bfs_edges")
    sql = f"""with recursive walk(v, d) as (select {int(source)}L, 0 union all
              select e.dst, d + 1 from walk join _bfs_edges e on e.src = v where d < {int(depth)})
              select v, cast(min(d) as int) as dist from walk group by v"""
    with conf_scope(g.spark, {"spark.sql.cteRecursionRowLimit": -1, "spark.sql.cteRecursionLevelLimit": -1}):
        return finish(g, cut(g.spark.sql(sql))[0])


def traverse(g: Graph, source, on_vertex: dict[str, Column] | None = None, on_edge: dict[str, Column] | None = None, max_depth: int | None = None) -> tuple[DataFrame, DataFrame]:
    """A visit that computes on the way: on_vertex over (v, dist), on_edge over (src, dst, w, dist of src) of every edge that leaves a reached vertex."""
    d = bfs(g, source, max_depth, fill_unreached=False)
    e = g.edges.join(d.withColumnRenamed("v", "src"), "src")
    return d.withColumns(on_vertex or {}), e.withColumns(on_edge or {})


def bfs_parents(g: Graph, source, max_depth: int | None = None) -> DataFrame:
    """(v, dist, parent): the least neighbour one level up, by a (min, first) product over the levels."""
    d = bfs(g, source, max_depth, fill_unreached=False)
    up = d.select(F.col("v").alias("src"), (F.col("dist") + 1).alias("dist"))
    p = g.edges.join(up, "src").join(d.withColumnRenamed("v", "dst"), ["dst", "dist"]).groupBy(F.col("dst").alias("v")).agg(F.min("src").alias("parent"))
    return d.join(p, "v", "left").select("v", "dist", "parent")


def components(g: Graph) -> DataFrame:
    """(v, component): the least id reachable, by least neighbours and pointer jumping on a shrinking graph. Logarithmic rounds, long paths included."""
    e, n = count_of(g.edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).where("a < b").distinct())
    label, _ = cut(g.vertices.select(F.col("id").alias("v"), F.col("id").alias("c")))
    while n:
        down = e.groupBy(F.col("b").alias("x")).agg(F.min("a").alias("p"))
        root = e.select(F.col("a").alias("x")).distinct().withColumn("p", F.col("x"))
        old = [e, label]
        step, _ = cut(down.unionByName(root).groupBy("x").agg(F.min("p").alias("p")))
        for _ in range(2):
            old.append(step)
            step, _ = cut(step.join(step.select(F.col("x").alias("p"), F.col("p").alias("q")), "p").select("x", F.col("q").alias("p")))
        old.append(step)
        label, _ = cut(label.join(step.select(F.col("x").alias("c"), "p"), "c", "left").select("v", F.coalesce("p", "c").alias("c")))
        pa, pb = (step.select(F.col("x").alias(k), F.col("p").alias(f"p{k}")) for k in "ab")
        e, n = count_of(e.join(pa, "a").join(pb, "b").where("pa <> pb").select(F.least("pa", "pb").alias("a"), F.greatest("pa", "pb").alias("b")).distinct())
        drop(*old)
    return label.select("v", F.col("c").alias("component"))


def k_hop(g: Graph, source, k: int) -> DataFrame:
    """Vertices within k hops, with their distance."""
    return bfs(g, source, max_depth=k, fill_unreached=False)
