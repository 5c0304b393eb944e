"""Shortest paths, flows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import MIN_PLUS
from ..operators.multiply import multiply_dense, multiply_sparse
from ..operators.vector import densify
from ..session import count_of, cut
from ..sources.graph import Graph
from .traverse import bfs_parents, start_frame


def sssp(g: Graph, source, max_rounds: int | None = None, mode: str = "frontier", allow_negative: bool = False) -> DataFrame:
    """Least costs (v, cost) from the source by (min, +) products; null where none leads.

    frontier: only vertices that the last round improved are relaxed (duplicates fall to a hashed minimum). dense: all vertices, every round.
    """
    if not allow_negative and not g.edges.where("w < 0").isEmpty():
        raise ValueError("negative weights")
    best, _ = cut(start_frame(g, source).select("i", F.lit(0).cast("long").alias("val")))
    active, n, rounds = best, 1, 0
    bound = max_rounds if max_rounds is not None else max(1, g.n() - 1)
    while n and rounds < bound:
        if mode == "dense":
            cand = multiply_dense(g, densify(best, g.vertices, None), MIN_PLUS).where("val is not null")
        else:
            cand = multiply_sparse(g, active, MIN_PLUS, nf=n)
        known = best.withColumnRenamed("val", "old")
        active, n = count_of(cand.join(known, "i", "left").where("old is null or val < old").select("i", "val"))
        best, _ = cut(best.unionByName(active).groupBy("i").agg(F.min("val").alias("val")))
        rounds += 1
    if n and max_rounds is None and not multiply_sparse(g, active, MIN_PLUS, nf=n).join(best.withColumnRenamed("val", "old"), "i").where("val < old").isEmpty():
        raise ValueError("a cycle of negative cost can be reached")
    return g.vertices.select(F.col("id").alias("v")).join(best.select(F.col("i").alias("v"), F.col("val").alias("cost")), "v", "left")


def max_flow(g: Graph, source: int, sink: int, most: int = 10_000) -> int:
    """The greatest flow over edge capacities w, by augmenting along breadth-first paths of the residual graph. For small graphs: ``most`` augmentations."""
    if source == sink:
        raise ValueError("source and sink are the same")
    residual, _ = cut(g.edges.groupBy("src", "dst").agg(F.sum("w").alias("w")))
    total = 0
    for _ in range(most):
        live = Graph(residual.where("w > 0"), g.vertices, True)
        tree = {r.v: r.parent for r in bfs_parents(live, source).collect()}
        if sink not in tree:
            return total
        path, v = [], sink
        while v != source:
            path.append((tree[v], v))
            v = tree[v]
        on = g.spark.createDataFrame(path, "src long, dst long")
        push = residual.join(F.broadcast(on), ["src", "dst"]).agg(F.min("w")).first()[0]
        change = on.withColumn("d", F.lit(-push)).unionByName(on.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(push).alias("d")))
        residual, _ = cut(residual.withColumnRenamed("w", "d").unionByName(change).groupBy("src", "dst").agg(F.sum("d").alias("w")))
        total += push
    raise ValueError(f"more than {most} augmentations")
