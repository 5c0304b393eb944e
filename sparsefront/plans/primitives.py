"""Independent sets and matchings by products with sparse vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import MAX_FIRST, MIN_FIRST
from ..operators.multiply import multiply_sparse
from ..session import count_of, cut
from ..sources.graph import Graph


def maximal_independent_set(g: Graph, seed: int = 1) -> DataFrame:
    """(v): rounds of random priorities; a live vertex above all its live neighbours joins, and its neighbours leave."""
    live, n = count_of(g.vertices.select(F.col("id").alias("i")))
    chosen, edges, rounds = None, g.edges, 0
    while n:
        rank = F.struct(F.md5(F.concat(F.lit(f"{seed}:{rounds}:"), F.col("i").cast("string")).cast("binary")).alias("h"), F.col("i").alias("id"))
        x, _ = cut(live.select("i", rank.alias("val")))
        above = multiply_sparse(Graph(edges, g.vertices, g.directed), x, MAX_FIRST, nf=n).withColumnRenamed("val", "top")
        win, _ = cut(x.join(above, "i", "left").where("top is null or val > top").select("i"))
        out = win.unionByName(edges.join(win.withColumnRenamed("i", "src"), "src", "left_semi").select(F.col("dst").alias("i"))).distinct()
        chosen = win if chosen is None else chosen.unionByName(win)
        live, n = count_of(live.join(out, "i", "left_anti"))
        edges, _ = cut(edges.join(live.withColumnRenamed("i", "src"), "src", "left_semi").join(live.withColumnRenamed("i", "dst"), "dst", "left_semi").select("src", "dst", "w"))
        rounds += 1
    return chosen.select(F.col("i").alias("v")) if chosen is not None else g.vertices.select(F.col("id").alias("v")).limit(0)


def bipartite_matching(g: Graph, left: DataFrame, maximum: bool = False) -> DataFrame:
    """(l, r) of a maximal matching of an undirected graph whose one side is left (id); with maximum, augmented along alternating paths until none is left.

    Rounds: every free left vertex proposes to its least free neighbour, every neighbour accepts its least proposer.
    """
    edges = g.edges.join(left.select(F.col("id").alias("src")), "src", "left_semi").select("src", "dst", "w")
    pairs, _ = cut(g.spark.createDataFrame([], "l long, r long"))
    while True:
        free = edges.join(pairs.select(F.col("l").alias("src")), "src", "left_anti").join(pairs.select(F.col("r").alias("dst")), "dst", "left_anti")
        propose = free.groupBy("src").agg(F.min("dst").alias("dst"))
        accept, n = count_of(propose.groupBy(F.col("dst").alias("r")).agg(F.min("src").alias("l")).select("l", "r"))
        if not n:
            break
        pairs, _ = cut(pairs.unionByName(accept))
    while maximum:
        longer = _augment(edges, left, pairs)
        if longer is None:
            break
        pairs = longer
    return pairs


def _augment(edges: DataFrame, left: DataFrame, pairs: DataFrame) -> DataFrame | None:
    """One set of vertex-disjoint shortest augmenting paths turned over; None if there is none. Each right vertex is reached from its least left neighbour of the level before."""
    front, n = count_of(left.select(F.col("id").alias("l")).join(pairs.select("l"), "l", "left_anti").select("l", F.col("l").alias("root")))
    tree = None
    while n:
        step = edges.join(front.withColumnRenamed("l", "src"), "src").select(F.col("dst").alias("r"), F.col("src").alias("l"), "root")
        if tree is not None:
            step = step.join(tree.select("r"), "r", "left_anti")
        step, _ = cut(step.groupBy("r").agg(F.min(F.struct("l", "root")).alias("p")).select("r", "p.l", "p.root"))
        tree = step if tree is None else cut(tree.unionByName(step))[0]
        ends = step.join(pairs.select("r"), "r", "left_anti").groupBy("root").agg(F.min("r").alias("r"))
        ends, found = count_of(ends.select("r", "root"))
        if found:
            # one path for each root; paths of different roots share no vertex, since trees of different roots don't
            walk, changed = ends.select("r"), None
            while True:
                hop, k = count_of(walk.join(tree, "r").select("l", "r"))
                if not k:
                    break
                changed = hop if changed is None else changed.unionByName(hop)
                walk = hop.select("l").join(pairs, "l").select("r")
            keep = pairs.join(changed.select("l"), "l", "left_anti")
            return cut(keep.unionByName(changed))[0]
        front, n = count_of(step.join(pairs.withColumnRenamed("l", "next"), "r").select(F.col("next").alias("l"), "root"))
    return None
