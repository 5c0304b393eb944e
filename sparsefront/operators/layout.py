"""Edge list, adjacency lists, compressed rows: conversions both ways."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.graph import Graph
from .vector import running_index

BLOCK_BITS = 16  # positions of compressed rows are dealt out in blocks of 65,536


def to_adjacency(g: Graph) -> DataFrame:
    """(src, nbrs): each row's neighbours in order. For bounded degrees; ``balance_rows`` splits hubs."""
    return g.edges.groupBy("src").agg(F.sort_array(F.collect_list(F.struct("dst", "w"))).alias("nbrs"))


def from_adjacency(adj: DataFrame) -> DataFrame:
    return adj.select("src", F.inline("nbrs"))


def to_csr(g: Graph) -> tuple[DataFrame, DataFrame]:
    """offsets (row, lo, hi) for every vertex, and columns (pos, dst, w): half-open stretches, by a two-level prefix sum of degrees."""
    deg = g.vertices.join(g.degrees(), "id", "left").select(F.col("id").alias("row"), F.coalesce("deg", F.lit(0)).cast("long").alias("deg"))
    offsets = running_index(deg, ["row"], "lo", F.col("deg")).select("row", "lo", (F.col("lo") + F.col("deg")).alias("hi"))
    return offsets, running_index(g.edges, ["src", "dst"], "pos").select("pos", "dst", "w")


def from_csr(offsets: DataFrame, cols: DataFrame) -> DataFrame:
    """Edges (src, dst, w) again. Positions are dealt out in blocks, to which only the offsets of the rows in them go: a binary search finds the row of each column, so rows aren't written out
    position by position and no side has to fit in memory."""
    block = F.shiftright("pos", BLOCK_BITS).alias("block")
    rows = offsets.where("hi > lo").select("row", "lo", F.explode(F.sequence(F.shiftright("lo", BLOCK_BITS), F.shiftright(F.col("hi") - 1, BLOCK_BITS))).alias("block"))
    at = cols.select(block, "pos", "dst", "w")

    def find(own: pa.Table, col: pa.Table) -> pa.Table:
        own = own.sort_by("lo")
        k = np.searchsorted(own["lo"].to_numpy(), col["pos"].to_numpy(), "right") - 1
        return pa.table({"src": own["row"].take(pa.array(k)), "dst": col["dst"], "w": col["w"]})

    types = dict(cols.dtypes)
    return rows.groupBy("block").cogroup(at.groupBy("block")).applyInArrow(find, f"src long, dst {types['dst']}, w {types['w']}")
