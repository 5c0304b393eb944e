"""Fetching the rows of a frontier into one list."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BROADCAST_ROWS = 500_000  # a frontier of at most so many rows (16 bytes each) is broadcast; beyond it, it is shuffled to the edges


def _near(x: DataFrame, nf: int | None) -> DataFrame:
    """The frontier as build side: broadcast behind a check of its size, else hashed where the edges lie, which need no sort."""
    if nf is not None and nf <= BROADCAST_ROWS:
        return F.broadcast(x)
    return x.hint("shuffle_hash")


def gather_rows(edges: DataFrame, x: DataFrame, with_values: bool = False, nf: int | None = None, bands: list[int] | None = None) -> DataFrame:
    """(dst, src, and with values w, xval) of every edge that leaves a nonzero of x (i, val). ``bands`` prunes a banded layout's folders."""
    if bands is not None:
        edges = edges.where(F.col("band").isin(bands))
    x = x.select(F.col("i").alias("src"), *([F.col("val").alias("xval")] if with_values else []))
    out = edges.select("src", "dst", *(["w"] if with_values else [])).join(_near(x, nf), "src")
    return out.select("dst", "src", *(["w", "xval"] if with_values else []))


def gather_adjacency(adj: DataFrame, x: DataFrame, nf: int | None = None) -> DataFrame:
    """The same from adjacency lists."""
    x = x.select(F.col("i").alias("src"), F.col("val").alias("xval"))
    return adj.join(_near(x, nf), "src").select("src", "xval", F.inline("nbrs")).select("dst", "src", "w", "xval")


def gather_offsets(offsets: DataFrame, x: DataFrame, nf: int | None = None) -> DataFrame:
    """First half of a fetch from compressed rows: where each frontier row begins and ends."""
    x = x.select(F.col("i").alias("row"), F.col("val").alias("xval"))
    return offsets.join(_near(x, nf), "row").where("hi > lo")  # sequence() counts down where a row is empty


def gather_csr(offsets: DataFrame, cols: DataFrame, x: DataFrame, nf: int | None = None) -> DataFrame:
    """Both halves: positions of the frontier's rows, then what stands there."""
    at = gather_offsets(offsets, x, nf).select(F.col("row").alias("src"), "xval", F.explode(F.sequence("lo", F.col("hi") - 1)).alias("pos"))
    return at.join(cols, "pos").select("dst", "src", "w", "xval")
