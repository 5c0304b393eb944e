"""Products of a matrix (transposed) with sparse and dense vectors, and of matrices."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.semiring import OR_AND, PLUS_PAIR, Semiring
from ..session import count_of, cut, drop
from ..sources.graph import Graph
from .gather import BROADCAST_ROWS, gather_rows
from .merge import choose, merge, sorter
from .vector import densify, running_index

HELD = 4_000_000  # entries of a right factor that a task holds at most where pairs are counted
OUT = 1 << 18  # rows of the result that are put out at once
BITE = 1 << 22  # elementary products of a row that are looked up at once, or those of one key


def masked(df: DataFrame, mask: DataFrame | None, kind: str, col: str) -> DataFrame:
    """df without (kind anti) or only with (kind semi) the ids of mask (i)."""
    return df if mask is None else df.join(mask.select(F.col("i").alias(col)), col, f"left_{kind}")


def multiply_sparse(g: Graph, x: DataFrame, semiring: Semiring, method: str = "auto", mask: DataFrame | None = None, mask_kind: str = "anti", nf: int | None = None, early_mask: bool = False, f: int | None = None, lazy: bool = False) -> DataFrame:
    """w with w[c] = sum over r of A[r, c] times x[r], touching the rows of x's nonzeros only: (i, val), zeros left out.

    Explicit zeros of x are dropped first. The product stands before the shuffle, which carries (dst, prod) alone. The mask is applied after the merge, when
    there is a row for each index; early_mask applies it to the gathered list. A sorted merge needs its settings while it runs, so its result is written at once, unless
    the caller holds ``sorter`` (lazy). f, the entries to be gathered, guides ``auto``.
    """
    x = x.where(semiring.nonzero(F.col("val")))
    bool_ = semiring.collision_free
    listed = gather_rows(g.edges, x, with_values=not bool_, nf=nf)
    pairs = listed.select("dst", "src") if bool_ else listed.select("dst", "src", semiring.mul(F.col("w"), F.col("xval")).alias("prod"))
    if early_mask:
        pairs = masked(pairs, mask, mask_kind, "dst")
    if method == "auto":
        method = choose(f, None if f is None else g.m(), semiring)
    with sorter(g.spark, method):
        out = merge(pairs, semiring, method, g.vertices)
        out = out if early_mask else masked(out, mask, mask_kind, "i")
        return out if lazy or method not in ("comparison", "radix") else cut(out)[0]


def multiply_bfs(g: Graph, x: DataFrame, method: str = "auto", mask: DataFrame | None = None, nf: int | None = None, lazy: bool = False) -> DataFrame:
    """The Boolean product."""
    return multiply_sparse(g, x, OR_AND, method, mask, nf=nf, lazy=lazy)


def multiply_dense(g: Graph, x: DataFrame, semiring: Semiring, orientation: str = "rows") -> DataFrame:
    """The baseline: every edge meets the dense vector x (all n rows, zeros too), all m products are formed, and the result is dense.

    ``inner`` groups a copy of the edges laid out by destination with a sorted aggregation, the inner-product order.
    """
    val = F.coalesce(F.col("xval"), F.lit(semiring.zero)) if semiring.zero is not None else F.col("xval")
    edges = g.edges.repartition("dst").sortWithinPartitions("dst") if orientation == "inner" else g.edges
    prod = F.when(semiring.nonzero(val), semiring.mul(F.col("w"), val)).otherwise(F.lit(semiring.zero))
    all_ = edges.join(x.select(F.col("i").alias("src"), F.col("val").alias("xval")).hint("shuffle_hash"), "src")
    w = all_.select("dst", prod.alias("prod")).groupBy(F.col("dst").alias("i")).agg(semiring.add(F.col("prod")).alias("val"))
    return densify(w, g.vertices, semiring.zero)


def spgemm(a: DataFrame, b: DataFrame, semiring: Semiring, most: int | None = None) -> DataFrame:
    """The product of two edge lists (src, dst, w), all rows' sparse products in one join keyed by (row, column). ``most`` bounds the number of elementary
    products, which is computed first from degrees: beyond it, ValueError."""
    if most is not None:
        da, db = a.groupBy(F.col("dst").alias("k")).count().withColumnRenamed("count", "x"), b.groupBy(F.col("src").alias("k")).count()
        work = da.join(db, "k").agg(F.sum(F.col("x") * F.col("count"))).first()[0] or 0
        if work > most:
            raise ValueError(f"{work} elementary products; the bound is {most}")
    if semiring is not PLUS_PAIR:
        return _joined(a, b, semiring)
    blocks, rest = _blocks(a, b)
    parts = int(a.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = a.where("src is not null and dst is not null").select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("k")).repartition(parts, "src").sortWithinPartitions("src")
    return reduce(DataFrame.unionByName, [_counted(rows, x) for x in blocks] + ([] if rest is None else [_joined(a, rest, semiring)]))


def _joined(a: DataFrame, b: DataFrame, semiring: Semiring) -> DataFrame:
    left = a.select(F.col("src").alias("row"), F.col("dst").alias("k"), F.col("w").alias("wa"))
    right = b.select(F.col("src").alias("k"), "dst", F.col("w").alias("wb"))
    prod = left.join(right, "k").select("row", "dst", semiring.mul(F.col("wb"), F.col("wa")).alias("prod"))
    out = prod.groupBy(F.col("row").alias("src"), "dst").agg(semiring.add(F.col("prod")).alias("w"))
    return out.where(semiring.nonzero(F.col("w")))


def _blocks(a: DataFrame, b: DataFrame) -> tuple[list[DataFrame], DataFrame | None]:
    """b in ranges of columns with fewer than HELD entries each (b itself, if it has no more), so that no sum crosses two blocks. Columns of more than a quarter of that come apart, to be joined, as the second
    frame (None if there are none): there are few, and one makes no more elementary products than the left factor has entries, if none of its own is repeated. Rows of b that a has no key for are left out first, where the keys can be broadcast."""
    if b.count() <= HELD:
        return [b], None
    keys, n = count_of(a.select(F.col("dst").alias("src")).distinct())
    if n <= BROADCAST_ROWS:
        b = b.join(F.broadcast(keys), "src", "left_semi")
    most = HELD // 4
    sizes, seen = cut(b.where("src is not null").groupBy("dst").agg(F.count("*").alias("size")), long=F.count_if(F.col("size") > most))
    placed = running_index(sizes.where(F.col("size") <= most), ["dst"], "at", F.col("size"))
    ranges = placed.groupBy(F.expr(f"at div {max(1, HELD - most)}").alias("block")).agg(F.min("dst").alias("lo"), F.max("dst").alias("hi")).orderBy("block").collect()
    drop(placed)
    if not seen["long"]:
        drop(sizes)
        return [b.where(F.col("dst").between(r.lo, r.hi)) for r in ranges], None
    long = sizes.where(F.col("size") > most)
    return [b.where(F.col("dst").between(r.lo, r.hi)).join(long, "dst", "left_anti") for r in ranges], b.join(long, "dst", "left_semi")


def _counted(rows: DataFrame, b: DataFrame) -> DataFrame:
    """The product that counts pairs, where every task holds b in compressed rows: a row of the result is a dense count over the columns it spans, so elementary products are neither shuffled nor written.
    rows (src, k) is the left factor, a row's entries together."""
    t = b.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).where("src is not null").toArrow()
    k, cols = t["src"].to_numpy(), t["dst"].to_numpy()
    del t
    order = np.argsort(k, kind="stable")
    cols, place = np.unique(cols[order], return_inverse=True)
    keys, first = np.unique(k[order], return_index=True)
    held = rows.sparkSession.sparkContext.broadcast((keys, np.r_[first, len(k)], cols, place.astype(np.int32)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, at, cols, place = held.value

        def whole() -> Iterator[tuple[int, np.ndarray]]:
            """Each row with the places of its keys; it may begin in an earlier batch than it ends in."""
            row, begun = None, []
            for batch in batches:
                src, k = batch.column(0).to_numpy(), batch.column(1).to_numpy()
                x = np.minimum(np.searchsorted(keys, k), len(keys) - 1)
                met = keys[x] == k
                src, x = src[met], x[met]
                for lo, hi in pairwise([0, *(np.flatnonzero(np.diff(src)) + 1), len(src)] if len(src) else []):
                    if begun and src[lo] != row:
                        yield row, np.concatenate(begun)
                        begun = []
                    row = src[lo]
                    begun.append(x[lo:hi])
            if begun:
                yield row, np.concatenate(begun)

        def products(x: np.ndarray) -> np.ndarray:
            return np.concatenate([place[lo:hi] for lo, hi in zip(at[x], at[x + 1], strict=True)])

        def counts(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            ends = np.cumsum(at[x + 1] - at[x])
            low = 0
            if ends[-1] > BITE:
                n = np.zeros(len(cols), np.int64)
                for bite in np.split(x, np.flatnonzero(np.diff(ends // BITE)) + 1):
                    n += np.bincount(products(bite), minlength=len(cols))
            else:
                met = products(x)
                low = met.min()
                if len(met) * 16 < met.max() - low:
                    return np.unique(met, return_counts=True)
                n = np.bincount(met - low)
            hit = np.flatnonzero(n)
            return hit + low, n[hit]

        def put(done: list) -> Iterator[pa.RecordBatch]:
            out = pa.record_batch([pa.array(np.concatenate(c)) for c in zip(*done, strict=True)], ["src", "dst", "w"])
            for lo in range(0, len(out), OUT):
                yield out.slice(lo, OUT)

        done, total = [], 0
        for row, x in whole() if len(keys) else ():
            hit, n = counts(x)
            done.append((np.full(len(hit), row), cols[hit], n))
            total += len(hit)
            if total >= OUT:
                yield from put(done)
                done, total = [], 0
        if done:
            yield from put(done)

    return rows.mapInArrow(run, "src long, dst long, w long")


def spgemm_by_row(a: DataFrame, g: Graph, semiring: Semiring, rows: list[int]) -> DataFrame:
    """The same for a few rows, each by a sparse product of its own."""
    out = None
    for r in rows:
        x = a.where(F.col("src") == r).select(F.col("dst").alias("i"), F.col("w").alias("val"))
        one = multiply_sparse(g, x, semiring).select(F.lit(r).cast("long").alias("src"), F.col("i").alias("dst"), F.col("val").alias("w"))
        out = one if out is None else out.unionByName(one)
    return out
