"""Merging the gathered list: three ways to bring equal indices together, Spark's own, and in-between ones. All give equal results.

scatter     no sort: ones are ORed into bit words by index (Boolean algebra only, where colliding writes agree)
comparison  one sort by index with Spark's merging sorter, sort-merge join with the vertices, sorted aggregation
radix       the same plan with the radix sorter
hash        partial and final hash aggregation
bucketed    ranges of the index, no sort inside, hash aggregation in the range
"""

from __future__ import annotations

from contextlib import nullcontext

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.semiring import Semiring
from ..session import conf_scope
from .vector import expand_words, words

METHODS = ("scatter", "comparison", "radix", "hash", "bucketed")


def sorter(spark, method: str):
    """The settings under which a sorted merge is planned and run; others need none."""
    if method not in ("comparison", "radix"):
        return nullcontext()
    return conf_scope(spark, {"spark.sql.sort.enableRadixSort": method == "radix", "spark.sql.execution.replaceHashWithSortAgg": True, "spark.sql.adaptive.enabled": False})


def choose(f: int | None, m: int | None, semiring: Semiring, keep_sorted: bool = False) -> str:
    """hash for short lists; for long ones (an eighth of all entries or more, where most words fill up) scatter if the algebra allows it, and sorted where the list must stay in
    order for its consumer."""
    long = f is not None and bool(m) and 8 * f >= m
    if long and keep_sorted:
        return "radix"
    return "scatter" if long and semiring.collision_free else "hash"


def merge(pairs: DataFrame, semiring: Semiring, method: str, vertices: DataFrame | None = None, buckets: int | None = None) -> DataFrame:
    """(dst, prod) to the sparse vector (i, val). Sorted methods are planned inside ``sorter``, which callers that run the plan hold."""
    if method == "scatter":
        if not semiring.collision_free:
            raise ValueError(f"unsorted writes collide under {semiring.name}; only algebras whose products are all equal can overwrite")
        return expand_words(words(pairs.select(F.col("dst").alias("i")))).withColumn("val", F.lit(True))
    if method in ("comparison", "radix"):
        if vertices is None:
            raise ValueError("a sorted merge writes to the vertex table")
        # the single-key sort feeds an order-sensitive join, else the optimiser would drop it
        listed = pairs.hint("merge").join(vertices.select(F.col("id").alias("dst")).hint("merge"), "dst")
        return _reduced(listed, semiring)
    if method == "bucketed":
        pairs = pairs.repartitionByRange(buckets, "dst") if buckets else pairs.repartitionByRange("dst")
    elif method != "hash":
        raise ValueError(f"unknown method {method}")
    return _reduced(pairs, semiring)


def _reduced(pairs: DataFrame, semiring: Semiring) -> DataFrame:
    if semiring.collision_free:
        return pairs.select(F.col("dst").alias("i")).distinct().withColumn("val", F.lit(True))
    out = pairs.groupBy(F.col("dst").alias("i")).agg(semiring.add(F.col("prod")).alias("val"))
    return out.where(semiring.nonzero(F.col("val")))


def merge_semi(pairs: DataFrame, vertices: DataFrame) -> DataFrame:
    """No sort, written literally: the dense vector's rows that the list names. Streams all n rows; for ablation."""
    hit = pairs.select(F.col("dst").alias("id")).hint("shuffle_hash")
    return vertices.join(hit, "id", "left_semi").select(F.col("id").alias("i"), F.lit(True).alias("val"))


def head_flags(pairs: DataFrame, buckets: int | None = None) -> DataFrame:
    """pairs with head (first of its run of equal indices) and seg (the run's number in its bucket)."""
    buckets = buckets or int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    b = pairs.withColumn("bucket", F.pmod(F.xxhash64("dst"), F.lit(buckets)).cast("int"))
    by = Window.partitionBy("bucket").orderBy("dst", "src")
    before = F.lag("dst").over(by)
    b = b.withColumn("head", before.isNull() | (before != F.col("dst")))
    return b.withColumn("seg", F.sum(F.col("head").cast("long")).over(by.rowsBetween(Window.unboundedPreceding, 0)))


def segmented_reduce(pairs: DataFrame, semiring: Semiring, impl: str = "native") -> DataFrame:
    """One value for each run of equal indices of (dst, src, prod).

    native: grouped aggregation. window: head flags, run numbers, aggregation by them. arrow: sorted partitions, NumPy's reduceat at
    the heads, the open run carried from batch to batch.
    """
    if impl == "native":
        return _reduced(pairs, semiring)
    if impl == "window":
        out = head_flags(pairs).groupBy("bucket", "seg").agg(F.first("dst").alias("i"), semiring.add(F.col("prod")).alias("val"))
        return out.select("i", "val").where(semiring.nonzero(F.col("val")))
    if impl != "arrow":
        raise ValueError(f"unknown implementation {impl}")
    name, kind = semiring.ufunc, dict(pairs.dtypes)["prod"]

    def run(batches):
        ufunc, key, open_ = getattr(np, name), None, None
        for b in batches:
            if not b.num_rows:
                continue
            d, v = b.column(0).to_numpy(), b.column(1).to_numpy(zero_copy_only=False)
            at = np.flatnonzero(np.r_[True, d[1:] != d[:-1]])
            keys, vals = d[at], ufunc.reduceat(v, at)
            if key is not None:
                if keys[0] == key:
                    vals[0] = ufunc(vals[0], open_)
                else:
                    keys, vals = np.r_[key, keys], np.r_[open_, vals]
            key, open_ = keys[-1], vals[-1]
            yield pa.record_batch([pa.array(keys[:-1]), pa.array(vals[:-1])], ["i", "val"])
        if key is not None:
            yield pa.record_batch([pa.array([key]), pa.array([open_])], ["i", "val"])

    listed = pairs.where("prod is not null").select("dst", "prod").repartition("dst").sortWithinPartitions("dst")
    out = listed.mapInArrow(run, f"i long, val {'boolean' if kind == 'boolean' else kind}")
    return out.where(semiring.nonzero(F.col("val")))
