"""Generated graphs: Kronecker series with reproducible bits, and graphs of known distances."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .graph import Graph, make

#: The initiator of the public graph benchmark and its edge factor.
INITIATOR = (0.57, 0.19, 0.19, 0.05)
EDGE_FACTOR = 16


def kron(spark: SparkSession, scale: int, seed: int = 42) -> Graph:
    """2**scale vertices (less those without edges), 16 * 2**scale draws. Every bit comes from an MD5 of seed, edge and bit, so any engine makes the same graph."""
    a, b, c, _ = INITIATOR
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    for k in range(scale):
        u = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("id").cast("string"), F.lit(f":{k}")).cast("binary")), 1, 8), 16, 10).cast("double") / float(2**32)
        src = src + F.when(u >= a + b, 1 << k).otherwise(0)
        dst = dst + F.when(((u >= a) & (u < a + b)) | (u >= a + b + c), 1 << k).otherwise(0)
    return make(spark.range(EDGE_FACTOR << scale).select(src.alias("src"), dst.alias("dst")))


def lattice(spark: SparkSession, width: int, height: int) -> Graph:
    """Distances from corner 0 are x + y."""
    t = spark.range(width * height).withColumn("x", F.col("id") % width)
    right = t.where(F.col("x") < width - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    down = t.where(F.col("id") < width * (height - 1)).select(F.col("id").alias("src"), (F.col("id") + width).alias("dst"))
    return make(right.unionByName(down), t.select("id"))


def path(spark: SparkSession, n: int) -> Graph:
    return make(spark.range(n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")), spark.range(n))


def star(spark: SparkSession, n: int) -> Graph:
    return make(spark.range(1, n).select(F.lit(0).alias("src"), F.col("id").alias("dst")), spark.range(n))


def complete(spark: SparkSession, n: int) -> Graph:
    t = spark.range(n).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("dst"))
    return make(t, spark.range(n))
