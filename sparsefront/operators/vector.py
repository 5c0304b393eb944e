"""Sparse and dense vectors (i, val), their conversions, prefix sums, and bit words of Boolean ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.semiring import PLUS_TIMES, Semiring
from ..session import cut


def running_index(df: DataFrame, by: list[str], name: str = "pos", weight: Column | None = None) -> DataFrame:
    """df with the exclusive running sum of ``weight`` (1: a rank) in the order of ``by``, on two levels: ranges of the order are summed in parallel, the sums
    of the ranges are accumulated (as many rows as partitions), and each range adds its own base. No task sees all rows. A rank takes one shuffle: rows are numbered where they were sorted."""
    if weight is None:
        row = F.monotonically_increasing_id()  # the partition's number, and below 33 bits the row's in it
        parts, _ = cut(df.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("_r", row))
        parts = parts.withColumns({"_p": F.shiftright("_r", 33), "_own": F.col("_r").bitwiseAND((1 << 33) - 1)}).drop("_r")
        total = parts.groupBy("_p").agg(F.count("*").alias("t"))
        base = total.select("_p", (F.sum("t").over(Window.orderBy("_p")) - F.col("t")).alias("base"))
        return parts.join(F.broadcast(base), "_p").withColumn(name, F.col("_own") + F.col("base")).drop("_p", "_own", "base")
    parts, _ = cut(df.withColumn("_w", weight.cast("long")).repartitionByRange(*by).withColumn("_p", F.spark_partition_id()))
    total = parts.groupBy("_p").agg(F.sum("_w").alias("t"))
    base = total.select("_p", (F.sum("t").over(Window.orderBy("_p")) - F.col("t")).alias("base"))
    own = F.sum("_w").over(Window.partitionBy("_p").orderBy(*by).rowsBetween(Window.unboundedPreceding, 0)) - F.col("_w")
    return parts.withColumn("_own", own).join(F.broadcast(base), "_p").withColumn(name, F.col("_own") + F.col("base")).drop("_p", "_w", "_own", "base")


def compact(x: DataFrame, semiring: Semiring = PLUS_TIMES, method: str = "filter") -> DataFrame:
    """Nonzeros of a dense vector. ``scan`` also gives each its position in the compacted list, by a prefix sum of flags."""
    kept = x.where(semiring.nonzero(F.col("val")))
    if method == "filter":
        return kept
    if method == "scan":
        flagged = running_index(x, ["i"], "pos", semiring.nonzero(F.col("val")).cast("long"))
        return flagged.where(semiring.nonzero(F.col("val")))
    raise ValueError(f"unknown method {method}")


def scatter(values: DataFrame, positions: DataFrame) -> DataFrame:
    """Move values (k, val) to the places that positions (k, i) name."""
    return values.join(positions, "k").select("i", "val")


def densify(x: DataFrame, vertices: DataFrame, zero) -> DataFrame:
    """A row for every vertex; those absent from x hold zero."""
    out = vertices.select(F.col("id").alias("i")).join(x.select("i", "val"), "i", "left")
    return out if zero is None else out.select("i", F.coalesce("val", F.lit(zero)).alias("val"))


def axpy(a, x: DataFrame, y: DataFrame, semiring: Semiring = PLUS_TIMES) -> DataFrame:
    """a times x plus y, over sparse vectors."""
    ax = x.select("i", semiring.mul(F.lit(a), F.col("val")).alias("val"))
    return ax.unionByName(y.select("i", "val")).groupBy("i").agg(semiring.add(F.col("val")).alias("val")).where(semiring.nonzero(F.col("val")))


def words(ids: DataFrame, col: str = "i") -> DataFrame:
    """A set of ids as words of 64 bits: (word, bits). An unsorted OR, combined before the shuffle."""
    return ids.groupBy(F.shiftright(col, 6).alias("word")).agg(F.expr(f"bit_or(shiftleft(1L, cast({col} & 63 as int)))").alias("bits"))


def mask_words(w: DataFrame, visited: DataFrame) -> DataFrame:
    """w AND NOT visited, on words."""
    out = w.join(visited.select("word", F.col("bits").alias("seen")), "word", "left")
    return out.select("word", F.expr("bits & ~coalesce(seen, 0L)").alias("bits")).where("bits <> 0")


def expand_words(w: DataFrame, col: str = "i") -> DataFrame:
    """The ids of set bits."""
    each = w.select("word", "bits", F.explode(F.array(*[F.lit(k) for k in range(64)])).alias("b"))
    return each.where("(bits & shiftleft(1L, b)) <> 0").select((F.col("word") * 64 + F.col("b")).alias(col))
