"""Edge lists in files, and layouts for repeated reads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "src long, dst long, w long"


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", sep: str = ",") -> DataFrame:
    """An edge list of kind parquet, orc, json, csv or coordinate (lines "row column value" after a line of sizes, ids from 1, comments after %)."""
    if kind == "coordinate":
        t = spark.read.schema(SCHEMA).csv(path, sep=" ", comment="%", header=True, enforceSchema=True)
        return t.select((F.col("src") - 1).alias("src"), (F.col("dst") - 1).alias("dst"), F.coalesce("w", F.lit(1)).alias("w"))
    r = spark.read.schema(SCHEMA)
    return r.csv(path, sep=sep) if kind == "csv" else getattr(r, kind)(path)


def write_edges(edges: DataFrame, path: str, kind: str = "parquet", sep: str = ",") -> None:
    e = edges.select("src", "dst", "w")
    if kind == "coordinate":
        size = e.agg(F.max(F.greatest("src", "dst")), F.count("*")).first()
        one = e.select((F.col("src") + 1).alias(f"{(size[0] or 0) + 1}"), (F.col("dst") + 1).alias(f"{(size[0] or 0) + 1}_"), F.col("w").alias(f"{size[1]}"))
        one.write.csv(path, sep=" ", header=True)  # each file has a line of sizes, of the whole
    elif kind == "csv":
        e.write.csv(path, sep=sep)
    else:
        getattr(e.write, kind)(path)


def write_banded(edges: DataFrame, path: str, band: int) -> None:
    """Folders by range of src, sorted by src in each file: a level reads the bands of its frontier (partition pruning) and skips row groups by src."""
    e = edges.withColumn("band", F.floor(F.col("src") / band))
    e.repartitionByRange("band", "src").sortWithinPartitions("band", "src").write.partitionBy("band").parquet(path)


def read_banded(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(f"{SCHEMA}, band long").parquet(path)


def write_bucketed(edges: DataFrame, name: str, buckets: int) -> DataFrame:
    """A table bucketed and sorted by src in the warehouse: joins on src move the frontier only."""
    edges.select("src", "dst", "w").write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").saveAsTable(name)
    return edges.sparkSession.table(name)


def sink_noop(df: DataFrame) -> None:
    """Runs a plan and keeps nothing: for measurements."""
    df.write.format("noop").mode("overwrite").save()
