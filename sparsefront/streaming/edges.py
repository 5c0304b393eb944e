"""Co-activity and succession edges from a stream of events: windows, deduplication, joins, and distances kept up to date."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import cut, scratch


def event_stream(spark: SparkSession, path: str, files_at_once: int = 1) -> DataFrame:
    """Parquet files of a folder, or one file, a few at a time."""
    schema = spark.read.parquet(path).schema
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    r = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_at_once)
    if at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(at).isFile():  # a stream's source is a folder
        r, path = r.option("pathGlobFilter", at.getName()), at.getParent().toString()
    return r.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def run_once(stream: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Everything that is there, into Parquet in the shared folder: a table for each micro-batch, overwritten if it is repeated; in complete mode the last one counts."""
    spark = stream.sparkSession
    out, done = scratch(spark), []

    def each(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch-{n}")
        done.append(f"{out}/batch-{n}")

    q = stream.writeStream.foreachBatch(each).outputMode(mode).option("checkpointLocation", checkpoint or f"{out}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    if not done:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*(done[-1:] if mode == "complete" else sorted(set(done))))


def tumbling(events: DataFrame, width: str = "10 minutes", late: str = "10 minutes") -> DataFrame:
    """(start, user_id, n) of each window."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def sliding(events: DataFrame, width: str = "20 minutes", step: str = "10 minutes", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def deduplicated(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_vertices(events: DataFrame, vertices: DataFrame, key: str = "user_id") -> DataFrame:
    """Stream rows whose user is a vertex of a static frame."""
    return events.join(vertices, events[key] == vertices["id"])


def follow_ups(events: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """Pairs of events of one user, then after first within a span: a join of the stream with itself by interval."""
    a = events.where(F.col("event_type") == first).withWatermark("ts", late).select(F.col("user_id").alias("u"), F.col("event_id").alias("src"), F.col("ts").alias("t0"))
    b = events.where(F.col("event_type") == then).withWatermark("ts", late).select("user_id", F.col("event_id").alias("dst"), "ts")
    return a.join(b, (F.col("u") == F.col("user_id")) & (F.col("ts") >= F.col("t0")) & (F.col("ts") <= F.col("t0") + F.expr(f"interval {within}"))).select("user_id", "src", "dst")


def running_degrees(edges: DataFrame) -> DataFrame:
    return edges.groupBy("src").agg(F.count("*").alias("deg"))


def last_seen(events: DataFrame) -> DataFrame:
    """Stateful: each event beside the one before it of the same user (succession edges), with the last event of each user as state."""

    def step(key, frames, state):
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        before = state.get[0] if state.exists else None
        ids = rows["event_id"].tolist()
        state.update((ids[-1],))
        src = [before, *ids[:-1]]
        out = pd.DataFrame({"user_id": key[0], "src": src, "dst": ids})
        yield out[out["src"].notna()].astype({"src": "int64"})

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, src long, dst long", "last long", "append", "NoTimeout")


def relax_stream(edges: DataFrame, start: int, out: str, checkpoint: str) -> int:
    """Distances kept under a growing undirected edge set: each micro-batch adds its edges and relaxes outwards from them alone.

    Tables under ``out``: edges/batch=n and dist/batch=n. A batch reads what the batch before it wrote and overwrites its own, so a repeated batch gives the same. Returns how many batches there are.
    """
    done = set()

    def each(batch: DataFrame, n: int) -> None:
        spark = batch.sparkSession
        new = batch.select("src", "dst").unionByName(batch.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
        new.write.mode("overwrite").parquet(f"{out}/edges/batch={n}")
        e = spark.read.schema("src long, dst long").parquet(*[f"{out}/edges/batch={k}" for k in range(n + 1)]).distinct()
        if n:
            dist = spark.read.schema("v long, dist int").parquet(f"{out}/dist/batch={n - 1}")
        else:
            dist = spark.createDataFrame([(start, 0)], "v long, dist int")
        front = dist.join(new.select(F.col("src").alias("v")).distinct(), "v")
        while not front.isEmpty():
            cand = e.join(front.withColumnRenamed("v", "src"), "src").groupBy(F.col("dst").alias("v")).agg((F.min("dist") + 1).alias("c"))
            front = cand.join(dist, "v", "left").where("dist is null or c < dist").select("v", F.col("c").cast("int").alias("dist"))
            front, _ = cut(front)
            dist = dist.unionByName(front).groupBy("v").agg(F.min("dist").cast("int").alias("dist"))
            dist, _ = cut(dist)
        dist.write.mode("overwrite").parquet(f"{out}/dist/batch={n}")
        done.add(n)

    q = edges.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return max(done, default=-1) + 1


def snapshot(spark: SparkSession, out: str, batches: int) -> DataFrame:
    """The distances after the last batch."""
    return spark.read.schema("v long, dist int").parquet(f"{out}/dist/batch={batches - 1}")
