"""What the operators of this subpackage share: scratch tables, code shipping, hashes, components.

Scratch tables are Parquet files in the folder that ``spark.checkpoint.dir`` names, so that a lost executor
costs a re-read and not a re-computation. Nothing here keeps state on one machine's disk.
"""

from __future__ import annotations

import ctypes
import gc
import io
import os
import tempfile
import time
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager, suppress
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_SHIPPED: set[str] = set()
BATCH = 4 << 20


def ship(spark: SparkSession) -> None:
    """Give the executors this package's Python files, once for each application."""
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    root = Path(__file__).resolve().parents[1]
    blob = io.BytesIO()
    with zipfile.ZipFile(blob, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, str(p.relative_to(root.parent)))
    path = os.path.join(tempfile.mkdtemp(), "sparsefront_code.zip")
    Path(path).write_bytes(blob.getvalue())
    sc.addPyFile(path)
    _SHIPPED.add(sc.applicationId)


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share; a temporary one is set only where the session names none (local tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        named = tempfile.mkdtemp(prefix="scratch-")
        spark.sparkContext.setCheckpointDir(named)
    return named


@contextmanager
def settings(spark: SparkSession, **pairs):
    """Run-time SQL settings for the statements inside; dots are written as two underscores."""
    pairs = {k.replace("__", "."): str(v) for k, v in pairs.items()}
    before = {k: spark.conf.get(k, None) for k in pairs}
    for k, v in pairs.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def tidy(run):
    """The Arrow function ``run``, after which the worker process gives the memory that it no longer needs back to the machine."""

    def go(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        pa.default_memory_pool().release_unused()
        with suppress(OSError, AttributeError):
            ctypes.CDLL(None).malloc_trim(0)

    return go


def free_name(df: DataFrame, name: str) -> str:
    """A column name that df doesn't have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


class Scratch:
    """Tables written to the shared folder. ``keep`` marks what outlives the ``with`` block."""

    def __init__(self, spark: SparkSession):
        self.spark, self.root = spark, f"{shared_folder(spark).rstrip('/')}/sparsefront-{uuid.uuid4().hex}"
        self.made: list[str] = []

    def __enter__(self) -> Scratch:
        ship(self.spark)
        return self

    def save(self, df: DataFrame, keep: bool = False, rows: int = 2000, size: int = BATCH) -> DataFrame:
        """Write and read back; ``rows`` is the most rows of an Arrow batch while Python runs, and ``size`` the most bytes of more than one row."""
        path = f"{self.root}/{len(self.made):03d}" + "k" * keep
        self.made.append(path)
        with settings(self.spark, spark__sql__execution__arrow__maxRecordsPerBatch=rows, spark__sql__execution__arrow__maxBytesPerBatch=size):
            df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def sweep(self) -> None:
        """Let Spark's cleaner remove the shuffle files of finished statements."""
        gc.collect()
        self.spark.sparkContext._jvm.System.gc()
        time.sleep(0.5)

    def drop(self, *frames: DataFrame) -> None:
        for df in frames:
            for f in {x.rsplit("/", 1)[0] for x in df.inputFiles()}:
                if "/sparsefront-" in f:
                    self._delete(f)

    def _delete(self, path: str) -> None:
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)

    def __exit__(self, *failure) -> None:
        for path in self.made:
            if failure[0] or not path.endswith("k"):
                self._delete(path)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def likely_in(df: DataFrame, column: str, keys: DataFrame, most: int = 27) -> DataFrame:
    """Rows of df whose column may be among keys (one column of that name), before the join that decides.

    The keys' hashes set bits in a map of about eight bits for a key, kept as rows of 64-bit words (2**21 of them at most), which is broadcast; so rows that the join would drop are
    not shuffled to it. The more keys there are beyond the largest map, the fewer rows it rules out; a map that would be full is left out.
    """
    count = keys.count()
    bits = min(most, max(20, (8 * count).bit_length()))
    if count > 2 << bits:
        return df
    place = F.xxhash64(column).bitwiseAND((1 << bits) - 1)
    at = keys.select(place.alias("_at"))
    word = at.groupBy(F.shiftright("_at", 6).alias("_word")).agg(F.expr("bit_or(shiftleft(1L, cast(_at & 63 as int)))").alias("_bits"))
    hit = df.withColumn("_at", place).withColumn("_word", F.shiftright("_at", 6)).join(F.broadcast(word), "_word")
    return hit.where(F.expr("(_bits & shiftleft(1L, cast(_at & 63 as int))) <> 0")).select(*df.columns)


def mix(x: np.ndarray) -> np.ndarray:
    """A full-avalanche 64-bit finaliser."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def components(s: Scratch, edges: DataFrame, vertex: str = "id") -> DataFrame:
    """(vertex, component) for every end of an edge (a, b): the least id that can be reached.

    Each round hangs every vertex on its least neighbour, follows pointers twice, and relabels the edges;
    the edge list shrinks geometrically, so the rounds are logarithmic in the longest chain.
    No group is gathered in one task: only minima are taken, with map-side combine, and joins are equi-joins that
    adaptive execution splits when a hub is hot.
    """
    e = s.save(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())
    label = None
    while not e.isEmpty():
        down = e.groupBy(F.col("b").alias("v")).agg(F.min("a").alias("p"))
        roots = e.select(F.col("a").alias("v")).distinct().withColumn("p", F.col("v"))
        step = s.save(down.unionByName(roots).groupBy("v").agg(F.min("p").alias("p")))
        for _ in range(2):
            up = step.select(F.col("v").alias("p"), F.col("p").alias("q"))
            step = s.save(step.join(up, "p").select("v", F.col("q").alias("p")))
        if label is None:
            label = step.select(F.col("v").alias(vertex), F.col("p").alias("component"))
        else:
            up = step.select(F.col("v").alias("component"), F.col("p").alias("q"))
            label = label.join(up, "component", "left").select(vertex, F.coalesce("q", "component").alias("component"))
        label = s.save(label)
        pa = step.select(F.col("v").alias("a"), F.col("p").alias("pa"))
        pb = step.select(F.col("v").alias("b"), F.col("p").alias("pb"))
        e2 = e.join(pa, "a").join(pb, "b").where("pa <> pb")
        e = s.save(e2.select(F.least("pa", "pb").alias("a"), F.greatest("pa", "pb").alias("b")).distinct())
    if label is None:
        return s.save(s.spark.createDataFrame([], f"{vertex} long, component long"))
    return label
