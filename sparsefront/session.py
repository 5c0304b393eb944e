"""Sessions and run-time settings."""

from __future__ import annotations

import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def build(app: str = "sparsefront", cores: int | str = "*", **settings) -> SparkSession:
    """A local session; on a cluster, pass the master and sizes as settings (dots as two underscores)."""
    b = SparkSession.builder.appName(app).master(f"local[{cores}]").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false")
    for k, v in settings.items():
        b = b.config(k.replace("__", "."), v)
    return b.getOrCreate()


@contextmanager
def conf_scope(spark: SparkSession, pairs: dict[str, object]):
    """Settings for the plans made and run inside; restored afterwards."""
    before = {k: spark.conf.get(k, None) for k in pairs}
    for k, v in pairs.items():
        spark.conf.set(k, str(v).lower() if isinstance(v, bool) else str(v))
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def shared_folder(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names, which the driver and all executors share; a temporary one only in local sessions that name none."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        named = tempfile.mkdtemp(prefix="sparsefront-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def scratch(spark: SparkSession) -> str:
    """A new path in the shared folder."""
    return f"{shared_folder(spark)}/core-{uuid.uuid4().hex}"


def cut(df: DataFrame, **counters) -> tuple[DataFrame, dict]:
    """Materialise df with its lineage cut, as a table in the shared folder, whose true size the planner then knows; counters come from the same job."""
    path = scratch(df.sparkSession)
    seen = Observation() if counters else None
    written = df.observe(seen, *[c.alias(k) for k, c in counters.items()]) if counters else df
    written.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), seen.get if counters else {}


def drop(*frames: DataFrame) -> None:
    """Delete tables that ``cut`` made and nothing reads any more."""
    for df in frames:
        jvm = df.sparkSession.sparkContext._jvm
        for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            if "/core-" in folder:
                path = jvm.org.apache.hadoop.fs.Path(folder)
                path.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def count_of(df: DataFrame) -> tuple[DataFrame, int]:
    out, seen = cut(df, n=F.count(F.lit(1)))
    return out, int(seen.get("n") or 0)
