"""User-defined functions where built-in ones fall short; Arrow batches throughout."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf


def cosine_udf():
    @pandas_udf("double")
    def cosine(a: pd.Series, b: pd.Series) -> pd.Series:
        x, y = (np.stack([np.asarray(v, float) for v in s]) if len(s) else np.zeros((0, 1)) for s in (a, b))
        return pd.Series((x * y).sum(1) / np.sqrt((x * x).sum(1) * (y * y).sum(1)))

    return cosine


def reduce_udaf(ufunc: str, kind: str = "long"):
    """Any NumPy reduction as an aggregate, for semirings that have no built-in one. Groups are gathered whole: for bounded groups."""

    @pandas_udf(kind)
    def reduce(v: pd.Series) -> int:
        return getattr(np, ufunc).reduce(v.to_numpy())

    return reduce


def expand_row_udtf():
    @udtf(returnType="pos: bigint")
    class ExpandRow:
        """Positions of the half-open stretch [lo, hi)."""

        def eval(self, lo: int, hi: int):
            for p in range(lo, hi):
                yield (p,)

    return ExpandRow


def register(spark: SparkSession, graph=None) -> None:
    """SQL names: cosine(a, b), expand_row(lo, hi) and, with a graph, bfs_levels as a view of distances from its least vertex."""
    spark.udf.register("cosine", cosine_udf())
    spark.udtf.register("expand_row", expand_row_udtf())
    if graph is not None:
        from ..plans.traverse import bfs

        start = graph.vertices.agg(F.min("id")).first()[0]
        levels: DataFrame = bfs(graph, start)
        levels.createOrReplaceTempView("bfs_levels")
