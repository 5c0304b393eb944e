"""A graph as two frames, and what makes one from another."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

PART_ROWS = 16_000_000, 50_000  # edges of a kept graph to a partition: no more than the first, as sums by destination combine more in few large ones; where cores would idle, no fewer than the second


@dataclass
class Graph:
    """edges (src, dst, w) and vertices (id). ``directed`` says whether the reverse of every edge is there too."""

    edges: DataFrame
    vertices: DataFrame
    directed: bool = False
    _sizes: dict = field(default_factory=dict)
    held: DataFrame | None = None  # the degrees, where ``cached`` keeps them

    @property
    def spark(self):
        return self.edges.sparkSession

    def n(self) -> int:
        if "n" not in self._sizes:
            self._sizes["n"] = self.vertices.count()
        return self._sizes["n"]

    def m(self) -> int:
        if "m" not in self._sizes:
            self._sizes["m"] = self.edges.count()
        return self._sizes["m"]

    def degrees(self) -> DataFrame:
        """(id, deg) of vertices with out-edges."""
        return self.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("deg")) if self.held is None else self.held

    def cached(self) -> Graph:
        """Kept in memory and counted, so that loading stays out of measured times. Edges lie by source, dealt out and sorted, so joins and sums over sources neither move nor sort them; the degrees are
        kept too, as compressed rows would have their offsets. A row is in one task, however long."""
        most, least = (-(-self.m() // k) for k in PART_ROWS)
        parts = max(1, most, min(least, self.spark.sparkContext.defaultParallelism))
        g = Graph(self.edges.repartition(parts, "src").sortWithinPartitions("src").persist(), self.vertices.persist(), self.directed)
        g.n(), g.m()
        g.held = g.degrees().persist()
        g.held.count()
        return g

    def release(self) -> None:
        """What ``cached`` keeps is let go."""
        for df in (self.held, self.edges, self.vertices):
            if df is not None:
                df.unpersist()

    def hub(self) -> int:
        """The vertex of greatest out-degree, the least on ties."""
        return self.degrees().orderBy(F.desc("deg"), "id").first()["id"]


def normalise(edges: DataFrame, loops: bool = False) -> DataFrame:
    """Long ids, no null ends, no loops unless they are asked for."""
    e = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), *([F.col("w")] if "w" in edges.columns else [F.lit(1).cast("long").alias("w")]))
    e = e.where("src is not null and dst is not null")
    return e if loops else e.where("src <> dst")


def drop_loops(edges: DataFrame) -> DataFrame:
    return edges.where("src <> dst")


def combine_parallel(edges: DataFrame, agg=F.min) -> DataFrame:
    return edges.groupBy("src", "dst").agg(agg("w").alias("w"))


def transpose(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")


def symmetrise(edges: DataFrame, agg=F.min) -> DataFrame:
    """Both directions of every edge, parallel ones combined. Each pair is combined once, before it is written out both ways; a loop stays one edge."""
    last = F.when(F.col("src").isNotNull() & F.col("dst").isNotNull(), F.greatest("src", "dst"))  # a null end stays one
    pair = edges.groupBy(F.least("src", "dst").alias("a"), last.alias("b")).agg(agg("w").alias("w"))
    there, back = (F.struct(F.col(s).alias("src"), F.col(d).alias("dst"), "w") for s, d in ("ab", "ba"))
    return pair.select(F.inline(F.when(F.col("a").eqNullSafe(F.col("b")), F.array(there)).otherwise(F.array(there, back))))


def ends(edges: DataFrame, directed: bool = True) -> DataFrame:
    """The vertices (id) that have edges; sources alone where every edge's reverse is there too."""
    return edges.select((F.explode(F.array("src", "dst")) if directed else F.col("src")).alias("id")).distinct()


def make(edges: DataFrame, vertices: DataFrame | None = None, directed: bool = False, loops: bool = False) -> Graph:
    """A graph of an edge list; an undirected one gets the reverse edges."""
    e = normalise(edges, loops)
    e = combine_parallel(e) if directed else symmetrise(e)
    return Graph(e, ends(e, directed) if vertices is None else vertices.select(F.col(vertices.columns[0]).cast("long").alias("id")).distinct(), directed)


def induced(g: Graph, keep: DataFrame) -> Graph:
    """The subgraph on the vertices of keep (id)."""
    e = g.edges.join(keep.withColumnRenamed("id", "src"), "src", "left_semi").join(keep.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return Graph(e.select("src", "dst", "w"), g.vertices.join(keep, "id", "left_semi"), g.directed)


def balance_rows(g: Graph, chunk: int = 1024) -> DataFrame:
    """Adjacency lists in pieces of at most ``chunk`` neighbours, so that no hub is one row: (src, piece, nbrs). Each edge's piece comes from a
    hash where a row is long, and from nothing else, so a hub's edges are never gathered or sorted in one task."""
    pieces = g.degrees().select(F.col("id").alias("src"), F.ceil(F.col("deg") / (chunk / 2)).cast("long").alias("pieces"))
    e = g.edges.join(pieces, "src").withColumn("piece", F.pmod(F.xxhash64("dst"), "pieces").cast("int"))
    by = Window.partitionBy("src", "piece").orderBy("dst")
    e = e.withColumn("part", F.floor((F.row_number().over(by) - 1) / chunk).cast("int"))
    return e.groupBy("src", "piece", "part").agg(F.sort_array(F.collect_list(F.struct("dst", "w"))).alias("nbrs"))
