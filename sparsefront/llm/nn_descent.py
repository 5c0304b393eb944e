"""Operator 9: near-duplicate vectors of equal label by NN-descent.

1. Balls. In blocks of rows that random hyperplanes put together, points within half the threshold angle of a pivot form a ball: any two of
   them are linked for certain, so a ball is one node of the graph, however many rows it has. Pivots of balls are collected again, with other hyperplanes, so a
   very large group of near copies ends as one ball. Work is linear in the group, which is never listed pair by pair.
2. Neighbour graph of the nodes. Random-hyperplane blocks give every node its first k neighbours; then neighbours of neighbours are compared, in
   rounds, until the number of edges within reach of the threshold settles. A node whose whole list is within reach is saturated: its list doubles.
   Vectors travel as 8-bit integers here, with the slack that needs.
3. Audit. Nodes drawn by a hash are compared with all nodes, in blocks, until ``seen`` edges were met or no node is left. While the share of these edges
   that the graph holds is under ``target``, more hyperplane blocks are added; where 64 of them don't do, all other nodes are compared too. An audit of
   all nodes is an exact answer: tables of few links, or of links that hide from hyperplanes, cost the square of a label's nodes in arithmetic, block by block.
4. Edges are verified in double precision. Between balls, a row is within the angle of a whole ball, or of none of it, by the ball's pivot and radius; only rows
   that this leaves open are compared one by one.

Odd input: vectors that are null, empty, zero or hold null or non-finite components, rows without label and rows without vec_id link with nothing. Labels may have any type and are
compared as they are. Rows of one vec_id count once, as the one of least label and vector, and share a result. Vectors of different lengths are not compared. Every input row is returned; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import Scratch, components, partitions
from .vectors import bounds, matrix, runs, valid_rows

BLOCK = 512  # rows of a hyperplane block, about
TREES = 8
SLACK = 0.02  # of a cosine of 8-bit vectors
WIDE = 8_000  # audited nodes of a block, at most about; a task holds them
CELLS = 2_000_000  # cosines at a time in an audit
ITEM = "item long, label long, v binary, r double"
LIST = "item long, other long, near double"


def _unit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        ids, labels = b.column(0).to_pylist(), b.column(2).to_pylist()
        out = []
        for i, v in valid_rows(b.column(1)):
            big = np.abs(v).max()
            if ids[i] is None or labels[i] is None or big == 0:
                continue
            v = v / big
            out.append((ids[i], labels[i], (v / np.sqrt(v @ v)).tobytes(), 0.0))
        if out:
            yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.binary(), pa.float64()), strict=True)], ["item", "label", "v", "r"])


def _codes(trees: range, short: bool):
    """Hyperplane codes of 30 bits for each tree: (tree, label, code, item, v, r)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        planes: dict[tuple[int, int], np.ndarray] = {}
        for b in batches:
            cells = b.column("v").to_pylist()
            size = np.array([len(c) // 8 for c in cells])
            for dim in np.unique(size).tolist():
                at = np.flatnonzero(size == dim)
                p = b.take(pa.array(at))
                x = np.frombuffer(b"".join(cells[i] for i in at.tolist()), "<f8").reshape(len(at), dim)
                v = pa.array([q.tobytes() for q in np.round(x * 127).astype(np.int8)], pa.binary()) if short else p.column("v")
                for t in trees:
                    w = planes.setdefault((t, dim), np.random.default_rng([t, dim]).standard_normal((dim, 30)))
                    code = ((x @ w > 0) << np.arange(30)[::-1]).sum(1).astype(np.int32)
                    yield pa.record_batch([pa.array(np.full(len(at), t, np.int32)), p.column("label"), pa.array(np.full(len(at), dim, np.int32)), pa.array(code), p.column("item"), v, p.column("r")], ["tree", "label", "dim", "code", "item", "v", "r"])

    return run


def _blocks(spark: SparkSession, items: DataFrame, trees: range, short: bool, work) -> DataFrame:
    """Apply work to blocks of items that share label, length and the first bits of a tree's code.

    The bits grow with the label's count, and a hash splits what stays together, so a block has a bounded number of rows.
    """
    coded = items.mapInArrow(_codes(trees, short), "tree int, label long, dim int, code int, item long, v binary, r double")
    per_label = items.groupBy("label").agg(F.greatest(F.lit(0), F.least(F.lit(30), F.ceil(F.log2(F.count("*") / BLOCK)))).cast("int").alias("bits"))
    coded = coded.join(per_label, "label").withColumn("cell", F.when(F.col("bits") == 0, 0).otherwise(F.floor(F.col("code") / F.pow(F.lit(2.0), 30 - F.col("bits")))).cast("int"))
    keys = ["tree", "label", "dim", "cell"]
    count = coded.groupBy(*keys).agg(F.ceil(F.count("*") / (2 * BLOCK)).cast("long").alias("split"))
    coded = coded.join(count, keys).withColumn("salt", F.pmod(F.xxhash64("item", "tree"), F.col("split")).cast("int"))
    n = max(partitions(spark), 1)
    keys = [*keys, "salt"]
    return coded.select(*keys, "item", "v", "r").repartition(n, *keys).sortWithinPartitions(*keys, "item").mapInArrow(lambda it: runs(it, keys, work(keys)), work.schema)


def _ball_work(half: float):
    def work(keys):
        def run(t: pa.Table) -> Iterator[pa.RecordBatch]:
            edge = bounds(t, keys)
            item, out = t["item"].to_numpy(), []
            for lo, hi in zip(edge, edge[1:], strict=False):
                x = matrix(t["v"].slice(lo, hi - lo), "<f8")
                near = x @ x.T >= half
                crowd = near.sum(1)
                free = np.ones(hi - lo, bool)
                for i in np.argsort(-crowd, kind="stable").tolist():
                    if crowd[i] < 2:
                        break
                    if free[i]:
                        got = np.flatnonzero(free & near[i])
                        if len(got) > 1:
                            free[got] = False
                            out.append((item[lo + got], np.full(len(got), item[lo + i])))
            if out:
                yield pa.record_batch([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], ["item", "ball"])

        return run

    work.schema = "item long, ball long"
    return work


def _list_work(reach: float, k: int):
    """The k nearest of a block for each of its nodes, and all within reach of the threshold."""

    def work(keys):
        def run(t: pa.Table) -> Iterator[pa.RecordBatch]:
            edge = bounds(t, keys)
            item, r, out = t["item"].to_numpy(), t["r"].to_numpy(), []
            for lo, hi in zip(edge, edge[1:], strict=False):
                if hi - lo < 2:
                    continue
                x = matrix(t["v"].slice(lo, hi - lo), np.int8).astype(np.float32) / 127
                out.append(_nearest(x, item[lo:hi], r[lo:hi], k, reach))
            if out:
                yield pa.record_batch([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], ["item", "other", "near"])

        return run

    work.schema = LIST
    return work


def _nearest(x: np.ndarray, item: np.ndarray, r: np.ndarray, k: int, reach: float):
    s = (x @ x.T).astype(np.float64)
    np.fill_diagonal(s, -2)
    # what counts is how far two nodes are from the threshold once their radii are taken off
    gap = np.arccos(np.clip(s, -1, 1)) - r[:, None] - r[None, :]
    keep = gap <= reach
    kk = min(k, len(x) - 1)
    by = np.argpartition(gap, kk - 1, axis=1)[:, :kk]
    np.put_along_axis(keep, by, True, 1)
    np.fill_diagonal(keep, False)
    a, b = np.nonzero(keep)
    return item[a], item[b], gap[a, b]


def _round(reach: float):
    """(centre, item, worst, v, r) sorted by centre: new pairs of a centre's neighbours that beat an end's worst."""

    def work(t: pa.Table) -> Iterator[pa.RecordBatch]:
        edge = bounds(t, ["centre"])
        item, r, worst, out = t["item"].to_numpy(), t["r"].to_numpy(), t["worst"].to_numpy(), []
        for lo, hi in zip(edge, edge[1:], strict=False):
            if hi - lo < 2:
                continue
            x = matrix(t["v"].slice(lo, hi - lo), np.int8).astype(np.float32) / 127
            s = np.clip((x @ x.T).astype(np.float64), -1, 1)
            gap = np.arccos(s) - r[lo:hi, None] - r[None, lo:hi]
            a, b = np.nonzero((gap < np.maximum(worst[lo:hi, None], reach)) & ~np.eye(hi - lo, dtype=bool))
            out.append((item[lo + a], item[lo + b], gap[a, b]))
        if out:
            yield pa.record_batch([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], ["item", "other", "near"])

    return lambda it: runs(it, ["centre"], work)


def _angles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Appends the cosine of the last two columns, in place of them."""
    for b in batches:
        n = b.num_columns
        c = [float(np.frombuffer(x.as_buffer(), "<f8") @ np.frombuffer(y.as_buffer(), "<f8")) for x, y in zip(b.column(n - 2), b.column(n - 1), strict=True)]
        yield pa.record_batch([*(b.column(i) for i in range(n - 2)), pa.array(c, pa.float64())], [*b.schema.names[:-2], "cos"])


def _lists(s: Scratch, parts: DataFrame, first: int, reach: float) -> DataFrame:
    """The best entries of each node: its k nearest, and all within reach of the threshold."""
    best = parts.groupBy("item", "other").agg(F.min("near").alias("near"))
    rank = F.row_number().over(Window.partitionBy("item").orderBy("near", "other"))
    return s.save(best.withColumn("rank", rank).where((F.col("rank") <= first) | (F.col("near") <= reach)).drop("rank"))


def near_vectors(spark: SparkSession, rows: DataFrame, threshold: float = 0.93, k: int = 10, rounds: int = 3, target: float = 0.98, audit: int = 400, seen: int = 1_000, report: list[dict] | None = None) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row. ``report`` is given a row for each audit: hyperplane trees, share of nodes audited, their edges, those the lists hold."""
    theta = math.acos(threshold)
    half = math.cos(theta / 2) + 1e-9
    reach = theta + 3 * SLACK  # slack of an 8-bit cosine near the threshold, as an angle
    rows = rows.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", "label")
    with Scratch(spark) as s:
        items = _coded(s, rows).mapInArrow(_unit, ITEM).groupBy("item").agg(F.min(F.struct("label", "v", "r")).alias("one"))
        items = s.save(items.select("item", "one.*"))
        vec = items.select("item", "v")

        # 1. balls
        ball = s.save(_blocks(spark, items, range(100, 101), False, _ball_work(half)))
        for t in (101, 102, 103):
            pivots = items.join(ball.select(F.col("ball").alias("item")).distinct(), "item")
            up = s.save(_blocks(spark, pivots, range(t, t + 1), False, _ball_work(half)).where("item <> ball"))
            if up.isEmpty():
                break
            # a row follows its pivot to the new one if it is near enough itself
            move = ball.join(up.select(F.col("item").alias("ball"), F.col("ball").alias("new")), "ball").select("item", "new")
            move = move.join(vec, "item").join(vec.select(F.col("item").alias("new"), F.col("v").alias("w")), "new").select("item", "new", "v", "w")
            move = s.save(move.mapInArrow(_angles, "item long, new long, cos double").where(F.col("cos") >= half).select("item", "new"))
            ball = s.save(ball.join(move, "item", "left").select("item", F.coalesce("new", "ball").alias("ball")))
        member = items.select("item", "label", "v").join(ball, "item", "left").select("item", "label", "v", F.coalesce("ball", "item").alias("ball"))
        # the pivot of a ball may itself have moved on; rows whose pivot is not in its own ball stand alone
        stay = member.where("item = ball").select("ball").withColumn("ok", F.lit(True))
        member = s.save(member.join(stay, "ball", "left").withColumn("ball", F.when(F.col("ok"), F.col("ball")).otherwise(F.col("item"))).select("item", "label", "v", "ball"))
        off = member.where("item <> ball").select("item", "ball", "v").join(vec.select(F.col("item").alias("ball"), F.col("v").alias("w")), "ball").select("ball", "v", "w")
        size = off.mapInArrow(_angles, "ball long, cos double").groupBy("ball").agg((F.count("*") + 1).alias("n"), F.acos(F.least(F.lit(1.0), F.min("cos"))).alias("r"))
        size = s.save(size)
        node = member.where("item = ball").select("item", "label", "v").join(size.withColumnRenamed("ball", "item"), "item", "left")
        node = s.save(node.select("item", "label", "v", F.coalesce("r", F.lit(0.0)).alias("r"), F.coalesce("n", F.lit(1)).alias("n")))
        flat = node.select("item", "label", "v", "r")

        # 2. neighbour lists
        lists = _lists(s, _blocks(spark, flat, range(TREES), True, _list_work(reach, k)), k, reach)
        trees, width, before = TREES, k, -1
        probe = _Audit(s, flat, audit, reach)
        while True:
            for _ in range(rounds):
                lists = _descend(s, flat, lists, width, reach)
                edges = lists.where(F.col("near") <= reach).count()
                full = not lists.where(F.col("near") <= reach).groupBy("item").count().where(F.col("count") >= width).isEmpty()
                settled = edges <= before * 1.001
                before = edges
                if full and width < 1024:
                    width *= 2
                elif settled:
                    break
            # 3. audit
            while not probe.whole and probe.true < seen:
                probe.draw()
            found = probe.edges.join(lists, ["item", "other"], "left_semi").count()
            if report is not None:
                report.append({"trees": trees, "audited": probe.at / probe.of, "true": probe.true, "found": found})
            if probe.whole or found >= target * probe.true:
                break
            if trees >= 8 * TREES:
                while not probe.whole:
                    probe.draw()
                if report is not None:
                    report.append({"trees": trees, "audited": 1.0, "true": probe.true, "found": probe.true})
                break
            more = _blocks(spark, flat, range(trees, trees + TREES), True, _list_work(reach, width))
            trees += TREES
            lists = _lists(s, lists.unionByName(more), width, reach)

        # 4. verification
        close = lists.where(F.col("near") <= reach).unionByName(probe.edges).select(F.least("item", "other").alias("a"), F.greatest("item", "other").alias("b")).distinct()
        end = node.select("item", "v", "r", "n")
        close = close.join(end.select(F.col("item").alias("a"), F.col("v").alias("va"), F.col("r").alias("ra"), F.col("n").alias("na")), "a")
        close = close.join(end.select(F.col("item").alias("b"), F.col("v").alias("vb"), F.col("r").alias("rb"), F.col("n").alias("nb")), "b")
        close = s.save(close.select("a", "b", "ra", "rb", "na", "nb", "va", "vb").mapInArrow(_angles, "a long, b long, ra double, rb double, na long, nb long, cos double"))
        plain = close.where((F.col("na") + F.col("nb") == 2) & (F.col("cos") >= threshold))
        grown = close.where((F.col("na") + F.col("nb") > 2) & (F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), "cos"))) <= theta + F.col("ra") + F.col("rb") + 1e-6))
        one_way = grown.select(F.col("a").alias("ball"), F.col("b").alias("to"), F.col("rb").alias("r"), F.col("nb").alias("n")).unionByName(grown.select(F.col("b").alias("ball"), F.col("a").alias("to"), F.col("ra").alias("r"), F.col("na").alias("n")))
        met = one_way.join(member.select("item", "ball", "v"), "ball").join(vec.select(F.col("item").alias("to"), F.col("v").alias("w")), "to").select("ball", "item", "to", "r", "n", "v", "w")
        met = s.save(met.mapInArrow(_angles, "ball long, item long, to long, r double, n long, cos double"))
        angle = F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), "cos")))
        bulk = met.where((F.col("n") > 1) & (angle + F.col("r") <= theta - 1e-9)).select("ball", "item", "to", "n")
        single = met.where((F.col("n") == 1) & (F.col("cos") >= threshold)).select("ball", "item", "to", F.lit(1).cast("long").alias("n"))
        maybe = met.where((F.col("n") > 1) & (angle + F.col("r") > theta - 1e-9) & (angle - F.col("r") <= theta + 1e-9)).select("ball", "item", "to")
        each = maybe.join(vec, "item").join(member.select(F.col("ball").alias("to"), F.col("item").alias("y"), F.col("v").alias("w")), "to").select("ball", "item", "to", "v", "w")
        each = each.mapInArrow(_angles, "ball long, item long, to long, cos double").where(F.col("cos") >= threshold).groupBy("ball", "item", "to").agg(F.count("*").alias("n"))
        links = s.save(bulk.unionByName(single).unionByName(each))
        both = plain.select(F.col("a").alias("ball"), F.col("a").alias("item"), F.col("b").alias("to")).unionByName(plain.select(F.col("b").alias("ball"), F.col("b").alias("item"), F.col("a").alias("to"))).withColumn("n", F.lit(1).cast("long"))
        links = links.unionByName(both)
        outer = links.groupBy("item").agg(F.sum("n").alias("outer"))
        group = components(s, links.select(F.col("ball").alias("a"), F.col("to").alias("b")).where("a < b").distinct(), "ball")
        with_size = member.select("item", "ball").join(size.select("ball", "n"), "ball", "left").join(group, "ball", "left").join(outer, "item", "left")
        with_size = s.save(with_size.select("item", F.coalesce("component", "ball").alias("c"), (F.coalesce("n", F.lit(1)) - 1 + F.coalesce("outer", F.lit(0))).alias("n_links")))
        least = with_size.groupBy("c").agg(F.min("item").alias("component_id"))
        done = s.save(with_size.join(s.save(least), "c").select(F.col("item").alias("vec_id"), "n_links", "component_id"))
        out = rows.select("vec_id").join(done, "vec_id", "left")
        out = out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
        return s.save(out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False))), keep=True)


def _coded(s: Scratch, rows: DataFrame) -> DataFrame:
    """Labels of any type as whole numbers, equal where the labels are."""
    if isinstance(rows.schema["label"].dataType, T.IntegralType):
        return rows.select("vec_id", "embedding", F.col("label").cast("long").alias("label"))
    codes = s.save(rows.select("label").where("label is not null").distinct().withColumn("code", F.monotonically_increasing_id()))
    return rows.join(codes, "label", "left").select("vec_id", "embedding", F.col("code").alias("label"))


def _descend(s: Scratch, nodes: DataFrame, lists: DataFrame, width: int, reach: float) -> DataFrame:
    """One round: the neighbours of each node, forwards and backwards, are compared with each other."""
    rank = F.row_number().over(Window.partitionBy("item").orderBy("near", "other"))
    ahead = lists.withColumn("k", rank).where(F.col("k") <= width)
    worst = s.save(ahead.groupBy("item").agg(F.max("near").alias("worst")))
    back = F.row_number().over(Window.partitionBy("other").orderBy("near", "item"))
    pairs = ahead.select(F.col("item").alias("centre"), F.col("other").alias("item")).unionByName(
        lists.withColumn("k", back).where(F.col("k") <= width).select(F.col("other").alias("centre"), "item")).distinct()
    short = nodes.mapInArrow(_shorten, "item long, v binary, r double")
    due = pairs.join(worst, "item").join(short, "item").select("centre", "item", "worst", "v", "r")
    new = due.repartition("centre").sortWithinPartitions("centre", "item").mapInArrow(_round(reach), LIST)
    return _lists(s, lists.unionByName(new), width, reach)


def _shorten(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        v = [np.round(np.frombuffer(x.as_buffer(), "<f8") * 127).astype(np.int8).tobytes() for x in b.column("v")]
        yield pa.record_batch([b.column("item"), pa.array(v, pa.binary()), b.column("r")], ["item", "v", "r"])


class _Audit:
    """Every edge of nodes drawn by a hash, block after block, by comparison with all nodes; ``whole`` once all are drawn."""

    def __init__(self, s: Scratch, nodes: DataFrame, size: int, reach: float):
        self.s, self.nodes, self.reach = s, nodes, reach
        self.of = max(1, math.ceil(nodes.count() / size))
        self.at, self.step, self.most, self.true = 0, 1, max(1, WIDE // size), 0
        self.edges = None

    @property
    def whole(self) -> bool:
        return self.at >= self.of

    def draw(self) -> None:
        to = min(self.of, self.at + self.step)
        bucket = F.pmod(F.xxhash64("item"), F.lit(self.of))
        got = _against_all(self.s, self.nodes, self.nodes.where((bucket >= self.at) & (bucket < to)), self.reach)
        self.edges = got if self.edges is None else self.edges.unionByName(got)
        self.true += got.count()
        self.at, self.step = to, min(2 * self.step, self.most)


def _against_all(s: Scratch, nodes: DataFrame, drawn: DataFrame, reach: float) -> DataFrame:
    """Every edge of the drawn nodes, by comparison with all nodes in double precision."""
    theta = reach - 3 * SLACK + 1e-9
    asked: dict[tuple[int, int], tuple] = {}
    for r in drawn.collect():
        asked.setdefault((r.label, len(r.v)), []).append((r.item, np.frombuffer(bytes(r.v), "<f8"), r.r))
    asked = {k: (np.array([i for i, _, _ in v]), np.array([x for _, x, _ in v]), np.array([x for _, _, x in v])) for k, v in asked.items()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            item, label, v, r = b.column("item").to_numpy(), b.column("label").to_numpy(), b.column("v").to_pylist(), b.column("r").to_numpy()
            size = np.array([len(x) for x in v])
            for (lab, dim), (ids, x, rad) in asked.items():
                mine = np.flatnonzero((label == lab) & (size == dim))
                many = max(1, CELLS // len(ids))
                for at in (mine[k : k + many] for k in range(0, len(mine), many)):
                    y = np.frombuffer(b"".join(v[i] for i in at.tolist()), "<f8").reshape(len(at), -1)
                    c = x @ y.T
                    p, q = np.nonzero(c >= math.cos(min(math.pi, theta + rad.max() + r[at].max())) - 1e-9)
                    gap = np.arccos(np.clip(c[p, q], -1, 1)) - rad[p] - r[at][q]
                    keep = (gap <= theta) & (ids[p] != item[at][q])
                    yield pa.record_batch([pa.array(ids[p[keep]]), pa.array(item[at][q[keep]]), pa.array(gap[keep])], ["item", "other", "near"])

    return s.save(nodes.mapInArrow(run, LIST))


def near_embeddings(spark: SparkSession, embeddings: DataFrame) -> DataFrame:
    return near_vectors(spark, embeddings)
