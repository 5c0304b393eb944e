"""Operator 1: exact top-k by inner product with dual cover trees.

Rows are dealt to the nearest of a few pivots (chosen from a bounded sample; any choice gives the same result) and, where a pivot is popular, by a hash
as well, into blocks of bounded size. Each block of candidates and each block of queries becomes a cover tree: a node's centre covers its points within
a radius that shrinks from level to level. For a pair of nodes with centres c and d and radii r and s, no inner product exceeds
c.d + r|d| + s|c| + rs, so the pair is pruned when that is below the worst k-th score of the query node's queries.

First every block of queries meets one block of its own pivot, which gives each query a first k-th score. Then pairs of blocks are listed where the bound
of the whole blocks (by pivot, then by block) reaches the worst first score of the query block. The pairs are dealt into cells of a few query blocks by more data blocks, to which each tree
travels once. In a cell a query block meets its data blocks in the order of their bounds; the scores found so far raise the floor for the next, and blocks below it are not walked.
Every query keeps k results for a cell; a window keeps the best k of all. Candidates are never cut: the result is exact.

Odd input: null or empty vectors, and vectors with null or non-finite components, take no part; neither do rows without vec_id. Rows of one vec_id count once, as the shortest and least vector. Vectors of
different lengths are not compared. Ties go to the smaller vec_id. Other columns are ignored.
"""

from __future__ import annotations

import io
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch
from .vectors import bounds, matrix, runs, valid_rows

LEAF = 24
BLOCK, QUERIES = 1024, 256
SAMPLE, PIVOTS = 4096, 128
CELL = (4, 16)  # blocks of queries and of data that a task holds together, about


class Tree:
    """Nodes as arrays; a node's points are a slice of the permuted rows."""

    FIELDS = ("ids", "points", "lo", "hi", "centre", "radius", "child", "children", "floor")

    def __init__(self, **arrays):
        for f in self.FIELDS:
            setattr(self, f, arrays[f])
        self.norm = np.sqrt((self.centre * self.centre).sum(1))

    @classmethod
    def build(cls, ids: np.ndarray, x: np.ndarray) -> Tree:
        sq = (x * x).sum(1)
        far = np.sqrt(np.maximum(sq[:, None] + sq[None, :] - 2 * (x @ x.T), 0))
        lo, hi, centre, radius, child, children, order = [], [], [], [], [], [], []
        todo = [(int(np.argmin(far.sum(1))), np.arange(len(x)), None)]
        spans: list[tuple[int, int]] = []
        # depth first, so that every node's points end up side by side
        stack = [(todo[0][0], todo[0][1], -1)]
        kids: dict[int, list[int]] = {}
        sets: list[np.ndarray] = []
        while stack:
            c, member, parent = stack.pop()
            node = len(centre)
            centre.append(c)
            sets.append(member)
            r = float(far[c, member].max()) if len(member) else 0.0
            radius.append(r)
            kids[node] = []
            if parent >= 0:
                kids[parent].append(node)
            lo.append(len(order))
            if len(member) <= LEAF or r == 0:
                order.extend(member.tolist())
                continue
            rest, first = member, c
            parts = []
            while len(rest):
                near = far[first, rest] <= r / 2
                parts.append((first, rest[near]))
                rest = rest[~near]
                first = int(rest[0]) if len(rest) else -1
            # tiny parts share a node around their first centre, to keep leaves worth a look-up
            small = [p for p in parts if len(p[1]) < 4]
            parts = [p for p in parts if len(p[1]) >= 4]
            for k in range(0, len(small), LEAF):
                group = np.concatenate([m for _, m in small[k : k + LEAF]])
                if len(group):
                    parts.append((int(group[np.argmin(far[np.ix_(group, group)].max(1))]), group))
            if len(parts) == 1 and len(parts[0][1]) == len(member):
                half = len(member) // 2
                by = member[np.argsort(far[c, member], kind="stable")]
                parts = [(int(by[0]), by[:half]), (int(by[-1]), by[half:])]
            stack.extend((a, m, node) for a, m in reversed(parts))
        size = [len(m) for m in sets]
        hi = [a + b for a, b in zip(lo, size, strict=True)]
        for node in range(len(centre)):
            child.append((len(children), len(children) + len(kids[node])))
            children.extend(kids[node])
        order = np.array(order, np.int64)
        return cls(ids=ids[order], points=x[order], lo=np.array(lo), hi=np.array(hi), centre=x[np.array(centre)], radius=np.array(radius) * (1 + 1e-9), child=np.array(child).reshape(-1, 2), children=np.array(children, np.int64), floor=np.full(len(order), -np.inf))

    def dump(self) -> bytes:
        out = io.BytesIO()
        arrays = {f: getattr(self, f) for f in self.FIELDS}
        for f in ("points", "centre"):
            for kind in (np.int16, np.int32):
                if (arrays[f] == arrays[f].astype(kind)).all():
                    arrays[f] = arrays[f].astype(kind)
                    break
        np.savez(out, **arrays)
        return out.getvalue()

    @classmethod
    def load(cls, blob: bytes) -> Tree:
        with np.load(io.BytesIO(blob)) as z:
            arrays = {f: z[f] for f in cls.FIELDS}
        for f in ("points", "centre"):
            arrays[f] = arrays[f].astype(np.float64)
        return cls(**arrays)


def none_yet(q: Tree, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Scores and candidates of q's queries before any tree was searched."""
    return np.full((len(q.ids), k), -np.inf), np.full((len(q.ids), k), np.iinfo(np.int64).max)


def rows_of(q: Tree, best: np.ndarray, who: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """What was found, as rows (query, candidate, score)."""
    got = np.isfinite(best)
    return q.ids[np.nonzero(got)[0]], who[got], best[got]


def root_bound(q: Tree, d: Tree) -> float:
    """No score of a query of q with a row of d is higher."""
    return _reach(q.centre[0], float(q.radius[0]), d.centre[0], float(d.radius[0]))


def dual_search(q: Tree, d: Tree, best: np.ndarray, who: np.ndarray) -> int:
    """Betters best and who, each query's best candidates so far, by the rows of d. Node pairs that cannot better any query's worst kept score, nor reach its floor, are pruned; scores that
    earlier trees gave count. Returns how many scores were computed."""
    k, scored = best.shape[1], 0
    floor = np.maximum(q.floor, best[:, -1])

    def limit(a, b):
        dot = np.einsum("ij,ij->i", q.centre[a], d.centre[b])
        top = dot + q.radius[a] * d.norm[b] + d.radius[b] * q.norm[a] + q.radius[a] * d.radius[b]
        return top + 1e-9 * np.abs(top) + 1e-6

    a, b = np.zeros(1, np.int64), np.zeros(1, np.int64)
    bound = limit(a, b)
    leaf_q, leaf_d = q.child[:, 0] == q.child[:, 1], d.child[:, 0] == d.child[:, 1]
    base_a, base_b, base_bound = [], [], []
    node_floor = np.array([floor[x:y].min() if y > x else np.inf for x, y in zip(q.lo, q.hi, strict=True)])
    while len(a):
        live = bound >= node_floor[a]
        a, b, bound = a[live], b[live], bound[live]
        ends = leaf_q[a] & leaf_d[b]
        base_a.append(a[ends])
        base_b.append(b[ends])
        base_bound.append(bound[ends])
        a, b = a[~ends], b[~ends]
        split_q = ~leaf_q[a] & (leaf_d[b] | (q.radius[a] >= d.radius[b]))
        na, nb = [], []
        for on, tree, own, other in ((split_q, q, a, b), (~split_q, d, b, a)):
            x, y = own[on], other[on]
            count = tree.child[x, 1] - tree.child[x, 0]
            rep = np.repeat(np.arange(len(x)), count)
            start = np.concatenate([[0], np.cumsum(count)[:-1]]) if len(x) else np.zeros(0, np.int64)
            kid = tree.children[tree.child[x, 0][rep] + np.arange(len(rep)) - start[rep]] if len(rep) else np.zeros(0, np.int64)
            (na if tree is q else nb).append(kid)
            (nb if tree is q else na).append(y[rep])
        a, b = np.concatenate(na), np.concatenate(nb)
        bound = limit(a, b) if len(a) else np.zeros(0)
    base_a, base_b, base_bound = np.concatenate(base_a), np.concatenate(base_b), np.concatenate(base_bound)
    order = np.lexsort((-base_bound, base_a))
    base_a, base_b, base_bound = base_a[order], base_b[order], base_bound[order]
    edge = np.append(np.flatnonzero(np.r_[True, base_a[1:] != base_a[:-1]]), len(base_a)) if len(base_a) else np.zeros(1, int)
    for x, y in zip(edge, edge[1:], strict=False):
        node = base_a[x]
        lo, hi = q.lo[node], q.hi[node]
        at = x
        while at < y and base_bound[at] >= floor[lo:hi].min():
            to = min(y, at + 8)
            rows = np.concatenate([np.arange(d.lo[n], d.hi[n]) for n in base_b[at:to]])
            at = to
            score = q.points[lo:hi] @ d.points[rows].T
            scored += score.size
            cand = np.broadcast_to(d.ids[rows], score.shape)
            score = np.where(cand == q.ids[lo:hi, None], -np.inf, score)
            s = np.concatenate([best[lo:hi], score], 1)
            c = np.concatenate([who[lo:hi], cand], 1)
            by = np.lexsort((c, -s), axis=1)[:, :k]
            best[lo:hi], who[lo:hi] = np.take_along_axis(s, by, 1), np.take_along_axis(c, by, 1)
            floor[lo:hi] = np.maximum(floor[lo:hi], best[lo:hi, -1])
    return scored


def _prepare(scale: float, pivots: dict[int, np.ndarray]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, out = b.column(0).to_pylist(), {}
            for i, v in valid_rows(b.column(1)):
                if ids[i] is not None:
                    out.setdefault(len(v), []).append((ids[i], np.floor(scale * v)))
            for dim, rows in out.items():
                x = np.array([v for _, v in rows])
                p = pivots.get(dim)
                near = np.argmin((p * p).sum(1)[None, :] - 2 * x @ p.T, 1) if p is not None else np.zeros(len(x), np.int64)
                yield pa.record_batch([pa.array([i for i, _ in rows], pa.int64()), pa.array(np.full(len(x), dim, np.int32)), pa.array(near.astype(np.int32)), pa.array([v.tobytes() for v in x], pa.binary())], ["vec_id", "dim", "pivot", "v"])

    return run


def _trees(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    keys = ["dim", "pivot", "salt"]

    def work(t: pa.Table) -> Iterator[pa.RecordBatch]:
        edge = bounds(t, keys)
        for lo, hi in zip(edge, edge[1:], strict=False):
            p = t.slice(lo, hi - lo)
            tree = Tree.build(p["vec_id"].to_numpy(), matrix(p["v"], "<f8").copy())
            yield pa.record_batch([*(pa.array([p[k][0].as_py()], pa.int32()) for k in keys), pa.array([tree.centre[0].tobytes()], pa.binary()), pa.array([float(tree.radius[0])]), pa.array([tree.dump()], pa.binary())], [*keys, "centre", "radius", "tree"])

    return runs(batches, keys, work)


def _first(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for dim, pivot, salt, mine, other in zip(*(c.to_pylist() for c in b.columns), strict=True):
                q = Tree.load(mine)
                best, who = none_yet(q, k)
                if other:
                    dual_search(q, Tree.load(other), best, who)
                q.floor = best[:, -1].copy()
                yield pa.record_batch([*(pa.array([x], pa.int32()) for x in (dim, pivot, salt)), pa.array([q.centre[0].tobytes()], pa.binary()), pa.array([float(q.radius[0])]), pa.array([float(q.floor.min())]), pa.array([q.dump()], pa.binary())], ["dim", "pivot", "salt", "centre", "radius", "worst", "tree"])

    return run


def _reachable(spheres: dict[int, list]):
    """Pivots whose sphere may hold a result of the query block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for dim, pivot, salt, centre, radius, worst in zip(*(c.to_pylist() for c in b.columns), strict=True):
                c = np.frombuffer(centre, "<f8")
                hit = [p for p, d, r in spheres.get(dim, []) if _reach(c, radius, d, r) >= worst]
                n = len(hit)
                yield pa.record_batch([*(pa.array([x] * n, pa.int32()) for x in (dim, pivot, salt)), pa.array(hit, pa.int32()), pa.array([centre] * n, pa.binary()), pa.array([radius] * n, pa.float64()), pa.array([worst] * n, pa.float64())], ["dim", "qp", "qs", "pivot", "centre", "radius", "worst"])

    return run


def _reach(c: np.ndarray, r: float, d: np.ndarray, s: float) -> float:
    top = float(c @ d) + r * float(np.sqrt(d @ d)) + s * float(np.sqrt(c @ c)) + r * s
    return top + 1e-9 * abs(top) + 1e-6


def _pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        c, r, worst, d, s = (b.column(k).to_pylist() for k in ("centre", "radius", "worst", "dc", "dr"))
        keep = pa.array([_reach(np.frombuffer(x, "<f8"), y, np.frombuffer(v, "<f8"), w) >= z for x, y, z, v, w in zip(c, r, worst, d, s, strict=True)], pa.bool_())
        names = ["dim", "qp", "qs", "pivot", "salt"]
        yield pa.record_batch([b.column(k).filter(keep) for k in names], names)


def _walk(k: int):
    """A cell's query trees against its data trees, the most promising first, so that floors tighten; k rows for each query of a cell."""
    keys = ["dim", "qa", "db"]

    def work(t: pa.Table) -> Iterator[pa.RecordBatch]:
        edge = bounds(t, keys)
        for lo, hi in zip(edge, edge[1:], strict=False):
            p = t.slice(lo, hi - lo)
            side, trees = p["side"].to_numpy(), [Tree.load(x.as_py()) for x in p["tree"]]
            data = [x for x, s in zip(trees, side, strict=True) if s]
            for q in (x for x, s in zip(trees, side, strict=True) if not s):
                best, who = none_yet(q, k)
                bound = np.array([root_bound(q, d) for d in data])
                for i in np.argsort(-bound, kind="stable").tolist():
                    if bound[i] < np.maximum(q.floor, best[:, -1]).min():
                        break
                    dual_search(q, data[i], best, who)
                yield pa.record_batch([pa.array(c) for c in rows_of(q, best, who)], ["query_id", "vec_id", "score"])

    return lambda batches: runs(batches, keys, work, 1)


def _pivots(x: np.ndarray, most: int) -> np.ndarray:
    """Farthest-first centres."""
    take = [0]
    far = ((x - x[0]) ** 2).sum(1)
    while len(take) < most and far.max() > 0:
        take.append(int(far.argmax()))
        far = np.minimum(far, ((x - x[take[-1]]) ** 2).sum(1))
    return x[take]


def _dealt(rows: DataFrame, s: Scratch, size: int) -> DataFrame:
    """The trees of blocks of about ``size`` rows."""
    count = rows.groupBy("dim", "pivot").count()
    salted = rows.join(F.broadcast(count), ["dim", "pivot"])  # at most PIVOTS rows for each length of vector
    salted = salted.withColumn("salt", F.pmod(F.xxhash64("vec_id"), F.ceil(F.col("count") / size).cast("long")).cast("int"))
    n = max(1, rows.count() // size)
    made = salted.select("dim", "pivot", "salt", "vec_id", "v").repartition(min(n, 100_000), "dim", "pivot", "salt").sortWithinPartitions("dim", "pivot", "salt", "vec_id")
    return s.save(made.mapInArrow(_trees, "dim int, pivot int, salt int, centre binary, radius double, tree binary"), rows=1024)


def top_k(spark: SparkSession, rows: DataFrame, is_query, k: int = 5, scale: float = 256.0) -> DataFrame:
    """(query_id, rank, vec_id, score): the k rows of highest inner product of floor(scale * x) with each query, the query's own row aside."""
    with Scratch(spark) as s:
        rows = rows.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
        n = rows.count()
        few = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).mapInArrow(_prepare(scale, {}), "vec_id long, dim int, pivot int, v binary").collect()
        sample: dict[int, list] = {}
        for r in few:
            sample.setdefault(r.dim, []).append(np.frombuffer(bytes(r.v), "<f8"))
        pivots = {d: _pivots(np.array(v), max(1, min(PIVOTS, n // (4 * BLOCK)))) for d, v in sample.items()}
        points = s.save(rows.mapInArrow(_prepare(scale, pivots), "vec_id long, dim int, pivot int, v binary").groupBy("vec_id").agg(F.min(F.struct("dim", "v", "pivot")).alias("one")).select("vec_id", "one.*"))
        data = _dealt(points, s, BLOCK)
        queries = _dealt(points.where(is_query(F.col("vec_id"))), s, QUERIES)
        s.drop(points)
        home = data.where("salt = 0").select("dim", "pivot", F.col("tree").alias("other"))
        q = s.save(queries.join(home, ["dim", "pivot"], "left").select("dim", "pivot", "salt", "tree", "other").mapInArrow(_first(k), "dim int, pivot int, salt int, centre binary, radius double, worst double, tree binary"), rows=8)
        heads = data.select("dim", "pivot", "salt", F.col("centre").alias("dc"), F.col("radius").alias("dr"))
        spheres: dict[int, list] = {}
        near = {d: {i: p for i, p in enumerate(v)} for d, v in pivots.items()}
        for r in _spheres(heads, near).collect():  # one row for each pivot
            p = near.get(r.dim, {}).get(r.pivot)
            spheres.setdefault(r.dim, []).append((r.pivot, p if p is not None else np.zeros(r.dim), r.reach))
        listed = q.select("dim", "pivot", "salt", "centre", "radius", "worst").mapInArrow(_reachable(spheres), "dim int, qp int, qs int, pivot int, centre binary, radius double, worst double")
        pairs = s.save(listed.join(heads, ["dim", "pivot"]).mapInArrow(_pairs, "dim int, qp int, qs int, pivot int, salt int"))
        # cells of query blocks by data blocks: each tree travels once to each cell that needs it
        na, nb = max(1, math.ceil(queries.count() / CELL[0])), max(1, math.ceil(data.count() / CELL[1]))
        cell = pairs.select("*", F.pmod(F.xxhash64("dim", "qp", "qs"), F.lit(na)).alias("qa"), F.pmod(F.xxhash64("dim", "pivot", "salt"), F.lit(nb)).alias("db"))
        asks = cell.select("dim", "qa", "db", F.col("qp").alias("pivot"), F.col("qs").alias("salt")).distinct().join(q.select("dim", "pivot", "salt", "tree"), ["dim", "pivot", "salt"])
        has = cell.select("dim", "qa", "db", "pivot", "salt").distinct().join(data.select("dim", "pivot", "salt", "tree"), ["dim", "pivot", "salt"])
        both = asks.select("dim", "qa", "db", F.lit(0).alias("side"), "pivot", "salt", "tree").unionByName(has.select("dim", "qa", "db", F.lit(1).alias("side"), "pivot", "salt", "tree"))
        both = both.repartition(max(1, min(20_000, na * nb)), "dim", "qa", "db").sortWithinPartitions("dim", "qa", "db", "side", "pivot", "salt")
        found = both.mapInArrow(_walk(k), "query_id long, vec_id long, score double")
        best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
        out = found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
        return s.save(out.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", F.col("score").cast("long").alias("score")), keep=True, rows=8)


def _spheres(heads: DataFrame, pivots: dict[int, dict[int, np.ndarray]]) -> DataFrame:
    """How far from its pivot the blocks of a pivot reach."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            dim, pivot = b.column(0).to_pylist(), b.column(1).to_pylist()
            reach = []
            for d, p, c, r in zip(dim, pivot, b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True):
                c, o = np.frombuffer(c, "<f8"), pivots.get(d, {}).get(p, np.zeros(d))
                reach.append(float(np.sqrt(((c - o) ** 2).sum())) + r)
            yield pa.record_batch([b.column(0), b.column(1), pa.array(reach, pa.float64())], ["dim", "pivot", "reach"])

    return heads.mapInArrow(run, "dim int, pivot int, reach double").groupBy("dim", "pivot").agg(F.max("reach").alias("reach"))


def nearest_embeddings(spark: SparkSession, embeddings: DataFrame) -> DataFrame:
    """Queries: vec_id divisible by 50; five best of all other rows."""
    return top_k(spark, embeddings, lambda v: v % 50 == 0)
