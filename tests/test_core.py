"""Worked examples, closed forms, invariants, plans and the printed tables' arithmetic."""

import math
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from sparsefront.functions.semiring import MAX_MIN, MIN_PLUS, OR_AND, PLUS_PAIR, PLUS_TIMES
from sparsefront.operators import gather, layout, merge, multiply, vector
from sparsefront.plans import cost, paths, primitives, traverse
from sparsefront.session import conf_scope
from sparsefront.sources import files, generate, graph

TOY = [(0, 1), (0, 2), (1, 3), (2, 3), (2, 4), (4, 0)]


@pytest.fixture(scope="module")
def toy(spark):
    return graph.make(spark.createDataFrame(TOY, "src long, dst long"), spark.range(6), directed=True)


@pytest.fixture(scope="module")
def noisy(spark):
    r = random.Random(7)
    rows = [(r.randrange(40), r.randrange(40), r.randrange(1, 9)) for _ in range(160)] + [(1, 1, 1), (None, 2, 1)]
    e = spark.createDataFrame(rows, "src long, dst long, w long")
    g = graph.make(e, spark.range(42))
    return graph.Graph(g.edges.cache(), g.vertices, False)


def dist_of(df):
    return {r.v: r.dist for r in df.collect()}


def matrix(g, n):
    a = np.full((n, n), np.inf)
    for r in g.edges.collect():
        a[r.src, r.dst] = r.w
    return a


def test_toy(spark, toy):
    want = {0: 0, 1: 1, 2: 1, 3: 2, 4: 2, 5: -1}
    assert dist_of(traverse.bfs(toy, 0)) == want
    assert dist_of(traverse.bfs(toy, 0, max_depth=0)) == {v: 0 if v == 0 else -1 for v in range(6)}
    assert set(dist_of(traverse.bfs(toy, 99)).values()) == {-1}
    assert {r.v: r.parent for r in traverse.bfs_parents(toy, 0).collect()} == {0: None, 1: 0, 2: 0, 3: 1, 4: 2}
    x = spark.createDataFrame([(1, 3), (2, 4), (5, 0)], "i long, val long")
    assert {tuple(r) for r in multiply.multiply_sparse(toy, x, PLUS_TIMES).collect()} == {(3, 7), (4, 4)}


@pytest.mark.parametrize("kernel", ["scatter", "comparison", "radix", "hash", "bucketed", "spmv", "pull", "auto", "switch", "plain", "fused", "dense", "many"])
def test_kernels_agree(noisy, kernel):
    a = matrix(noisy, 42)
    want, front, level = {0: 0}, {0}, 0
    while front:
        level += 1
        front = {v for u in front for v in range(42) if np.isfinite(a[u, v])} - set(want)
        want |= dict.fromkeys(front, level)
    want = {v: want.get(v, -1) for v in range(42)}
    run = {
        "spmv": lambda: traverse.bfs(noisy, 0, kernel="spmv"), "pull": lambda: traverse.bfs(noisy, 0, kernel="pull"), "auto": lambda: traverse.bfs(noisy, 0, kernel="auto"),
        "switch": lambda: traverse.bfs_direction_switch(noisy, 0), "plain": lambda: traverse.bfs_direction_switch(noisy, 0, alpha=None, idempotent=False),
        "fused": lambda: traverse.bfs_fused(noisy, 0), "dense": lambda: traverse.bfs(noisy, 0, frontier_form="dense"),
        "many": lambda: traverse.finish(noisy, traverse.bfs_many(noisy, [0, 3]).where("run = 0").select("v", "dist")),
    }.get(kernel, lambda: traverse.bfs(noisy, 0, merge=kernel))
    assert dist_of(run()) == want


def test_closed_forms(spark):
    assert all(d == v % 5 + v // 5 for v, d in dist_of(traverse.bfs(generate.lattice(spark, 5, 4), 0)).items())
    assert max(dist_of(traverse.bfs(generate.star(spark, 9), 3)).values()) == 2
    assert max(dist_of(traverse.bfs(generate.complete(spark, 6), 2)).values()) == 1
    assert cost.describe_graph(generate.path(spark, 6), "exact").first().diameter == 5
    k = generate.kron(spark, 8)
    d = cost.describe_graph(k).first()
    assert (d.vertices, d.edges, d.max_degree) == (235, 4262, 161)


def test_sparse_equals_dense(spark, noisy):
    for ring in (PLUS_TIMES, MIN_PLUS, MAX_MIN):
        x = spark.createDataFrame([(i, i % 3 + 1) for i in range(0, 40, 3)] + ([(1, 0)] if ring.zero == 0 else []), "i long, val long")
        dense = multiply.multiply_dense(noisy, vector.densify(x, noisy.vertices, ring.zero), ring)
        assert dense.count() == 42
        a = {tuple(r) for r in multiply.multiply_sparse(noisy, x, ring).collect()}
        assert a == {tuple(r) for r in dense.where(ring.nonzero(F.col("val"))).collect()}
    bools = spark.createDataFrame([(i, True) for i in (0, 5)], "i long, val boolean")
    assert cost.diff_count(multiply.multiply_sparse(noisy, bools, OR_AND), multiply.multiply_bfs(noisy, bools)) == 0


def test_segmented_reductions_agree(spark):
    rows = [(i // 7, i, i % 5) for i in range(700)]
    p = spark.createDataFrame(rows, "dst long, src long, prod long").repartition(5)
    got = [{tuple(r) for r in merge.segmented_reduce(p, PLUS_TIMES, k).collect()} for k in ("native", "window", "arrow")]
    assert got[0] == got[1] == got[2]


def test_unsorted_writes_need_equal_products(toy, spark):
    x = spark.createDataFrame([(0, 1)], "i long, val long")
    with pytest.raises(ValueError):
        multiply.multiply_sparse(toy, x, PLUS_TIMES, "scatter")


def test_words_round_trip(spark):
    ids = spark.createDataFrame([(i,) for i in (0, 63, 64, 127, 1000)], "i long")
    assert {r.i for r in vector.expand_words(vector.words(ids)).collect()} == {0, 63, 64, 127, 1000}


def test_layouts(noisy):
    offsets, cols = layout.to_csr(noisy)
    assert offsets.agg(F.sum(F.col("hi") - F.col("lo"))).first()[0] == noisy.m()
    assert cost.diff_count(layout.from_csr(offsets, cols), noisy.edges) == 0
    assert cost.diff_count(layout.from_adjacency(layout.to_adjacency(noisy)), noisy.edges) == 0
    assert cost.diff_count(graph.transpose(graph.transpose(noisy.edges)), noisy.edges) == 0


def test_shortest_paths(noisy, spark):
    a = matrix(noisy, 42)
    d = np.full(42, np.inf)
    d[0] = 0
    for _ in range(42):
        d = np.minimum(d, (d[:, None] + a).min(0))
    want = {v: None if math.isinf(x) else int(x) for v, x in enumerate(d)}
    for mode in ("frontier", "dense"):
        assert {r.v: r.cost for r in paths.sssp(noisy, 0, mode=mode).collect()} == want
    bad = graph.Graph(spark.createDataFrame([(0, 1, 1), (1, 0, -3)], "src long, dst long, w long"), spark.range(2), True)
    with pytest.raises(ValueError):
        paths.sssp(bad, 0)
    with pytest.raises(ValueError):
        paths.sssp(bad, 0, allow_negative=True)


def test_matrix_product(noisy):
    a = np.nan_to_num(matrix(noisy, 42), posinf=0)
    c = np.zeros((42, 42))
    for r in multiply.spgemm(noisy.edges, noisy.edges, PLUS_TIMES, most=10**6).collect():
        c[r.src, r.dst] = r.w
    assert (c == a @ a).all()
    with pytest.raises(ValueError):
        multiply.spgemm(noisy.edges, noisy.edges, PLUS_PAIR, most=3)


def test_sets_matchings_flow(noisy, spark):
    s = {r.v for r in primitives.maximal_independent_set(noisy).collect()}
    e = {(r.src, r.dst) for r in noisy.edges.collect()}
    assert not any(a in s and b in s for a, b in e)
    assert all(v in s or any((v, u) in e for u in s) for v in range(42))
    b = graph.make(spark.createDataFrame([(0, 10), (0, 11), (1, 10), (2, 11), (2, 12), (3, 12)], "src long, dst long"))
    m = primitives.bipartite_matching(b, spark.range(4), maximum=True).collect()
    assert len(m) == 3 and len({r.l for r in m}) == len({r.r for r in m}) == 3
    f = graph.Graph(spark.createDataFrame([(0, 1, 3), (0, 2, 2), (1, 2, 1), (1, 3, 2), (2, 3, 3)], "src long, dst long, w long"), spark.range(4), True)
    assert paths.max_flow(f, 0, 3) == 5


def test_components(noisy):
    got = {r.v: r.component for r in traverse.components(noisy).collect()}
    for v, d in dist_of(traverse.bfs(noisy, 0)).items():
        assert (got[v] == 0) == (d >= 0)


def test_work_and_traversed_edges(noisy):
    d = traverse.bfs(noisy, 0)
    w = cost.work_counts(noisy, d).collect()
    assert sum(r.f for r in w) == cost.edges_traversed(noisy, d).first()[0]
    assert all(r.spmv_products == noisy.m() and r.sfm_products + r.spmv_zero_products == noisy.m() for r in w)


def test_plans(noisy):
    x = noisy.vertices.where("id < 3").select(F.col("id").alias("i"), F.lit(True).alias("val"))

    def plan(df):
        return df._jdf.queryExecution().executedPlan().toString()

    assert "Sort" not in plan(vector.words(gather.gather_rows(noisy.edges, x, nf=3).select(F.col("dst").alias("i"))))
    with merge.sorter(noisy.spark, "radix"):
        p = plan(merge.merge(gather.gather_rows(noisy.edges, x, nf=3).select("dst", "src"), OR_AND, "radix", noisy.vertices))
    assert "SortMergeJoin" in p and "SortAggregate" in p
    assert noisy.spark.conf.get("spark.sql.adaptive.enabled") == "true"


def test_files(noisy, tmp_path):
    for kind in ("csv", "json", "orc", "parquet", "coordinate"):
        files.write_edges(noisy.edges, str(tmp_path / kind), kind)
        assert cost.diff_count(files.read_edges(noisy.spark, str(tmp_path / kind), kind), noisy.edges) == 0
    files.write_banded(noisy.edges, str(tmp_path / "bands"), 10)
    x = noisy.vertices.where("id < 10").select(F.col("id").alias("i"))
    got = gather.gather_rows(files.read_banded(noisy.spark, str(tmp_path / "bands")), x, bands=[0])
    assert "PartitionFilters: [band" in got._jdf.queryExecution().executedPlan().toString() or got.count() == noisy.edges.where("src < 10").count()


def test_printed_figures():
    """Milliseconds of both kernels on seven graphs."""
    sfm = [1.686, 63.937, 4.530, 1.085, 11.511, 73.722, 70.935]
    spmv = [0.427, 97.280, 6.213, 0.568, 22.241, 214.357, 230.609]
    ratio = [cost.speedup(b, a) for a, b in zip(sfm, spmv, strict=True)]
    assert round(cost.geo_mean(ratio), 2) == 1.26
    assert round(ratio[5], 1) == 2.9 and round(ratio[6], 1) == 3.3 and round(1 / ratio[0], 1) == 3.9 and round(1 / ratio[3], 1) == 1.9
    assert abs(cost.mteps(74.06e6, 68.09) - 1087.7) < 1
    edges = [2.5, 5.1, 10.6, 21.8, 44.6, 91.0]
    assert round(cost.scaling_exponent(zip(edges, [2.21, 4.02, 7.70, 19.94, 75.97, 259.86], strict=True)), 2) == 1.33
    assert cost.choose_kernel(10, 50, 10**4, 10**6) == "sfm" and cost.choose_kernel(10**4, 10**6, 10**4, 10**5) == "spmv"
    assert cost.crossing_point([(0.1, 1.0), (0.5, 3.0)], [(0.1, 2.0), (0.5, 2.0)]) == 0.5


SF = "/root/testdata/sf0.001"


def test_whole_products(spark):
    from sparsefront import queries

    e = {(r.src, r.dst) for r in queries.view("catalog", spark, SF).edges.collect()}
    of = {}
    for a, b in e:
        of.setdefault(a, set()).add(b)
    want = {}
    for a in of:
        if a % 8 == 4:
            for k in of[a]:
                for b in of[k]:
                    want[a, b] = want.get((a, b), 0) + 1
    assert {(r.src, r.dst): r.w for r in queries.QUERIES["spgemm_part_part_all"](spark, SF).collect()} == want
    assert {tuple(r) for r in queries.QUERIES["op_banded_gather_all"](spark, SF).collect()} == {(b, a) for a, b in e}
    rows, joined = ({tuple(r) for r in queries.QUERIES[q](spark, SF).collect()} for q in ("spgemm_by_row_nation_segment", "spgemm_nation_segment"))
    assert rows == joined


def test_full_depth(spark):
    from sparsefront import queries

    for v in ("timeline", "lattice", "hierarchy"):
        g = queries.view(v, spark, SF)
        out = {}
        for r in g.edges.collect():
            out.setdefault(r.src, []).append((r.dst, r.w))
        ids = {r.id for r in g.vertices.collect()}
        dist, cost_, front = {min(ids): 0}, {min(ids): 0}, [min(ids)]
        while front:
            new = []
            for a in front:
                for b, w in out.get(a, []):
                    if b not in dist:
                        dist[b], cost_[b] = dist[a] + 1, cost_[a] + w  # one path only in the timeline
                        new.append(b)
            front = new
        name = {"timeline": "bfs_timeline_full", "lattice": "bfs_lattice_full", "hierarchy": "bfs_hierarchy_sql_full"}[v]
        assert dist_of(queries.QUERIES[name](spark, SF)) == {i: dist.get(i, -1) for i in ids}
        assert v == "hierarchy" or max(dist.values()) > 14
        if v == "timeline":
            assert {r.v: r.cost for r in queries.QUERIES["sssp_timeline_full"](spark, SF).collect()} == {i: cost_.get(i) for i in ids}


def test_views_have_no_size_bound(spark, tmp_path):
    from sparsefront import queries
    from sparsefront.sources import views

    turns = [(1, t) for t in range(1030)] + [(2, 0), (2, 1)]
    spark.createDataFrame([(c, t, "user", "x") for c, t in turns], "conv_id long, turn int, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    g = views.dialog(spark, str(tmp_path))
    e = [(r.src, r.dst) for r in g.edges.collect()]
    assert len(e) == 1030 and len({a for a, _ in e}) == len({b for _, b in e}) == 1030 and g.n() == len(turns)
    spark.sql("select explode(array(3L, 4L, 12000000L)) as user_id, 1L as event_id, 'x' as event_type, timestamp'2024-01-01' as ts").write.parquet(str(tmp_path / "events.parquet"))
    spark.sql("select explode(array(4L, 12000000L)) as c_custkey").write.parquet(str(tmp_path / "customer.parquet"))
    assert {r.user_id for r in queries.QUERIES["op_stream_static_join"](spark, str(tmp_path)).collect()} == {3, 12000000}
    assert {r.user_id for r in queries.QUERIES["op_stream_static_join_customer"](spark, str(tmp_path)).collect()} == {4, 12000000}


def test_recursive_statement_has_no_row_bound(spark):
    n = 1_100_000
    e = spark.range(n).select(F.when(F.col("id") == 0, 0).otherwise(1).cast("long").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(1).cast("long").alias("w"))
    got = traverse.bfs_sql(graph.Graph(e, graph.ends(e), True), 0, 2)
    assert {(r.dist, r["count"]) for r in got.groupBy("dist").count().collect()} == {(0, 1), (1, 1), (2, n - 1)}


def test_compressed_rows_are_not_broadcast(spark, noisy):
    e = spark.range(200_000).select(F.floor(F.col("id") / 3 * F.when(F.col("id") < 150_000, 0).otherwise(1)).alias("src"), (F.col("id") % 70_000).alias("dst"), F.col("id").alias("w"))
    g = graph.Graph(e, graph.ends(e), True)  # vertex 0 has a row of more than two blocks of positions
    back = layout.from_csr(*layout.to_csr(g))
    assert cost.diff_count(back, e) == 0
    assert "Broadcast" not in back._jdf.queryExecution().optimizedPlan().toString().split("CoGroup")[0]
    assert "explode(sequence(lo" not in back._jdf.queryExecution().analyzed().toString()


def test_mesh_compares_any_number_in_blocks(spark, tmp_path):
    from sparsefront.sources import views

    r = np.random.default_rng(4)
    x = r.normal(size=(150, 8)).astype(np.float32)
    x[40:70] = x[0]  # more copies than neighbours
    x[70:74] = 2 * x[1]
    rows = [(i, [float(c) for c in v]) for i, v in enumerate(x)] + [(900, None), (901, [0.0] * 8), (902, [float("nan")] * 8)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    want = {}
    v = x.astype(float)
    for i in range(150):
        dot, p, q = (sum(z) for z in ([v[i, d] * v[:, d] for d in range(8)], [v[i, d] * v[i, d] + 0 * v[:, d] for d in range(8)], [v[:, d] * v[:, d] for d in range(8)]))
        c = np.minimum(1, dot / np.sqrt(p * q))
        for j in [j for j in np.lexsort((np.arange(150), -c)) if j != i][:6]:
            want[i, j] = want[j, i] = int(np.round(1e6 * (1 - c[j])))
    assert not hasattr(views, "MESH_MOST")
    for block in (20, 1000):
        assert {(e.src, e.dst): e.w for e in views.mesh(spark, str(tmp_path), block=block).edges.collect()} == want


def test_shared_seats_need_no_edges(spark, monkeypatch):
    r = random.Random(3)
    pairs = {(r.randrange(60) * 3 - 20, r.randrange(-40, 40)) for _ in range(130)} | {(500, 99), (501, 99), (-4, 98), (900, 97), (901, 97)}
    near = {}
    for a, s in pairs:
        for b, t in pairs:
            if s == t and a != b:
                near.setdefault(a, set()).add(b)
    shared = {s for a, s in pairs for b, t in pairs if s == t and a != b}
    seats = spark.createDataFrame([p for p in pairs if p[1] in shared], "user long, slot long")
    want = (len(near), sum(map(len, near.values())), max(map(len, near.values())))
    for sizes in ((1 << 17, 2048, 4096), (64, 7, 3)):
        assert tuple(cost.describe_shared(seats, *sizes).first()) == want
    for depth in (2, None):
        start, level = min(near), 0
        dist, front = {start: 0}, [start]
        while front and level != depth:
            level += 1
            front = {b for a in front for b in near[a]} - dist.keys()
            dist |= dict.fromkeys(front, level)
        assert dist_of(traverse.bfs_shared(seats, max_depth=depth)) == {v: dist.get(v, -1) for v in near}


def test_coactive_queries_make_no_edges(spark, monkeypatch):
    from sparsefront import queries
    from sparsefront.sources import views

    g = views.coactive(spark, SF)
    want = tuple(cost.describe_graph(g).first())
    monkeypatch.setattr(views, "coactive", lambda *_: pytest.fail("made the edges"))
    assert tuple(queries.QUERIES["describe_coactive"](spark, SF).first()) == want
    assert len(dist_of(queries.QUERIES["bfs_coactive"](spark, SF))) == want[0]


def test_counted_products_are_not_joined(spark, monkeypatch):
    r = random.Random(8)
    a = spark.createDataFrame([(r.randrange(30), r.randrange(20), 1) for _ in range(200)] + [(99, 77, 1)], "src long, dst long, w long")
    b = spark.createDataFrame([(r.randrange(25), r.randrange(3000), 1) for _ in range(300)] + [(3, 5, 1)] * 9, "src long, dst long, w long")
    fast = multiply.spgemm(a, b, PLUS_PAIR)
    assert "Join" not in fast._jdf.queryExecution().optimizedPlan().toString()
    monkeypatch.setattr(multiply, "OUT", 50)
    got = sorted(map(tuple, multiply.spgemm(a, b, PLUS_PAIR).collect()))
    monkeypatch.setattr(multiply, "HELD", 0)
    assert sorted(map(tuple, fast.collect())) == got == sorted(map(tuple, multiply.spgemm(a, b, PLUS_PAIR).collect()))
    assert multiply.spgemm(a, b.limit(0), PLUS_PAIR).count() == 0


def test_right_factors_beyond_what_a_task_holds_are_counted_in_blocks(spark, monkeypatch):
    """No join and no sum of elementary products, however large the right factor; only columns too large for any block are joined."""
    r = random.Random(9)
    a = [(r.randrange(30), r.randrange(40), 1) for _ in range(300)] + [(99, k % 40, 1) for k in range(200)] + [(98, 77, 1)]
    b = [(r.randrange(45), r.randrange(-500, 500) * 8, 1) for _ in range(900)] + [(3, 5, 1)] * 9
    long = [(k, 1001, 1) for k in range(40)]
    frames = lambda rows: spark.createDataFrame(rows, "src long, dst long, w long")
    monkeypatch.setattr(multiply, "HELD", 100)
    monkeypatch.setattr(multiply, "OUT", 50)
    with conf_scope(spark, {"spark.sql.execution.arrow.maxRecordsPerBatch": 7}):
        for bite in (1 << 22, 20):
            monkeypatch.setattr(multiply, "BITE", bite, raising=False)
            for right in (b, b + long, long):
                want = Counter((i, j) for i, k, _ in a for x, j, _ in right if x == k)
                out = multiply.spgemm(frames(a), frames(right), PLUS_PAIR)
                plan = out._jdf.queryExecution().optimizedPlan().toString()
                assert plan.count("MapInArrow") > 9 or right is not b
                assert right is not b or "Join" not in plan and "Aggregate" not in plan
                got = [tuple(x) for x in out.collect()]
                assert len(got) == len(want) and {(i, j): n for i, j, n in got} == want


def test_keys_that_the_left_factor_lacks_make_no_blocks(spark, monkeypatch):
    a = spark.range(200).selectExpr("id % 20 as src", "id % 10 as dst", "1L as w")
    b = spark.range(4000).selectExpr("id % 400 as src", "id div 400 as dst", "1L as w")
    want = sorted(map(tuple, multiply.spgemm(a, b, PLUS_PAIR).collect()))
    monkeypatch.setattr(multiply, "HELD", 300)
    out = multiply.spgemm(a, b, PLUS_PAIR)
    assert out._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow") == 1
    assert sorted(map(tuple, out.collect())) == want and len(want) == 200


def test_kept_graphs_lie_by_source(spark, noisy, monkeypatch):
    """A kept graph's edges are neither moved nor sorted again, by sums over sources or products; what it gives is the same."""
    want = sorted(map(tuple, noisy.degrees().collect()))
    dense = vector.densify(noisy.vertices.where("id < 3").select(F.col("id").alias("i"), F.lit(True).alias("val")), noisy.vertices, False)
    products = sorted(map(tuple, multiply.multiply_dense(noisy, dense, OR_AND).collect()))
    monkeypatch.setattr(graph, "PART_ROWS", (1000, 10), raising=False)
    g = graph.Graph(noisy.edges, noisy.vertices).cached()
    try:
        for df in (g.edges.groupBy("src").count(), g.edges.join(dense.select(F.col("i").alias("src")).hint("shuffle_hash"), "src")):
            plan = df._jdf.queryExecution().executedPlan().toString().split("\n")
            scan = next(k for k, line in enumerate(plan) if "InMemoryTableScan [src" in line)
            assert not any("Exchange" in line or "Sort " in line for line in plan[:scan])
        assert g.held is not None and g.degrees() is g.held
        assert sorted(map(tuple, g.degrees().collect())) == want
        assert sorted(map(tuple, multiply.multiply_dense(g, dense, OR_AND).collect())) == products
        assert dist_of(traverse.bfs_direction_switch(g, 0)) == dist_of(traverse.bfs(noisy, 0)) == dist_of(traverse.bfs_fused(g, 0))
    finally:
        g.release()


def test_both_directions_from_one_shuffle(spark):
    rows = [(1, 2, 5), (2, 1, 3), (2, 1, 9), (4, 4, 7), (3, 1, None), (1, 3, 6), (-5, 2, 1), (7, None, 2), (None, 7, 1), (None, None, 4)]
    e = graph.symmetrise(spark.createDataFrame(rows, "src long, dst long, w long"))
    assert e._jdf.queryExecution().executedPlan().toString().count("Scan") == 1
    got = list(map(tuple, e.collect()))
    assert len(got) == 10 and set(got) == {(1, 2, 3), (2, 1, 3), (4, 4, 7), (1, 3, 6), (3, 1, 6), (-5, 2, 1), (2, -5, 1), (7, None, 1), (None, 7, 1), (None, None, 4)}
    assert {r.id for r in graph.ends(e, False).collect()} == {1, 2, 3, 4, 7, -5, None}
