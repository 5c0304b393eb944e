import math
import random

import numpy as np
import pytest

from sparsefront.llm import nn_descent
from sparsefront.llm.cover_tree import Tree, dual_search, nearest_embeddings, none_yet, rows_of
from sparsefront.llm.nn_descent import near_embeddings

SCHEMA = "vec_id long, embedding array<float>, label int, v string"


def ints(v):
    if not v or any(x is None or not math.isfinite(x) for x in v):
        return None
    return np.array([math.floor(256 * float(np.float32(x))) for x in v], np.int64)


def brute_top(rows, k=5):
    vec = {r[0]: ints(r[1]) for r in rows if r[0] is not None}
    vec = {i: v for i, v in vec.items() if v is not None}
    out = set()
    for q in vec:
        if q % 50 == 0:
            s = sorted((-int(vec[q] @ v), i) for i, v in vec.items() if i != q and len(v) == len(vec[q]))
            out |= {(q, n + 1, i, -x) for n, (x, i) in enumerate(s[:k])}
    return out


def odd_rows():
    r = random.Random(5)
    rows = [(i, [r.gauss(0, 1) for _ in range(6)], i % 3, "x") for i in range(300)]
    rows += [(300 + i, list(rows[50][1]), rows[50][2], "x") for i in range(40)]
    rows += [(500, None, 1, "x"), (501, [], 1, "x"), (502, [1.0, None, 0.0, 0.0, 0.0, 0.0], 1, "x"), (503, [float("nan")] * 6, 1, "x"), (504, [float("inf")] + [0.0] * 5, 1, "x")]
    rows += [(550, [0.0] * 6, 1, "x"), (600, [1.0, 2.0], 1, "x"), (601, [1.0, 2.1], 1, "x"), (None, [1.0] * 6, 1, "x"), (650, [1.0] * 6, None, "x"), rows[50]]
    return rows


def test_tree_search_is_exact():
    r = np.random.default_rng(2)
    for n, m in ((1, 1), (5, 400), (90, 700)):
        base = r.integers(-40, 40, (n + m, 8)).astype(float)
        base[n : n + m // 3] = base[n]
        q, d = Tree.build(np.arange(n), base[:n]), Tree.build(np.arange(n, n + m), base[n:])
        d = Tree.load(d.dump())
        best, who = none_yet(q, 5)
        dual_search(q, d, best, who)
        a, b, s = rows_of(q, best, who)
        got = {}
        for x, y, z in zip(a.tolist(), b.tolist(), s.tolist(), strict=True):
            got.setdefault(x, []).append((y, z))
        for i in range(n):
            score = base[n:] @ base[i]
            want = sorted(zip(-score, range(n, n + m), strict=True))[:5]
            assert got[i] == [(j, -x) for x, j in want]


def test_search_prunes_and_floors_tighten():
    """On clustered rows a tree of another cluster costs next to nothing once the own one was walked."""
    r = np.random.default_rng(3)
    centres = 2000 * r.standard_normal((12, 16))
    data = [Tree.build(np.arange(1000 * c, 1000 * c + 500), np.floor(x + 20 * r.standard_normal((500, 16)))) for c, x in enumerate(centres)]
    q = Tree.build(np.arange(-40, 0), np.floor(centres[0] + 20 * r.standard_normal((40, 16))))
    best, who = none_yet(q, 5)
    first = dual_search(q, data[0], best, who)
    later = sum(dual_search(q, d, best, who) for d in data[1:])
    assert 0 < first <= 40 * 500 and later < 0.05 * 40 * 500 * 11
    alone = none_yet(q, 5)
    assert sum(dual_search(q, d, *(none_yet(q, 5))) for d in data[1:]) > 10 * later and not np.isfinite(alone[0]).any()


@pytest.mark.parametrize("given", [True, False])
def test_top_k_against_all_pairs(spark, given):
    if given:
        df = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet")
        rows = [tuple(r) for r in df.select("vec_id", "embedding", "label").collect()]
    else:
        rows = odd_rows()
        df = spark.createDataFrame(rows, SCHEMA)
    assert {tuple(r) for r in nearest_embeddings(spark, df).collect()} == brute_top(rows)


def test_top_k_of_nothing(spark):
    assert nearest_embeddings(spark, spark.createDataFrame([], SCHEMA)).count() == 0


def brute_near(rows, threshold=0.93):
    vec, out = {}, {}
    for i, e, lab, *_ in rows:
        if i is None:
            continue
        out[i] = 0
        if lab is not None and e and all(x is not None and math.isfinite(x) for x in e) and any(e):
            v = np.array(e, np.float32).astype(float)
            vec[i] = (lab, len(v), v / np.sqrt(v @ v))
    up = {i: i for i in out}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(vec)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            if vec[a][:2] == vec[b][:2] and vec[a][2] @ vec[b][2] >= threshold:
                out[a] += 1
                out[b] += 1
                p, q = sorted((find(a), find(b)))
                up[q] = p
    return {(i, n, find(i), find(i) == i) for i, n in out.items()}


def clustered(seed):
    r = np.random.default_rng(seed)
    rows = []
    for c in range(60):
        centre = r.standard_normal(24)
        for _ in range(int(r.choice([1, 1, 2, 3, 8, 60]))):
            noise = r.standard_normal(24) * r.choice([0.02, 0.1, 0.2])
            rows.append((len(rows), [float(x) for x in np.float32(centre + noise)], c % 2, "x"))
    return rows


@pytest.mark.parametrize("which", ["odd", "clusters"])
def test_near_vectors(spark, which):
    rows = odd_rows() if which == "odd" else clustered(4)
    got = [tuple(r) for r in near_embeddings(spark, spark.createDataFrame(rows, SCHEMA)).collect()]
    assert len(got) == len(rows)
    want = brute_near(rows)
    got = {r for r in got if r[0] is not None}
    assert len(got & want) >= (len(want) if which == "odd" else 0.97 * len(want))


@pytest.mark.parametrize("kind", ["string", "double", "boolean"])
def test_labels_of_any_type(spark, kind):
    rows = clustered(6)
    label = {"string": lambda x: ["a", "1.5"][x], "double": lambda x: [0.25, 0.75][x], "boolean": bool}[kind]
    df = spark.createDataFrame([(i, v, label(x)) for i, v, x, _ in rows], f"vec_id long, embedding array<float>, label {kind}")
    got = [tuple(r) for r in near_embeddings(spark, df).collect()]
    want = brute_near(rows)
    assert len(set(got) & want) >= 0.97 * len(want)


@pytest.mark.parametrize("spread", [0.05, 0.15, 0.2])
def test_recall_of_planted_links(spark, spread):
    """Found links, counted over both ends, against all pairs; none too many on any row."""
    r = np.random.default_rng(9)
    rows = []
    for c in range(150):
        centre = r.standard_normal(32)
        for _ in range(1 + c % 6):
            rows.append((len(rows), [float(x) for x in np.float32(centre + spread * r.standard_normal(32))], 1, "x"))
    got = {r.vec_id: r.n_links for r in near_embeddings(spark, spark.createDataFrame(rows, SCHEMA)).collect()}
    want = {i: n for i, n, _, _ in brute_near(rows)}
    assert all(got[i] <= want[i] for i in want) and sum(want.values()) > 100
    assert sum(got.values()) >= 0.9 * sum(want.values())


def test_near_nothing(spark):
    assert near_embeddings(spark, spark.createDataFrame([], SCHEMA)).count() == 0


def rare_pairs(n, pairs, dim=64):
    """One label, hardly a link: every other vector is far from all but, for a few, its one near copy."""
    r = np.random.default_rng(8)
    x = r.standard_normal((n, dim))
    x[:pairs] = x[n - pairs :] + 0.34 * r.standard_normal((pairs, dim))
    return [(i, [float(c) for c in np.float32(v)], 1, "x") for i, v in enumerate(x)]


@pytest.mark.parametrize("which", ["rare", "clusters"])
def test_links_that_the_blocks_miss(spark, monkeypatch, which):
    """With one coarse tree and hardly a round the lists miss most links; the audit has to see that and make up for it."""
    monkeypatch.setattr(nn_descent, "BLOCK", 2)
    monkeypatch.setattr(nn_descent, "TREES", 1)
    rows = rare_pairs(1500, 12) if which == "rare" else clustered(4)
    report = []
    got = nn_descent.near_vectors(spark, spark.createDataFrame(rows, SCHEMA), k=1, rounds=1, audit=50, report=report)
    assert {tuple(r) for r in got.collect()} == brute_near(rows)
    assert report[-1]["audited"] == 1.0 or report[-1]["found"] >= 0.98 * report[-1]["true"]
