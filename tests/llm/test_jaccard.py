import random
import re

import pytest

from sparsefront.llm.jaccard_join import allocation, band, jaccard_components, tolerance, top

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def shingle_set(text):
    raw = (text or "").encode()
    raw = bytes(b + 32 if 65 <= b <= 90 else b for b in raw)
    w = WORD.findall(raw)
    if not w:
        return frozenset()
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)])


def brute(rows):
    sets = {i: shingle_set(t) for i, t in rows}
    ids = sorted(sets)
    up = {i: i for i in ids}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            x, y = sets[a], sets[b]
            if x and y and 80 * max(len(x), len(y)) <= 100 * min(len(x), len(y)) and 100 * len(x & y) >= 80 * len(x | y):
                p, q = sorted((find(a), find(b)))
                up[q] = p
    return {i: (len(sets[i]), find(i)) for i in ids}


def test_bands_cover():
    for n in range(1, 3000):
        k = band(n, 80, 100)
        assert (top(k - 1, 80, 100) if k else 0) < n <= top(k, 80, 100)
        assert n * 100 // 80 <= top(k + 1, 80, 100)
        m, c = allocation(k, 80, 100)
        assert c <= m and m + c > tolerance(n, 80, 100)


def corpus(seed):
    r = random.Random(seed)
    words = [f"w{i}" for i in range(60)]
    rows = []
    for _ in range(40):
        base = [r.choice(words) for _ in range(r.choice([1, 3, 5, 6, 8, 12, 20, 40, 90, 200]))]
        rows.append(base)
        for _ in range(r.randrange(6)):
            new = list(base)
            for _ in range(r.randrange(1 + len(base) // 12 + 1)):
                how, at = r.randrange(3), r.randrange(len(new)) if new else 0
                if how == 0:
                    new.insert(at, r.choice(words))
                elif how == 1 and len(new) > 1:
                    new.pop(at)
                elif new:
                    new[at] = r.choice(words)
            rows.append(new)
            base = new if r.random() < 0.4 else base
    out = [(i * 3, " ".join(x)) for i, x in enumerate(rows)]
    r.shuffle(out)
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_against_all_pairs(spark, seed):
    rows = corpus(seed)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_components(spark, spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute(rows)


def test_odd_rows(spark):
    rows = [(1, None), (2, ""), (3, " \n"), (4, "A b"), (5, "a B"), (5, "a B"), (None, "a b"), (7, "x " * 30000), (8, "x " * 29999)]
    df = spark.createDataFrame([(*r, "z") for r in rows], "doc_id long, text string, keys string")
    got = sorted(map(tuple, jaccard_components(spark, df).collect()), key=str)
    assert got == sorted([(1, 0, 1), (2, 0, 2), (3, 0, 3), (4, 1, 4), (5, 1, 4), (5, 1, 4), (None, 1, None), (7, 1, 7), (8, 1, 7)], key=str)
    assert jaccard_components(spark, df.limit(0)).count() == 0


def test_given_documents(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_components(spark, df).collect()}
    assert got == brute(rows)


def test_drifting_copies_leave_no_pairs_of_unlike_sets():
    import numpy as np
    import pyarrow as pa

    from sparsefront.llm.jaccard_join import EXACT, PROBE, SMALL, _near, folded, sketch

    r = np.random.default_rng(5)
    sets, rows = [], []
    for size in (100, 600, 700, 1500):  # 70 % of each set is its group's, so two of a group have similarity 0.54; the last two have 0.9
        base = r.integers(0, 2**63, size, dtype=np.uint64)
        group = [np.r_[base[: 7 * size // 10], r.integers(0, 2**63, size - 7 * size // 10, dtype=np.uint64)] for _ in range(12)]
        group.append(np.r_[group[-1][: size - size // 20], r.integers(0, 2**63, size // 20, dtype=np.uint64)])
        for x in group:
            w = next((w for w in SMALL if 16 * w >= 3 * size), SMALL[-1])
            small = folded(np.frombuffer(sketch(x), np.uint8), w).tobytes()
            rows += [(key, len(sets), len(sets), size, PROBE | EXACT, small) for key in (size, -size)]
            sets.append(x)
    t = pa.table(dict(zip(("key", "id", "comp", "n", "flag", "small"), map(list, zip(*rows, strict=True)), strict=True)))
    t = t.set_column(4, "flag", t["flag"].cast(pa.int32())).set_column(5, "small", t["small"].cast(pa.binary()))
    got = _near(80, 100)(t)
    assert list(zip(got["a"].to_pylist(), got["b"].to_pylist(), strict=True)) == [(11, 12), (24, 25), (37, 38), (50, 51)]
