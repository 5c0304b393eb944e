"""Operator 4: exact n-gram Jaccard join by universe partition and pigeonhole.

Two sets with Jaccard similarity of at least t differ in at most H elements, where H follows from their sizes. Hashing cuts the
universe of shingles into m segments. If every segment i is given a tolerance v_i (-1: not looked at, 0: equal, 1: equal but for one
element) and the sum of (v_i + 1) exceeds H, then a similar pair agrees within tolerance in some segment. So each set is indexed by the
contents of its segments, and by their one-deletion neighbourhoods where v_i = 1.

* Size bands: sizes grow by 1/t from band to band, so a similar pair lies in one band or in two adjacent ones. Window k joins band k
  (whose sets probe: they are the smaller side) with bands k and k+1 (which are indexed).
* Cost-based allocation, by window: (m, c), the number of segments and of those with tolerance 1, minimises index entries subject to covering
  H plus the number of near-empty segments to be expected. By set: the spare tolerance is spent on not probing its emptiest segments, whose lists are longest.
* Candidates are verified exactly on whole shingle sets.

Skew. Equal sets are one set from the start. A first pass over a few segments links every set to one earlier set that shares one, verifies,
and labels components. The full pass then only looks for index entries shared by different components: entries are deduplicated by (entry,
component) before the shuffle, so a group of near copies costs one entry for a batch of rows, however large it is. Pairs within a component need no
proof, being reachable already. Rounds of trial pairs, linear in the entries, let components grow together; then all pairs of sets in different components that share an entry are compared by
size and sketch where their list lies, and what is left is verified. Sets that can be similar to none but an equal one have no entries. What still grows with the square of its length is
the comparison within the list of an entry that many components share; it puts out survivors only, each pair about once.

Results for odd input: null or empty text and text without words give an empty set, linked with nothing (component_id = doc_id). Null doc_id: the row
is returned with its set size and a null component_id, and links nothing. Repeated rows: each is returned, with the same component; doc_id is a
key otherwise. Other columns are ignored, whatever their names. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, components, likely_in, mix, partitions, tidy
from .shingles import binary_column, parts, raw, shingle_sets

PROBE, EXACT = 1, 2
FIRST = 6  # segments of each window in the first pass
ROUNDS, FEW = 8, 0.001  # rounds of trial pairs, which end before where fewer links than this share of the sets were found
SMALL = (32, 64, 128, 256)  # bytes of the sketches that go with entries: twelve bits for eight elements, up to the largest
LIST_ROWS = 40_000  # entries of a bucket of lists, in the mean


@lru_cache(100_000)
def band(n: int, num: int, den: int) -> int:
    k, low = 0, 1
    while n > (up := low * den // num):
        k, low = k + 1, up + 1
    return k


@lru_cache(100_000)
def top(k: int, num: int, den: int) -> int:
    """The largest size of band k."""
    low = 1
    for _ in range(k):
        low = low * den // num + 1
    return low * den // num


def tolerance(n: int, num: int, den: int) -> int:
    """The most elements by which a set of n elements differs from a similar one that isn't smaller."""
    return (n + n * den // num) * (den - num) // (den + num)


@lru_cache(100_000)
def lone(n: int, k: int, shift: int, num: int, den: int) -> bool:
    """Has window k no pair of different sets in which one of n elements is the smaller side (shift 0) or the larger one in the band above?"""
    return k >= 0 and (n * num > top(k, num, den) * den if shift else tolerance(n, num, den) == 0)


@lru_cache(100_000)
def allocation(k: int, num: int, den: int) -> tuple[int, int]:
    """(m, c) of window k: segments, and how many of them have one-deletion neighbourhoods."""
    n = top(k, num, den)
    need = tolerance(n, num, den) + 1
    best = (math.inf, need, 0)
    for m in range(1, 2 * need + 8):
        empty = m * math.exp(-n / m) if m > 1 else 0.0
        spare = math.ceil(empty + 2 * math.sqrt(empty)) if empty > 0.05 else 0
        c = max(0, need + spare - m)
        if c <= m:
            best = min(best, (m + c * (1 + n / m), m, c))
    return best[1], best[2]


def entries(values: np.ndarray, off: np.ndarray, num: int, den: int, first: int | None = None):
    """Index entries of the sets: (row, key, flags). With ``first``: only exact entries of so many non-empty segments of each window."""
    n = np.diff(off)
    bands = np.array([band(int(x), num, den) if x else -9 for x in n], np.int64)
    rows, keys, flags = [], [], []
    mixed = mix(values + np.uint64(0x632BE59BD9B4E019))
    with np.errstate(over="ignore"):
        for shift in (0, 1):
            win = np.where(bands - shift >= 0, bands - shift, -1)
            # a set that no other size or content can be similar to needs no entries: equal sets are one already
            win[np.array([lone(int(x), int(w), shift, num, den) for x, w in zip(n, win, strict=True)], bool)] = -1
            table = {w: allocation(w, num, den) for w in set(win.tolist()) if w >= 0}
            m = np.array([table[w][0] if w >= 0 else 0 for w in win.tolist()], np.int64)
            c = np.array([table[w][1] if w >= 0 else 0 for w in win.tolist()], np.int64)
            base = np.zeros(len(n) + 1, np.int64)
            np.cumsum(m, out=base[1:])
            row = np.repeat(np.arange(len(n)), n)
            on = win[row] >= 0
            row, v, h = row[on], values[on], mixed[on]
            seg = (((v >> np.uint64(32)) * m[row].astype(np.uint64)) >> np.uint64(32)).astype(np.int64)
            at = base[row] + seg
            total = np.zeros(base[-1], np.uint64)
            np.add.at(total, at, h)
            size = np.bincount(at, minlength=base[-1])
            owner = np.repeat(np.arange(len(n)), m)
            inner = np.arange(base[-1]) - base[owner]
            tag = mix((win[owner] * 1_000_003 + inner).astype(np.uint64))
            key = mix(total ^ tag)
            if first is not None:
                take = (inner < first) & (size > 0)
                rows.append(owner[take])
                keys.append(key[take])
                continue
            flag = np.full(len(key), EXACT, np.uint8)
            if shift == 0:  # the smaller side probes
                need = np.array([tolerance(int(x), num, den) + 1 for x in n.tolist()], np.int64)
                spare = np.maximum(0, m + c - need)
                rank_by = np.where(inner < c[owner], 1 << 20, np.minimum(size, (1 << 20) - 1)) + owner * (1 << 21)
                order = np.argsort(rank_by, kind="stable")
                rank = np.empty(len(order), np.int64)
                rank[order] = np.arange(len(order)) - base[owner[order]]
                flag[(rank >= spare[owner]) | (inner < c[owner])] |= PROBE
            rows.append(owner)
            keys.append(key)
            flags.append(flag)
            less = seg < c[row]
            rows.append(row[less])
            keys.append(mix((total[at[less]] - h[less]) ^ tag[at[less]]))
            flags.append(np.full(int(less.sum()), PROBE if shift == 0 else 0, np.uint8))
    return np.concatenate(rows), np.concatenate(keys), (np.concatenate(flags) if flags else None)


def _describe(num: int, den: int, k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, off = raw(b.column(1))
            for lo, hi in parts(off):
                v, o = shingle_sets(data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo], k)
                h = mix(v + np.uint64(0xA0761D6478BD642F))
                with np.errstate(over="ignore"):
                    sums = np.zeros((2, len(v) + 1), np.uint64)
                    np.cumsum(v, out=sums[0, 1:])
                    np.cumsum(h, out=sums[1, 1:])
                    f = sums[:, o[1:]] - sums[:, o[:-1]]
                row, key, _ = entries(v, o, num, den, FIRST)
                key = key[np.argsort(row, kind="stable")].view(np.int64)
                ends = np.searchsorted(np.sort(row), np.arange(hi - lo + 1)).astype(np.int32)
                yield pa.record_batch([b.column(0).slice(lo, hi - lo), pa.array(np.diff(o)), pa.array(f[0].view(np.int64)), pa.array(f[1].view(np.int64)), pa.ListArray.from_arrays(pa.array(ends), pa.array(key))], ["doc_id", "n", "f1", "f2", "keys"])

    return run


def sketch(values: np.ndarray) -> bytes:
    """Parities of the set's elements by place in a power of two of bits, four for each element or more. Each element in which two sets
    differ flips one bit, so the number of bits in which two sketches differ is at most that of elements."""
    m = max(256, 1 << max(0, (4 * len(values) - 1).bit_length()))
    place = mix(values ^ np.uint64(0x8EBC6AF09C88C6E3)) & np.uint64(m - 1)
    return np.packbits(np.bincount(place.astype(np.int64), minlength=m).astype(np.uint8) & 1).tobytes()


def folded(bits: np.ndarray, size: int) -> np.ndarray:
    """A sketch brought to fewer bytes."""
    while len(bits) > size:
        bits = bits[: len(bits) // 2] ^ bits[len(bits) // 2 :]
    return bits


def _sets(k: int):
    """(id, ..., text) to (id, ..., n, toks, bits, small: the sketch folded for the lists)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, off = raw(b.column(b.num_columns - 1))
            for lo, hi in parts(off):
                v, o = shingle_sets(data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo], k)
                own = [b.column(i).slice(lo, hi - lo) for i in range(b.num_columns - 1)]
                bits = [sketch(v[x:y]) for x, y in zip(o, o[1:], strict=False)]
                small = [folded(np.frombuffer(x, np.uint8), next((w for w in SMALL if 16 * w >= 3 * n), SMALL[-1])).tobytes() for x, n in zip(bits, np.diff(o).tolist(), strict=True)]
                yield pa.record_batch([*own, pa.array(np.diff(o)), binary_column(v, o), pa.array(bits, pa.binary()), pa.array(small, pa.binary())], [*b.schema.names[:-1], "n", "toks", "bits", "small"])

    return run


def _bundles(num: int, den: int, k: int, buckets: int):
    """(comp, text) to (bucket, keys, comps, flags): entries of a batch, each (entry, component) once, by ranges of the key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            comp = b.column(0).to_numpy(zero_copy_only=False)
            data, off = raw(b.column(1))
            got = []
            for lo, hi in parts(off):
                v, o = shingle_sets(data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo], k)
                row, key, flag = entries(v, o, num, den)
                got.append((comp[lo:hi][row], key, flag))
            if not got:
                continue
            comp, key, flag = (np.concatenate(x) for x in zip(*got, strict=True))
            order = np.lexsort((flag, comp, key))
            comp, key, flag = comp[order], key[order], flag[order]
            new = np.ones(len(key), bool)
            new[1:] = (key[1:] != key[:-1]) | (comp[1:] != comp[:-1]) | (flag[1:] != flag[:-1])
            comp, key, flag = comp[new], key[new], flag[new]
            bucket = ((key >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)
            edge = np.searchsorted(bucket, np.arange(buckets + 1))
            full = np.flatnonzero(np.diff(edge))
            ids, key6 = [], []
            for x in full.tolist():
                lo, hi = edge[x], edge[x + 1]
                u, i = np.unique(comp[lo:hi], return_inverse=True)
                key6.append(np.ascontiguousarray(key[lo:hi].view(np.uint8).reshape(-1, 8)[:, :6]).tobytes())
                ids.append((u.astype(np.int64).tobytes(), (i.astype(np.uint32) | (flag[lo:hi].astype(np.uint32) << np.uint32(30))).tobytes()))
            yield pa.record_batch([pa.array(full.astype(np.int32)), pa.array(key6, pa.binary()), pa.array([x for x, _ in ids], pa.binary()), pa.array([x for _, x in ids], pa.binary())], ["bucket", "keys", "comps", "refs"])

    return run


def _shared(table: pa.Table) -> pa.Table:
    """Entries of one bucket that a probing set and another component hold: (key, comp)."""
    keys, comps, flags = [], [], []
    for k6, u, r in zip(table["keys"].to_pylist(), table["comps"].to_pylist(), table["refs"].to_pylist(), strict=True):
        k8 = np.zeros((len(k6) // 6, 8), np.uint8)
        k8[:, :6] = np.frombuffer(k6, np.uint8).reshape(-1, 6)
        keys.append(k8.view(np.uint64).ravel())
        ref = np.frombuffer(r, np.uint32)
        comps.append(np.frombuffer(u, np.int64)[ref & np.uint32(0x3FFFFFFF)])
        flags.append((ref >> np.uint32(30)).astype(np.uint8))
    key, comp, flag = np.concatenate(keys), np.concatenate(comps), np.concatenate(flags)
    order = np.lexsort((comp, key))
    key, comp, flag = key[order], comp[order], flag[order]
    start = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    change = np.r_[True, (key[1:] != key[:-1]) | (comp[1:] != comp[:-1])]
    several = np.add.reduceat(change.astype(np.int64), start) > 1
    probed = np.bitwise_or.reduceat(flag, start)
    live = several & (probed & PROBE > 0) & (probed & EXACT > 0)
    take = np.repeat(live, np.diff(np.r_[start, len(key)])) & change
    top16 = np.uint64(0xFFFFFFFFFFFF)
    return pa.table({"key": (key[take] & top16).view(np.int64), "comp": comp[take]})


def _rows(num: int, den: int):
    """(id, comp, n, toks) to one row for each entry: (key, id, comp, n, flag)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, off = raw(b.column(3))
            for lo, hi in parts(off, 1 << 21):
                v = data[off[lo] : off[hi]].view(np.uint64)
                row, key, flag = entries(v, (off[lo : hi + 1] - off[lo]) // 8, num, den)
                at = pa.array(row)
                own = [b.column(i).slice(lo, hi - lo).take(at) for i in range(3)]
                yield pa.record_batch([pa.array((key & np.uint64(0xFFFFFFFFFFFF)).view(np.int64)), *own, pa.array(flag.astype(np.int32))], ["key", "id", "comp", "n", "flag"])

    return run


def _similar(num: int, den: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for x, y in zip(b.column(2), b.column(3), strict=True):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                if len(x) > len(y):
                    x, y = y, x
                if len(x) * den < len(y) * num:
                    keep.append(False)
                    continue
                at = np.searchsorted(y, x)
                at[at == len(y)] = 0
                both = int((y[at] == x).sum()) if len(y) else 0
                keep.append(den * both >= num * (len(x) + len(y) - both))
            keep = pa.array(keep, pa.bool_())
            yield pa.record_batch([b.column(0).filter(keep), b.column(1).filter(keep)], ["a", "b"])

    return run


def _plausible(num: int, den: int):
    """Drops pairs whose sketches differ in more bits than similar sets differ in elements."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for n, m, x, y in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), b.column(4), b.column(5), strict=True):
                if min(n, m) * den < max(n, m) * num:
                    keep.append(False)
                    continue
                x, y = np.frombuffer(x.as_buffer(), np.uint8), np.frombuffer(y.as_buffer(), np.uint8)
                size = min(len(x), len(y))
                keep.append(int(np.bitwise_count(folded(x, size) ^ folded(y, size)).sum()) * (den + num) <= (n + m) * (den - num))
            keep = pa.array(keep, pa.bool_())
            yield pa.record_batch([b.column(0).filter(keep), b.column(1).filter(keep)], ["a", "b"])

    return run


def verified(s: Scratch, pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (a, b) whose sets reach the threshold: by their sketches first, which only rule out, then by the sets."""
    left = sets.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("bits").alias("xa"))
    right = sets.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.col("bits").alias("xb"))
    pairs = s.save(pairs.join(left, "a").join(right, "b").select("a", "b", "na", "nb", "xa", "xb").mapInArrow(tidy(_plausible(num, den)), "a long, b long"))
    left = likely_in(sets.select(F.col("id").alias("a"), F.col("toks").alias("ta")), "a", pairs.select("a").distinct())
    right = likely_in(sets.select(F.col("id").alias("b"), F.col("toks").alias("tb")), "b", pairs.select("b").distinct())
    both = pairs.join(left, "a").join(right, "b").select("a", "b", "ta", "tb")
    return s.save(both.mapInArrow(tidy(_similar(num, den)), "a long, b long"), rows=200)


def jaccard_components(spark: SparkSession, docs: DataFrame, num: int = 80, den: int = 100, k: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id (least doc_id reachable by links of Jaccard >= num/den)."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    known = docs.where("doc_id is not null")
    with Scratch(spark) as s:
        seen = s.save(docs.mapInArrow(tidy(_describe(num, den, k)), "doc_id long, n long, f1 long, f2 long, keys array<long>"), rows=1000)
        if seen.select("doc_id").distinct().count() < seen.count():  # repeated rows: one of each for the links
            known = known.dropDuplicates(["doc_id"])
        real = seen.where("n > 0 and doc_id is not null")
        class_of = s.save(real.groupBy("f1", "f2", "n").agg(F.min("doc_id").alias("rep")))
        member = s.save(real.join(class_of, ["f1", "f2", "n"]).select("doc_id", "rep", "n", F.when(F.col("doc_id") == F.col("rep"), F.col("keys")).alias("keys")))
        unique = member.where("doc_id = rep").select(F.col("rep").alias("id"), "n", "keys").dropDuplicates(["id"])

        # First pass: one earlier partner for each set, by the first segments.
        early = s.save(unique.select("id", F.explode("keys").alias("key")))
        hub = s.save(early.groupBy("key").agg(F.min("id").alias("hub"), F.count("*").alias("c")).where("c > 1").select("key", "hub"))
        votes = early.join(hub, "key").where("hub < id").groupBy("id", "hub").count()
        pairs = s.save(votes.groupBy("id").agg(F.max_by("hub", F.struct("count", -F.col("hub"))).alias("b")).select(F.col("id").alias("a"), "b"))
        s.drop(early, hub)
        ids = s.save(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct())
        sets = s.save(likely_in(known, "doc_id", ids).join(ids.hint("shuffle_hash"), "doc_id").select(F.col("doc_id").alias("id"), "text").mapInArrow(tidy(_sets(k)), "id long, n long, toks binary, bits binary, small binary"))
        s.sweep()
        links = verified(s, pairs, sets, num, den)
        s.drop(sets)
        s.sweep()
        first = components(s, links)
        label = s.save(unique.select("id", "n").join(first, "id", "left").select("id", "n", F.coalesce("component", "id").alias("comp")))

        # Full pass: entries shared by different components.
        size = label.agg(F.sum("n")).first()[0] or 0
        buckets = max(partitions(spark), math.ceil(size * 7 / (16 << 20)))
        text = known.join(label.select(F.col("id").alias("doc_id"), "comp").hint("shuffle_hash"), "doc_id").select("comp", "text")
        bundle = text.mapInArrow(tidy(_bundles(num, den, k, buckets)), "bucket int, keys binary, comps binary, refs binary")
        shared = s.save(bundle.repartition(buckets, "bucket").groupBy("bucket").applyInArrow(_shared, "key long, comp long"), rows=1000)
        s.sweep()
        if not shared.isEmpty():
            keys = s.save(shared.select("key").distinct())
            comps = s.save(shared.select("comp").distinct())
            due = s.save(label.join(comps, "comp").select(F.col("id").alias("doc_id"), "comp"))
            text = likely_in(known, "doc_id", due.select("doc_id")).join(due.hint("shuffle_hash"), "doc_id").select(F.col("doc_id").alias("id"), "comp", "text")
            sets = s.save(text.mapInArrow(tidy(_sets(k)), "id long, comp long, n long, toks binary, bits binary, small binary"))
            s.sweep()
            rows = sets.select("id", "comp", "n", "toks").mapInArrow(tidy(_rows(num, den)), "key long, id long, comp long, n long, flag int")
            rows = s.save(likely_in(rows, "key", keys).join(keys, "key"))
            s.sweep()
            links = links.unionByName(_across(s, rows, sets, num, den))
            final = components(s, links)
        else:
            final = first
        out = member.select("doc_id", "rep", "n").join(s.save(final.withColumnRenamed("id", "rep")), "rep", "left")
        out = out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "rep").alias("component_id"))
        bare = seen.where("n = 0 or doc_id is null").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
        return s.save(out.unionByName(bare), keep=True)


def _near(num: int, den: int):
    """The entries of a bucket to pairs (a, b) of sets of different components in one list, whose sizes and sketches allow them to be similar."""

    def run(t: pa.Table) -> pa.Table:
        order = np.argsort(t["key"].to_numpy(), kind="stable")
        key, id_, comp, n, flag = (t[c].to_numpy()[order] for c in ("key", "id", "comp", "n", "flag"))
        data, off = raw(t["small"].combine_chunks().take(pa.array(order)))
        width, level = np.diff(off), {}
        for w in SMALL[::-1]:  # sketches of at least w bytes, brought to w: their row in a matrix
            rows = np.flatnonzero(width >= w)
            place = np.full(len(key), -1)
            place[rows] = np.arange(len(rows))
            m = np.zeros((len(rows), w), np.uint8)
            own = np.flatnonzero(width == w)
            m[place[own]] = data[off[own][:, None] + np.arange(w)]
            if 2 * w in level:
                up, at = level[2 * w]
                wide = np.flatnonzero(width > w)
                m[place[wide]] = up[at[wide]].view(np.uint8)[:, :w] ^ up[at[wide]].view(np.uint8)[:, w:]
            level[w] = m.view(np.uint64), place
        found = [], []
        i, step = np.arange(len(key)), 1
        while len(i := i[i + step < len(key)]) and len(i := i[key[i] == key[i + step]]):  # lists lie together, so a longer step meets fewer of them
            j = i + step
            ok = (comp[i] != comp[j]) & (np.maximum(n[i], n[j]) * num <= np.minimum(n[i], n[j]) * den) & ((flag[i] | flag[j]) & EXACT > 0)
            ok &= ((n[i] <= n[j]) & (flag[i] & PROBE > 0)) | ((n[j] <= n[i]) & (flag[j] & PROBE > 0))  # the smaller side probes
            x, y = i[ok], j[ok]
            for lo in range(0, len(x), 1 << 15):
                a, b = x[lo : lo + (1 << 15)], y[lo : lo + (1 << 15)]
                least = np.minimum(width[a], width[b])
                for w in np.unique(least).tolist():
                    m, place = level[w]
                    p, q = a[least == w], b[least == w]
                    apart = np.bitwise_count(m[place[p]] ^ m[place[q]]).sum(axis=1, dtype=np.int64)
                    near = apart * (den + num) <= (n[p] + n[q]) * (den - num)
                    found[0].append(np.minimum(id_[p], id_[q])[near])
                    found[1].append(np.maximum(id_[p], id_[q])[near])
            step += 1
        a, b = (np.concatenate(c) if c else np.zeros(0, np.int64) for c in found)
        both = np.unique(np.stack([a, b]), axis=1)
        return pa.table({"a": pa.array(both[0], pa.int64()), "b": pa.array(both[1], pa.int64())})

    return run


def _across(s: Scratch, rows: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """Links between different components. Rounds first try one pair for each (entry, component), drawn anew each time, so that components grow together at a
    cost in proportion to the entries; they end when few links are found. Then the pairs of sets that share an entry and still lie in different components are tried: lists of entries
    are dealt out whole, and their pairs compared by size and by sketches that grow with the sets, up to 2,048 bits; only pairs that may be similar leave the task."""
    done = s.save(s.spark.createDataFrame([], "a long, b long"))
    found, label = done, s.save(rows.select("id", "comp").distinct())
    now = rows
    for turn in range(ROUNDS):
        least = now.groupBy("key", "comp").agg(F.min_by("id", F.xxhash64("id", F.lit(turn))).alias("one"))
        hub = now.groupBy("key").agg(F.min_by("comp", F.xxhash64("comp", F.lit(turn))).alias("hub_comp"))
        head = least.join(hub, "key").where("comp = hub_comp").select("key", F.col("one").alias("b"), "hub_comp")
        star = least.join(head, "key").where("comp <> hub_comp").select(F.least("one", "b").alias("a"), F.greatest("one", "b").alias("b")).distinct()
        star = s.save(star.join(done, ["a", "b"], "left_anti"))
        new = verified(s, star, sets, num, den)
        s.sweep()
        links = new.count()
        if links:
            done, found = s.save(done.unionByName(star)), found.unionByName(new)
            la, lb = label.select(F.col("id").alias("a"), F.col("comp").alias("ca")), label.select(F.col("id").alias("b"), F.col("comp").alias("cb"))
            grown = components(s, new.join(la, "a").join(lb, "b").select(F.col("ca").alias("a"), F.col("cb").alias("b")))
            grown = grown.withColumnRenamed("id", "comp")
            label = s.save(label.join(grown, "comp", "left").select("id", F.coalesce("component", "comp").alias("comp")))
            now = now.join(grown, "comp", "left").select("key", "id", "n", "flag", F.coalesce("component", "comp").alias("comp"))
            mixed = now.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.max(F.col("flag").bitwiseAND(PROBE)).alias("p"))
            mixed = s.save(mixed.where("lo < hi and p > 0").select("key"))
            now = s.save(now.join(mixed, "key"))
            s.sweep()
        if links < FEW * label.count():
            break
    buckets = max(partitions(s.spark), math.ceil(now.count() / LIST_ROWS))
    now = now.join(sets.select("id", "small"), "id").withColumn("bucket", F.pmod(F.xxhash64("key"), F.lit(buckets)).cast("int"))
    pairs = now.select("bucket", "key", "id", "comp", "n", "flag", "small").repartition(buckets, "bucket").groupBy("bucket").applyInArrow(_near(num, den), "a long, b long").distinct()
    pairs = s.save(pairs.join(done, ["a", "b"], "left_anti"))
    s.sweep()
    return s.save(found.unionByName(verified(s, pairs, sets, num, den)))
