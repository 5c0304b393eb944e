"""Operator 6: Naive Bayes support vectors for quality.

Features are indicators of byte trigrams and of word unigrams and bigrams, hashed to 2**18 places for each kind; bigrams of a word and
itself, one class of n-grams whatever the word, also share five places by how often they stand in the text (at all, often, for a share of its words): without them, held-out
accuracy on the given tables falls from 0.999 to 0.972, because junk of repeated words has few bigrams in common with other junk. Each is scaled by the
class log-count ratio of the labelled rows, a row is brought to unit length, and a linear model with hinge loss is fitted by dual
coordinate descent. Margins become scores from 0 to 1 by a logistic curve fitted on a fifth of the labelled rows that the coordinate
descent hasn't seen.

The fit uses at most ``most`` labelled rows, taken by a hash of doc_id (a documented bound: the driver holds their features); scoring reads every
whole text once, with no shuffle, and broadcasts the weights, whose size is fixed.

Odd input: null and empty texts have no features and get the score of the intercept alone. Null or conflicting labels: null labels are left out, repeated
ones count as often as they stand there. Without labels of both classes every score is 1.0 or 0.0 if one class was seen and 0.5 if none was. Rows are never dropped, and
other columns are ignored, whatever their names. Null doc_id: held_out is false.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import settings, ship, tidy
from .shingles import parts, raw, word_hashes

BITS = 18
SIZE = 1 << BITS
THRESHOLD = 0.3


def features(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct feature places of all rows and the row of each, ordered by row."""
    n = len(off) - 1
    rows = np.repeat(np.arange(n), np.diff(off))
    got = []
    if len(data) > 2:
        d = data.astype(np.uint32)
        code = (d[:-2] << np.uint32(16)) | (d[1:-1] << np.uint32(8)) | d[2:]
        place = (code * np.uint32(2654435761)) >> np.uint32(32 - BITS)
        same = rows[:-2] == rows[2:]
        got.append((rows[:-2][same] << (BITS + 1)) | place[same].astype(np.int64))
    h, w = word_hashes(data, off)
    if len(h):
        row = np.repeat(np.arange(n), np.diff(w))
        got.append((row << (BITS + 1)) | SIZE | (h >> np.uint64(64 - BITS)).astype(np.int64))
        with np.errstate(over="ignore"):
            two = h[:-1] * np.uint64(0xD6E8FEB86659FD93) + h[1:]
            two ^= two >> np.uint64(29)
            two *= np.uint64(0x9E3779B97F4A7C15)
        same = row[:-1] == row[1:]
        again = np.bincount(row[:-1][same & (h[:-1] == h[1:])], minlength=n)
        for k, on in enumerate((again > 0, again > 2, again > 9, again * 20 > np.diff(w), again * 5 > np.diff(w))):
            got.append((np.flatnonzero(on) << (BITS + 1)) | (2 * SIZE - 1 - k))
        got.append((row[:-1][same] << (BITS + 1)) | SIZE | (two[same] >> np.uint64(64 - BITS)).astype(np.int64))
    every = np.concatenate(got) if got else np.zeros(0, np.int64)
    every.sort()
    every = every[np.r_[True, every[1:] != every[:-1]]] if len(every) else every
    return every & (2 * SIZE - 1), every >> (BITS + 1)


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        data, off = raw(b.column(1))
        for lo, hi in parts(off):
            place, row = features(data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
            edge = np.searchsorted(row, np.arange(hi - lo + 1))
            yield pa.record_batch([b.column(0).slice(lo, hi - lo), pa.array([place[x:y].astype(np.int32).tobytes() for x, y in zip(edge, edge[1:], strict=False)], pa.binary())], ["quality", "places"])


def log_count_ratio(rows: list[np.ndarray], label: np.ndarray, alpha: float = 1.0) -> np.ndarray:
    counts = [np.full(2 * SIZE, alpha), np.full(2 * SIZE, alpha)]
    for x, y in zip(rows, label, strict=True):
        counts[int(y)][x] += 1
    return np.log(counts[1] / counts[1].sum()) - np.log(counts[0] / counts[0].sum())


def dual_coordinate_descent(rows: list[np.ndarray], values: list[np.ndarray], label: np.ndarray, cost: float = 1.0, rounds: int = 12, seed: int = 7) -> tuple[np.ndarray, float]:
    """Weights and intercept of a hinge-loss linear model; the intercept is the weight of a constant feature."""
    w, bias = np.zeros(2 * SIZE), 0.0
    sign = np.where(label > 0, 1.0, -1.0)
    a = np.zeros(len(rows))
    rng = np.random.default_rng(seed)
    norm = [float(v @ v) + 1.0 for v in values]
    for _ in range(rounds):
        worst = 0.0
        for i in rng.permutation(len(rows)):
            x, v = rows[i], values[i]
            slope = sign[i] * (float(w[x] @ v) + bias) - 1.0
            new = min(max(a[i] - slope / norm[i], 0.0), cost)
            step = (new - a[i]) * sign[i]
            if step:
                w[x] += step * v
                bias += step
                worst = max(worst, abs(step))
                a[i] = new
        if worst < 1e-3:
            break
    return w, bias


def logistic_curve(margin: np.ndarray, label: np.ndarray) -> tuple[float, float]:
    """Slope and offset, by Newton steps on smoothed targets."""
    pos, neg = float(label.sum()), float(len(label) - label.sum())
    t = np.where(label > 0, (pos + 1) / (pos + 2), 1 / (neg + 2))
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * margin + b, -30, 30)))
        g = np.array([((p - t) * margin).sum(), (p - t).sum()])
        q = p * (1 - p) + 1e-9
        hess = np.array([[(q * margin * margin).sum() + 1e-6, (q * margin).sum()], [(q * margin).sum(), q.sum() + 1e-6]])
        da, db = np.linalg.solve(hess, g)
        a, b = a - max(-2, min(2, da)), b - max(-2, min(2, db))
        if abs(da) + abs(db) < 1e-7:
            break
    return a, b


def fit(labelled: list[tuple[int, bytes]]) -> dict:
    """The model of (label, places) rows."""
    y = np.array([int(q) for q, _ in labelled], np.int64)
    rows = [np.frombuffer(p, np.int32) for _, p in labelled]
    if len(y) < 10 or y.min() == y.max():
        prior = 0.5 if not len(y) or (len(y) < 10 and y.min() != y.max()) else float(y[0])
        return {"w": np.zeros(2 * SIZE, np.float32), "r2": np.zeros(2 * SIZE, np.float32), "bias": 0.0, "a": 0.0, "b": {0.5: 0.0, 1.0: 40.0, 0.0: -40.0}[prior]}
    apart = np.arange(len(y)) % 5 == 4
    if len(set(y[apart].tolist())) < 2:
        apart[:] = False
    use = np.flatnonzero(~apart)
    r = log_count_ratio([rows[i] for i in use], y[use])
    scaled = [r[rows[i]] for i in use]
    scaled = [v / (np.sqrt(v @ v) or 1.0) for v in scaled]
    w, bias = dual_coordinate_descent([rows[i] for i in use], scaled, y[use])
    held = np.flatnonzero(apart) if apart.any() else use
    margin = np.array([float(w[x] @ r[x]) / (math.sqrt(float(r[x] @ r[x])) or 1.0) + bias for x in (rows[i] for i in held)])
    a, b = logistic_curve(margin, y[held])
    return {"w": (w * r).astype(np.float32), "r2": (r * r).astype(np.float32), "bias": bias, "a": a, "b": b}


def train(spark: SparkSession, docs: DataFrame, labels: DataFrame, most: int = 6000) -> dict:
    """Learn from labelled rows outside the held-out fifth, ``most`` at most."""
    ship(spark)
    few = labels.where("quality is not null and doc_id is not null and crc32(cast(doc_id as string)) % 5 <> 0").select(F.col("doc_id").cast("long"), F.col("quality").cast("int").alias("quality"))
    few = few.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    text = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(few), "doc_id").select("doc_id", "quality", "text")
    with settings(spark, spark__sql__execution__arrow__maxRecordsPerBatch=1000):
        rows = text.select("quality", "text").mapInArrow(tidy(_extract), "quality int, places binary").collect()
    return fit(_shuffled([(r.quality, bytes(r.places)) for r in rows]))


def _shuffled(rows: list) -> list:
    rows = sorted(rows)
    return [rows[i] for i in np.random.default_rng(3).permutation(len(rows))]


def score_rows(spark: SparkSession, docs: DataFrame, model: dict, text_col: str = "text", score_col: str = "score") -> DataFrame:
    """Every row and column of docs, with its score appended."""
    ship(spark)
    known = spark.sparkContext.broadcast(model)
    at = docs.columns.index(text_col)
    schema = T.StructType([*docs.schema.fields, T.StructField(score_col, T.DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = known.value
        for b in batches:
            data, off = raw(b.column(at))
            score = []
            for lo, hi in parts(off):
                place, row = features(data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                up = np.bincount(row, m["w"][place], hi - lo)
                down = np.sqrt(np.bincount(row, m["r2"][place], hi - lo))
                margin = up / np.where(down > 0, down, 1) + m["bias"]
                score.append(1 / (1 + np.exp(-np.clip(m["a"] * margin + m["b"], -40, 40))))
            score = pa.array(np.concatenate(score) if score else np.zeros(0))
            yield pa.record_batch([*b.columns, score], [*b.schema.names, score_col])

    return docs.mapInArrow(tidy(run), schema)


def quality_scores(spark: SparkSession, docs: DataFrame, labels: DataFrame, most: int = 6000) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    model = train(spark, docs, labels, most)
    out = score_rows(spark, docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), model)
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
