"""Operator 10: order-preserving packing by dynamic programming.

The documents of a run, in stored order, form one stream of ids. It is cut into windows of at most ``size`` ids; cuts may stand at document
and sentence ends and, every ``grid`` ids, inside a sentence. A cut costs nothing between documents, ``at_sentence`` ids' worth inside a document and
``inside`` ids' worth inside a sentence; a window costs the padding it needs, none where its length is a power of two. With f(j) the least cost of the stream
up to cut j, f(j) = cost(j) + the lesser of min over i of (f(i) + size - (pos(j) - pos(i))), the minimum of f(i) + pos(i) over a sliding window, which a monotone queue
gives in constant time, and min of f(i) over the cuts a power of two before j, which are looked up. So the choice is the cheapest there is. The rest of a run is closed by windows of
powers of two where that costs less than padding.

A run is a bounded piece of one input split, so the work is one pass without a shuffle, and a lost task is recomputed alike. Which documents stand in a run
follows from how the input is split, so other splits give other windows, as good ones. Padding left at a run's
end is below 64 ids.

Odd input: null and empty texts are documents of the end id alone; repeated rows are packed as often as they stand there; null doc_id is kept; other columns are
ignored; an empty table gives no pieces.
"""

from __future__ import annotations

import zlib
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession

from .common import Scratch, ship, tidy
from .tokens import SLICE, encoder, sentence_ends

RUN = 1_000_000  # ids of a run, about
_SCHEMA = "doc_id long, start long, length long, doc_tokens long, sequence_id long, offset long"


def choose_cuts(pos: np.ndarray, penalty: np.ndarray, size: int) -> list[int]:
    """Ends of the windows: of the candidate positions (ascending, the last is the stream's end, gaps at most size), the cheapest choice.

    The last window is left for the caller to close, and counts what ``closing`` asks for it.
    """
    n = len(pos)
    if n == 0:
        return []
    # Windows of powers of two need no padding: for each cut, the starts at those distances (0 is the stream's start, k + 1 is cut k).
    whole = np.r_[0, pos]
    ends, starts = [], []
    for q in range(size.bit_length()):
        at = np.searchsorted(whole, pos - (1 << q))
        hit = np.flatnonzero(whole[at] == pos - (1 << q))
        ends.append(hit)
        starts.append(at[hit])
    ends, starts = np.concatenate(ends), np.concatenate(starts)
    order = np.argsort(ends, kind="stable")
    edge = np.searchsorted(ends[order], np.arange(n + 1)).tolist()
    exact = starts[order].tolist()
    p, cost = whole.tolist(), [0.0, *penalty.tolist()]
    value, back = [0.0] * (n + 1), [-1] * (n + 1)
    queue: deque[tuple[float, int, int]] = deque([(0.0, 0, 0)])  # (f(i) + pos(i), pos(i), i)
    for j in range(1, n):
        at = p[j]
        while queue[0][1] < at - size:
            queue.popleft()
        best, _, i = queue[0]
        v = best + size - at
        for k in exact[edge[j - 1] : edge[j]]:
            if value[k] < v:
                v, i = value[k], k
        v += cost[j]
        value[j], back[j] = v, i
        key = v + at
        while queue and queue[-1][0] >= key:
            queue.pop()
        queue.append((key, at, j))
    end = p[n]
    i = min(range(int(np.searchsorted(whole, end - size)), n), key=lambda k: value[k] + closing(end - p[k], size)[0])
    out = [end]
    while i > 0:
        out.append(p[i])
        i = back[i]
    return out[::-1]


def closing(rest: int, size: int, inside: float = 16.0) -> tuple[float, list[int]]:
    """How to close a stream with so many ids left: padded, or in windows of powers of two; cost and lengths."""
    if rest & (rest - 1) == 0:
        return 0.0, [rest] if rest else []
    best = (float(size - rest), [rest])
    lengths, left = [], rest
    while left:
        most = 1 << (left.bit_length() - 1)
        lengths.append(most)
        left -= most
    return min(best, (inside * (len(lengths) - 1), lengths))


def pack_run(docs: list[tuple[object, np.ndarray]], ends: np.ndarray, size: int, at_sentence: float = 4.0, inside: float = 12.0, grid: int = 32):
    """Windows of one run: yields (doc index, start, length, window, offset)."""
    lengths = np.array([len(x) for _, x in docs], np.int64)
    if not len(lengths):
        return
    ids = np.concatenate([x for _, x in docs])
    begin = np.zeros(len(docs) + 1, np.int64)
    np.cumsum(lengths, out=begin[1:])
    price = np.full(len(ids) + 1, np.nan)
    price[grid::grid] = inside
    price[1:][ends[ids]] = at_sentence
    price[begin[1:]] = 0.0
    cuts = np.flatnonzero(~np.isnan(price))
    penalty = price[cuts]
    windows, last = [], 0
    chosen = choose_cuts(cuts, penalty, size)
    for k, c in enumerate(chosen):
        if k == len(chosen) - 1:
            for length in closing(c - last, size)[1]:
                windows.append((last, last + length))
                last += length
        else:
            windows.append((last, c))
        last = c
    d = 0
    for w, (lo, hi) in enumerate(windows):
        at = lo
        while at < hi:
            while begin[d + 1] <= at:
                d += 1
            stop = min(hi, int(begin[d + 1]))
            yield d, at - int(begin[d]), stop - at, w, at - lo
            at = stop


def packed(spark: SparkSession, docs: DataFrame, size: int = 2048, end_id: int = 1, name: str = "byte_bpe_50k.json", path: str | None = None, id_col: str = "doc_id", text_col: str = "text", digest: bool = False, at_once: int = SLICE) -> DataFrame:
    """The pieces, with their ids as little-endian unsigned 32-bit integers, or with their checksums."""
    ship(spark)
    schema = _SCHEMA + (", ids_crc32 long" if digest else ", ids binary")
    names = [x.split()[0] for x in schema.split(", ")]
    kinds = [pa.int64()] * 6 + [pa.int64() if digest else pa.binary()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, ends = encoder(name, path), sentence_ends(name, path)
        first = TaskContext.get().partitionId() << 36

        def table(rows):
            return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)

        def emit(docs):
            nonlocal first
            rows, top, weight = [], -1, 0
            for d, start, length, w, offset in pack_run(docs, ends, size):
                key, ids = docs[d]
                piece = ids[start : start + length].astype("<u4")
                rows.append((key, start, length, len(ids), first + w, offset, zlib.crc32(piece) if digest else piece.tobytes()))
                top = w
                weight += length
                if weight > 1 << 21:
                    yield table(rows)
                    rows, weight = [], 0
            if rows:
                yield table(rows)
            first += top + 1

        held, total = [], 0
        for b in batches:
            for key, ids in zip(b.column(0).to_pylist(), enc.batch(b.column(1), end_id, at_once), strict=True):
                held.append((key, ids))
                total += len(ids)
                if total >= RUN:
                    yield from emit(held)
                    held, total = [], 0
        yield from emit(held)

    return docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"`{text_col}` as text").mapInArrow(tidy(run), schema)


def pack_documents(spark: SparkSession, docs: DataFrame, at_once: int = SLICE) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset of every piece; ``at_once`` is the most bytes of text that a worker handles at a time."""
    with Scratch(spark) as s:
        pieces = packed(spark, docs, digest=True, at_once=at_once).select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")
        return s.save(pieces, keep=True, rows=5000, size=at_once)
