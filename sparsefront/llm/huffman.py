"""Operator 8: token ids in a binary format, by canonical Huffman codes of limited length.

Ids of whole texts are counted over the whole corpus; the counts give code lengths of at most ``LIMIT`` bits
(package-merge), and the lengths alone give the canonical codes. The documents are dealt by ranges of doc_id, one file for a range in ascending order, and sorted. The file format is
a Parquet data set of independent blocks:

    part, seq          ordinals: of the file, and of the block in it
    inside             ids in the earlier blocks of the file
    doc_ids, lengths   the block's documents and their numbers of ids (little-endian int64)
    checkpoints        bit offset of every ``EVERY``-th id (little-endian uint64)
    payload            the codes, most significant bit first
    n_tokens           ids in the block

beside a codebook (id, bits). A reader needs one block and the codebook: it walks all stretches between checkpoints of a block in step, one table look-up
for each id and stretch.

Odd input: null and empty texts have the end id alone; null doc_id comes first in the order; rows of equal doc_id stand in the order of a hash of their ids (so that they may be dealt to several files), and each is returned; other
columns are ignored; an empty table gives empty files and an empty result.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, partitions, ship, tidy
from .shingles import binary_column, raw
from .tokens import encoder

LIMIT = 18
EVERY = 256
FILE = 1 << 25  # ids of a file, about
BLOCK = 1 << 19  # ids of a block, about; a longer document has a block of its own
_BLOCKS = "part int, seq int, inside long, doc_ids binary, lengths binary, checkpoints binary, payload binary, n_tokens long"


def code_lengths(counts: np.ndarray, limit: int = LIMIT) -> np.ndarray:
    """Bits of each symbol: the optimal prefix code of at most ``limit`` bits; 0 for symbols that don't occur.

    Coins of each denomination are merged with packages of two from the denomination below. The cheapest 2(n - 1) of the largest denomination
    are bought; unpacking them level by level shows how many of the rarest symbols get one bit more.
    """
    used = np.flatnonzero(counts)
    out = np.zeros(len(counts), np.uint8)
    n = len(used)
    if n <= 1:
        out[used] = 1
        return out
    if n > 1 << limit:
        raise ValueError(f"{n} symbols don't fit codes of {limit} bits")
    order = used[np.lexsort((used, counts[used]))]
    leaf = counts[order].astype(np.int64)
    is_leaf, packages = [], np.zeros(0, np.int64)
    for _ in range(limit):
        both = np.concatenate([leaf, packages])
        by = np.argsort(both, kind="stable")
        is_leaf.append(by < n)
        merged = both[by]
        even = len(merged) // 2 * 2
        packages = merged[0:even:2] + merged[1:even:2]
    bits, take = np.zeros(n, np.int64), 2 * (n - 1)
    for level in reversed(is_leaf):
        leaves = int(level[:take].sum())
        bits[:leaves] += 1
        take = 2 * (take - leaves)
    out[order] = bits
    return out


def canonical(bits: np.ndarray) -> np.ndarray:
    """Codes in the order of (length, symbol)."""
    code = np.zeros(len(bits), np.uint32)
    used = np.flatnonzero(bits)
    used = used[np.lexsort((used, bits[used]))]
    if len(used):
        step = (1 << (LIMIT - bits[used].astype(np.int64)))
        left = np.concatenate([[0], np.cumsum(step)[:-1]])
        code[used] = left >> (LIMIT - bits[used].astype(np.int64))
    return code


def decoding_table(bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbol and length for every prefix of LIMIT bits."""
    used = np.flatnonzero(bits)
    used = used[np.lexsort((used, bits[used]))]
    reach = 1 << (LIMIT - bits[used].astype(np.int64))
    symbol, length = np.zeros(1 << LIMIT, np.uint16), np.ones(1 << LIMIT, np.uint8)
    total = int(reach.sum())
    symbol[:total] = np.repeat(used, reach)
    length[:total] = np.repeat(bits[used], reach)
    return symbol, length


def encode(ids: np.ndarray, bits: np.ndarray, code: np.ndarray) -> tuple[bytes, bytes]:
    """Payload and checkpoints of a block."""
    n = bits[ids].astype(np.int64)
    at = np.zeros(len(ids) + 1, np.int64)
    np.cumsum(n, out=at[1:])
    words = np.zeros((int(at[-1]) >> 6) + 2, np.uint64)
    c, slot, room = code[ids].astype(np.uint64), at[:-1] >> 6, 64 - (at[:-1] & 63)
    fits = room >= n
    high = np.where(fits, c << np.where(fits, room - n, 0).astype(np.uint64), c >> np.where(fits, 0, n - room).astype(np.uint64))
    np.add.at(words, slot, high)
    over = ~fits
    np.add.at(words, slot[over] + 1, c[over] << (64 - (n[over] - room[over])).astype(np.uint64))
    return words.astype(">u8").tobytes()[: (int(at[-1]) + 7) // 8], at[:-1][::EVERY].astype("<u8").tobytes()


def decode(payload: bytes, checkpoints: bytes, count: int, table: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    symbol, length = table
    buf = np.frombuffer(payload + bytes(8), np.uint8).astype(np.uint32)
    at = np.frombuffer(checkpoints, "<u8").astype(np.int64)
    out = np.zeros((EVERY, len(at)), np.uint16)
    last = count - EVERY * (len(at) - 1)
    mask = np.uint32((1 << LIMIT) - 1)
    for k in range(min(EVERY, count)):
        if k == last:
            at = at[:-1]
        b = at >> 3
        word = (buf[b] << np.uint32(24)) | (buf[b + 1] << np.uint32(16)) | (buf[b + 2] << np.uint32(8)) | buf[b + 3]
        prefix = (word >> (32 - LIMIT - (at & 7)).astype(np.uint32)) & mask
        out[k, : len(at)] = symbol[prefix]
        at = at + length[prefix]
    return out.T.ravel()[:count]


def _tokenized(name: str, path: str | None, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(name, path)
        for b in batches:
            ids = enc.batch(b.column(1), end_id)
            off = np.zeros(len(ids) + 1, np.int64)
            np.cumsum([len(x) for x in ids], out=off[1:])
            flat = np.concatenate(ids) if ids else np.zeros(0, "<u2")
            yield pa.record_batch([b.column(0), binary_column(flat, off)], ["doc_id", "ids"])

    return run


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(1 << 16, np.int64)
    for b in batches:
        data, _ = raw(b.column(0))
        ids = data.view("<u2")
        for lo in range(0, len(ids), 1 << 20):
            total += np.bincount(ids[lo : lo + (1 << 20)], minlength=1 << 16)
    used = np.flatnonzero(total)
    yield pa.record_batch([pa.array(used.astype(np.int32)), pa.array(total[used])], ["id", "n"])


def write_ids(spark: SparkSession, docs: DataFrame, s: Scratch, name: str = "word_bpe_49k.json", path: str | None = None, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """The blocks and the codebook, as written to the shared folder and read back."""
    ship(spark)
    docs = docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"`{text_col}` as text")
    ids = s.save(docs.mapInArrow(tidy(_tokenized(name, path, end_id)), "doc_id long, ids binary"), rows=5000, size=16 << 20)
    counts = ids.select("ids").mapInArrow(_counts, "id int, n long").groupBy("id").agg(F.sum("n").alias("n")).collect()  # at most 65,536 rows
    total = np.zeros(1 << 16, np.int64)
    for r in counts:
        total[r.id] = r.n
    bits = code_lengths(total)
    code = canonical(bits)
    book = s.save(spark.createDataFrame([(int(i), int(bits[i])) for i in np.flatnonzero(bits)], "id int, bits int"), keep=True)
    held = spark.sparkContext.broadcast((bits, code))

    names = [x.split()[0] for x in _BLOCKS.split(", ")]
    kinds = (pa.int32(), pa.int32(), pa.int64(), *[pa.binary()] * 4, pa.int64())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits, code = held.value
        part, seq, inside = TaskContext.get().partitionId(), 0, 0

        def block(rows):
            nonlocal seq, inside
            ids = np.concatenate([x for _, x in rows])
            payload, marks = encode(ids, bits, code)
            doc = np.array([np.iinfo(np.int64).min if d is None else d for d, _ in rows], "<i8")
            lengths = np.array([len(x) for _, x in rows], "<i8")
            out = (part, seq, inside, doc.tobytes(), lengths.tobytes(), marks, payload, len(ids))
            seq, inside = seq + 1, inside + len(ids)
            return pa.record_batch([pa.array([v], t) for v, t in zip(out, kinds, strict=True)], names)

        rows, size = [], 0
        for b in batches:
            for d, x in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                x = np.frombuffer(x.as_buffer(), "<u2")
                if rows and size + len(x) > BLOCK:
                    yield block(rows)
                    rows, size = [], 0
                rows.append((d, x))
                size += len(x)
        if rows:
            yield block(rows)

    # The file's ordinal is the partition's: ranges ascend with it, and a count that is given is not changed by adaptive execution.
    files = max(partitions(spark), math.ceil(total.sum() / FILE))
    order = ["doc_id", "_tie", "ids"]
    dealt = ids.withColumn("_tie", F.xxhash64("ids")).repartitionByRange(files, "doc_id", "_tie").sortWithinPartitions(*order).select("doc_id", "ids")
    blocks = s.save(dealt.mapInArrow(tidy(run), _BLOCKS), keep=True, rows=500)
    s.drop(ids)
    return blocks, book


def read_ids(spark: SparkSession, blocks: DataFrame, book: DataFrame, digest: bool = True) -> DataFrame:
    """The documents of the blocks: doc_id, start, n_tokens, and the ids or their checksum as little-endian unsigned 32-bit integers."""
    ship(spark)
    bits = np.zeros(1 << 16, np.uint8)
    for r in book.collect():  # at most 65,536 rows
        bits[r.id] = r.bits
    # Starts: a running sum over files, of which there are as many as tasks; what stands before a block in its file is written with it.
    per = blocks.groupBy("part").agg(F.sum("n_tokens").alias("t"))
    per = per.select("part", (F.sum("t").over(Window.orderBy("part")) - F.col("t")).alias("before"))
    whole = blocks.join(F.broadcast(per), "part").withColumn("begin", F.col("before") + F.col("inside"))
    value = "ids_crc32 long" if digest else "ids binary"
    held = spark.sparkContext.broadcast(bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = decoding_table(held.value)
        for b in batches:
            for begin, doc, lengths, marks, payload, n in zip(*(c.to_pylist() for c in b.columns), strict=True):
                ids = decode(payload, marks, n, table).astype("<u4")
                doc, lengths = np.frombuffer(doc, "<i8"), np.frombuffer(lengths, "<i8")
                end = np.cumsum(lengths)
                got = [ids[e - k : e] for e, k in zip(end.tolist(), lengths.tolist(), strict=True)]
                out = pa.array([zlib.crc32(x) for x in got], pa.int64()) if digest else pa.array([x.tobytes() for x in got], pa.binary())
                yield pa.record_batch([pa.array(doc, mask=doc == np.iinfo(np.int64).min), pa.array(begin + end - lengths), pa.array(lengths), out], ["doc_id", "start", "n_tokens", value.split()[0]])

    return whole.select("begin", "doc_ids", "lengths", "checkpoints", "payload", "n_tokens").mapInArrow(tidy(run), f"doc_id long, start long, n_tokens long, {value}")


def encoded_documents(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, read back from the files."""
    with Scratch(spark) as s:
        blocks, book = write_ids(spark, docs, s)
        return s.save(read_ids(spark, blocks, book), keep=True, rows=20)
