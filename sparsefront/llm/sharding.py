"""Operator 2: sharding by a permutation-filled lookup table.

Every shard prefers the slots of a prime-sized table in an order of its own: a start and a stride, both hashed from its name. Shards take turns, each claiming the
next slot of its order that is free, until the table is full; so shares differ by one slot at most, and when a shard goes, few slots of the others change
hands. A row's key is hashed to a slot, and the slot names the shard. The table has a fixed number of rows (``SLOTS``), whatever the data's size, and is
broadcast: placement is one hash and one look-up, without a shuffle.

Odd input: a null key is a key of its own; equal keys land together; rows and their other columns are kept as they are (the operator's columns are named slot and shard, and
replace columns of these names); an empty table gives an empty result. No shards: ValueError.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SLOTS = 65_537


def _hash(name: str, salt: str) -> int:
    return int.from_bytes(hashlib.md5(f"{salt}:{name}".encode()).digest()[:8], "big")


def lookup_table(shards: list[str], slots: int = SLOTS) -> list[int]:
    """For each slot, the index of its shard. ``slots`` must be a prime number above the number of shards."""
    if not shards:
        raise ValueError("no shards")
    if slots <= len(shards) or any(slots % d == 0 for d in range(2, int(slots**0.5) + 1)):
        raise ValueError("slots must be a prime number above the number of shards")
    at = [_hash(s, "start") % slots for s in shards]
    stride = [_hash(s, "stride") % (slots - 1) + 1 for s in shards]
    owner, free = [-1] * slots, slots
    while free:
        for i in range(len(shards)):
            slot = at[i]
            while owner[slot] >= 0:
                slot = (slot + stride[i]) % slots
            owner[slot] = i
            at[i] = (slot + stride[i]) % slots
            free -= 1
            if not free:
                break
    return owner


def slot_of(key: Column, slots: int = SLOTS) -> Column:
    """The first 60 bits of the key's MD5, modulo the table's size."""
    return F.pmod(F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit("\x00")).cast("binary")), 1, 15), 16, 10).cast("long"), F.lit(slots)).cast("int")


def place(spark: SparkSession, df: DataFrame, key: str, shards: list[str], slots: int = SLOTS) -> DataFrame:
    """df with its slot and shard."""
    table = spark.createDataFrame([(i, shards[o]) for i, o in enumerate(lookup_table(shards, slots))], "slot int, shard string")
    return df.drop("slot", "shard").withColumn("slot", slot_of(F.col(key), slots)).join(F.broadcast(table), "slot").select(*[c for c in df.columns if c not in ("slot", "shard")], "slot", "shard")


def write_shards(placed: DataFrame, path: str, n: int, files: int = 1) -> None:
    """A folder for each shard, with ``files`` files each; a hash of the slot deals a shard's rows among its files."""
    placed.withColumn("_file", F.col("slot") % files).repartition(n * files, "shard", "_file").drop("_file").write.partitionBy("shard").parquet(path)


def moved_share(before: list[str], after: list[str], slots: int = SLOTS) -> float:
    """Share of the slots of remaining shards that change hands between two lists of shards."""
    a, b = lookup_table(before, slots), lookup_table(after, slots)
    stay = [(before[x], after[y]) for x, y in zip(a, b, strict=True) if before[x] in after]
    return sum(x != y for x, y in stay) / max(1, len(stay))


def sharded_documents(spark: SparkSession, docs: DataFrame, n: int = 64) -> DataFrame:
    """doc_id, slot, shard of every document."""
    return place(spark, docs.select("doc_id"), "doc_id", [f"shard-{i:04d}" for i in range(n)])


def oracle(n: int = 64) -> str:
    """``sharded_documents`` in DuckDB's SQL, with the look-up table written out."""
    table = ",".join(map(str, lookup_table([f"shard-{i:04d}" for i in range(n)])))
    return f"""with t as (select [{table}] as owner), d as (select doc_id, (('0x' || substr(md5(coalesce(doc_id::varchar, chr(0))), 1, 15))::bigint % {SLOTS})::integer as slot from documents)
        select doc_id, slot, 'shard-' || lpad(owner[slot + 1]::varchar, 4, '0') as shard from d, t"""
