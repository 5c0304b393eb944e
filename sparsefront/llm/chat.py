"""Operator 7: chat formatting after collapsing cumulative snapshots.

A log often holds a conversation many times, each snapshot a few turns longer. Each turn is hashed with its place; the exclusive or of these hashes up to a
turn is the rolling hash of that prefix. A conversation whose whole hash is the hash of a proper prefix of another is a snapshot of it, and goes by an anti-join;
of equal conversations the one with the least conv_id stays. What is left is rendered.

A conversation's place is counted by windows over pieces of it: turns are first counted by conversation and by range of turn number, so that the turns of one huge conversation
need not meet in one task until it is rendered as one text. Prefix hashes and whole hashes are made distinct with map-side combine before they meet, so a first turn that
very many conversations share is one row.

Odd input: rows without conv_id belong to no conversation and are left out; rows equal in conv_id, turn, role and text count once; turns of equal number are ordered by
role and text; null turn numbers come first; null role is rendered as "unknown", null text as nothing; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch

PIECE = 256  # turn numbers of a piece


def _placed(turns: DataFrame) -> DataFrame:
    """Turns with their place from 0, and both rolling hashes of the prefix that ends there."""
    t = turns.select("conv_id", "turn", F.coalesce("role", F.lit("unknown")).alias("role"), F.coalesce("text", F.lit("")).alias("text")).where("conv_id is not null").distinct()
    t = t.withColumn("piece", F.floor(F.coalesce("turn", F.lit(-1)) / PIECE))
    count = t.groupBy("conv_id", "piece").agg(F.count("*").alias("n"))
    over = Window.partitionBy("conv_id").orderBy("piece")
    count = count.select("conv_id", "piece", (F.sum("n").over(over) - F.col("n")).alias("before"))
    inside = Window.partitionBy("conv_id", "piece").orderBy("turn", "role", "text")
    t = t.withColumn("k", F.row_number().over(inside)).join(count, ["conv_id", "piece"])
    t = t.withColumn("place", F.col("before") + F.col("k") - 1)
    for name, seed in (("a", 11), ("b", 23)):
        t = t.withColumn(name, F.xxhash64(F.lit(seed), "place", "role", "text"))
    own = t.groupBy("conv_id", "piece").agg(F.bit_xor("a").alias("a"), F.bit_xor("b").alias("b"))
    ahead = over.rowsBetween(Window.unboundedPreceding, -1)
    own = own.select("conv_id", "piece", *[F.coalesce(F.bit_xor(c).over(ahead), F.lit(0)).alias(f"p{c}") for c in "ab"])
    upto = inside.rowsBetween(Window.unboundedPreceding, 0)
    t = t.withColumns({f"h{c}": F.bit_xor(c).over(upto) for c in "ab"}).join(own, ["conv_id", "piece"])
    return t.select("conv_id", "place", "role", "text", *[F.col(f"h{c}").bitwiseXOR(F.col(f"p{c}")).alias(f"h{c}") for c in "ab"])


def maximal_conversations(spark: SparkSession, turns: DataFrame, s: Scratch) -> tuple[DataFrame, DataFrame]:
    """The placed turns, and (conv_id, n_turns) of the conversations that stay."""
    placed = s.save(_placed(turns))
    light = placed.select("conv_id", "place", "ha", "hb")
    size = light.groupBy("conv_id").agg((F.max("place") + 1).alias("n_turns"), F.max_by("ha", "place").alias("ha"), F.max_by("hb", "place").alias("hb"))
    size = s.save(size)
    whole = size.groupBy("n_turns", "ha", "hb").agg(F.min("conv_id").alias("conv_id"))
    proper = light.withColumn("n_turns", F.col("place") + 1).join(size.select("conv_id", F.col("n_turns").alias("of")), "conv_id").where("n_turns < of")
    proper = proper.select("n_turns", "ha", "hb").distinct()
    return placed, s.save(whole.join(proper, ["n_turns", "ha", "hb"], "left_anti").select("conv_id", "n_turns"))


def rendered(spark: SparkSession, turns: DataFrame, begin: str = "<|", middle: str = "|>\n", end: str = "\n") -> DataFrame:
    """conv_id, n_turns, chat: one row for each conversation that stays, its turns as begin, role, middle, text, end."""
    with Scratch(spark) as s:
        placed, stay = maximal_conversations(spark, turns, s)
        line = F.concat(F.lit(begin), "role", F.lit(middle), "text", F.lit(end))
        every = placed.join(stay, "conv_id").groupBy("conv_id", "n_turns").agg(F.sort_array(F.collect_list(F.struct("place", line.alias("line")))).alias("l"))
        return s.save(every.select("conv_id", "n_turns", F.array_join(F.transform("l", lambda x: x["line"]), "").alias("chat")), keep=True)


def chat_documents(spark: SparkSession, conversations: DataFrame) -> DataFrame:
    return rendered(spark, conversations)


ORACLE = """
with t as (select distinct conv_id, turn, coalesce(role, 'unknown') as role, coalesce(text, '') as text from conversations where conv_id is not null),
p as (select *, row_number() over (partition by conv_id order by turn nulls first, role, text) as k from t),
c as (select conv_id, count(*) as n_turns, string_agg(md5(role || chr(31) || text), ',' order by k) as h, string_agg('<|' || role || '|>' || chr(10) || text || chr(10), '' order by k) as chat from p group by conv_id),
one as (select n_turns, h, min(conv_id) as conv_id from c group by 1, 2),
pre as (select distinct substr(c.h, 1, 33 * i - 1) as h from c, generate_series(1, c.n_turns - 1) as g(i))
select c.conv_id, c.n_turns, c.chat from c join one using (conv_id) where not exists (select 1 from pre where pre.h = c.h)
"""
