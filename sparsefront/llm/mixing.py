"""Operator 3: mix sources to target weights by hierarchical budgeting.

Documents hang in a tree domain - language - source. A budget of tokens is handed down: a node shares its budget among its children by their
weights; a child that cannot use its share (its documents times the most epochs are fewer tokens) keeps what it can use, and its
siblings share the rest by their weights. Only what all siblings together can't use goes back to the parent's own siblings. Since a
node's capacity is the sum of its leaves' capacities, one pass from the top, filling each node's children up to a common level, gives this fixed point.

A leaf's budget is spent epoch by epoch. Every epoch is a seeded permutation of the leaf's documents; whole epochs come first, then the
longest prefix of the next permutation that fits in what is left. The prefix is found without sorting a leaf: token sums by leaf and by
range of the permutation's key locate the range where the budget ends, and only that range is ordered. Selection is then one pass
over the documents against a threshold for each leaf, so texts are never shuffled.

Bounds: the number of leaves (distinct domain, language and source) is checked against ``most_leaves`` before the tree goes to the driver. All counts
cover all documents.

Odd input: null language or source is a value of its own; null and empty texts have 0 tokens and belong to the prefix where their place in the
permutation falls; rows with equal doc_id stand or fall together; null doc_id is a key like any other. Columns named like the operator's own are
kept as they are; the operator's get a longer name then. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, free_name

Path = tuple[str, str, str]
_LEAF = ["_m_domain", "_m_lang", "_m_source"]


def fill(budget: float, children: dict[str, tuple[float, float]]) -> dict[str, float]:
    """Share a budget among children (weight, capacity): in proportion to weight, none above its capacity."""
    out, open_, left = {}, dict(sorted(children.items())), float(budget)
    while open_:
        total = sum(w for w, _ in open_.values())
        if total <= 0:
            out |= dict.fromkeys(open_, 0.0)
            break
        full = {k: cap for k, (w, cap) in open_.items() if cap <= left * w / total}
        if not full:
            out |= {k: left * w / total for k, (w, _) in open_.items()}
            break
        for k, cap in full.items():
            out[k] = cap
            left -= cap
            del open_[k]
    return out


def leaf_budgets(tokens: dict[Path, int], budget: float, weight: Callable[[tuple[str, ...]], float], epochs: float) -> dict[Path, int]:
    """Tokens to take from each leaf. ``weight`` gives a node's weight among its siblings by its path from the top."""
    cap: dict[tuple[str, ...], float] = defaultdict(float)
    below: dict[tuple[str, ...], set[str]] = defaultdict(set)
    for path, n in tokens.items():
        for d in range(4):
            cap[path[:d]] += n * epochs
        for d in range(3):
            below[path[:d]].add(path[d])
    got: dict[tuple[str, ...], float] = {(): min(budget, cap[()])}
    for d in range(3):
        for node in sorted(x for x in list(got) if len(x) == d):
            share = fill(got[node], {c: (weight((*node, c)), cap[*node, c]) for c in below[node]})
            got |= {(*node, c): x for c, x in share.items()}
    return {p: math.floor(got[p] + 1e-6) for p in tokens}


def equal_weights(path: tuple[str, ...]) -> float:
    return 1.0


def domain_of() -> Column:
    """The tables have no domain column: four domains stand in, by a hash of the source."""
    return F.concat(F.lit("domain"), (F.crc32(F.coalesce(F.col("source"), F.lit(""))) % 4).cast("string"))


def token_count(text: Column) -> Column:
    """Words between white space."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def mixed(spark: SparkSession, docs: DataFrame, share: float = 0.8, epochs: int = 2, seed: int = 17, weight: Callable = equal_weights, domain: Column | None = None, most_leaves: int = 100_000) -> DataFrame:
    """The selected rows of docs, with all columns, once for each epoch in which they are taken, which ``_m_epoch`` counts from 0."""
    domain = domain_of() if domain is None else domain
    given, docs = docs, docs.toDF(*[f"_in_{i}" if c.lower().startswith("_m_") else c for i, c in enumerate(docs.columns)])
    named = docs.withColumns({"_m_domain": F.coalesce(domain, F.lit("(null)")), "_m_lang": F.coalesce("lang", F.lit("(null)")), "_m_source": F.coalesce("source", F.lit("(null)"))})
    with Scratch(spark) as s:
        light = s.save(named.select(*_LEAF, F.col("doc_id").cast("long").alias("_m_id"), token_count(F.col("text")).alias("_m_tokens")))
        stats = light.groupBy(*_LEAF).agg(F.sum("_m_tokens").alias("t"), F.count("*").alias("n"))
        rows = stats.limit(most_leaves + 1).collect()
        if len(rows) > most_leaves:
            raise ValueError(f"more than {most_leaves} leaves; give a coarser tree or raise most_leaves")
        tokens = {tuple(r[:3]): int(r.t) for r in rows}
        budget = leaf_budgets(tokens, share * sum(tokens.values()), weight, epochs)
        bits = max(4, math.ceil(math.log2(max(1, max((r.n for r in rows), default=1)) / 10_000 + 1)) + 4)
        plan = []
        for p, t in tokens.items():
            whole = min(epochs, budget[p] // t) if t else 1
            plan.append((*p, whole, budget[p] - whole * t if t else 0))
        plan = spark.createDataFrame(plan, "_m_domain string, _m_lang string, _m_source string, _m_whole int, _m_rest long")
        key = F.xxhash64(F.lit(seed), F.col("_m_whole"), F.col("_m_id"), *_LEAF)
        range_ = F.shiftrightunsigned(key, 64 - bits)
        keyed = light.join(F.broadcast(plan), _LEAF).where("_m_rest > 0").withColumns({"_m_key": key, "_m_range": range_})
        sums = keyed.groupBy(*_LEAF, "_m_range", "_m_rest").agg(F.sum("_m_tokens").alias("t"))
        from pyspark.sql import Window

        ahead = F.sum("t").over(Window.partitionBy(*_LEAF).orderBy("_m_range"))
        ends = sums.withColumn("upto", ahead).where("upto > _m_rest").groupBy(*_LEAF).agg(F.min(F.struct("_m_range", (F.col("upto") - F.col("t")).alias("before"))).alias("e"))
        ends = s.save(ends.select(*_LEAF, F.col("e._m_range").alias("_m_end"), F.col("e.before").alias("_m_before")))
        inside = keyed.join(F.broadcast(ends), _LEAF).where("_m_range = _m_end")
        run = F.col("_m_before") + F.sum("_m_tokens").over(Window.partitionBy(*_LEAF).orderBy("_m_key", "_m_id"))
        last = inside.withColumn("upto", run).where("upto <= _m_rest").groupBy(*_LEAF).agg(F.max(F.struct("_m_key", "_m_id")).alias("_m_last"))
        cut = s.save(plan.join(F.broadcast(ends), _LEAF, "left").join(F.broadcast(last), _LEAF, "left"), keep=True)
        cut = cut.select(*_LEAF, "_m_whole", "_m_rest", "_m_end", "_m_last")
        mine = named.withColumn("_m_id", F.col("doc_id").cast("long")).join(F.broadcast(cut), _LEAF)
        mine = mine.withColumns({"_m_key": key, "_m_range": range_})
        more = (F.col("_m_rest") > 0) & ((F.col("_m_range") < F.col("_m_end")) | ((F.col("_m_range") == F.col("_m_end")) & F.coalesce(F.struct("_m_key", "_m_id") <= F.col("_m_last"), F.lit(False))))
        times = F.col("_m_whole") + F.when(more, 1).otherwise(0)
        out = mine.withColumn("_m_times", times).where("_m_times > 0").withColumn("_m_epoch", F.explode(F.sequence(F.lit(0), F.col("_m_times") - 1)))
        mine = [F.col(c).alias(name) for c, name in zip(docs.columns, given.columns, strict=True)]
        return out.select(*mine, *(F.col(c).alias(free_name(given, c)) for c in ("_m_domain", "_m_epoch")))


def mixture(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """doc_id, domain, lang, source, epoch: one row for each document and epoch taken."""
    out = mixed(spark, docs.select("doc_id", "text", "lang", "source"))
    return out.select("doc_id", F.col("_m_domain").alias("domain"), "lang", "source", F.col("_m_epoch").alias("epoch"))
