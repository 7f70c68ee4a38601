"""Rendezvous (highest random weight) hashing of stable record keys over weighted shards.

Every shard draws a number for every key from the key and the shard's number alone; the smallest
exponential arrival ``-ln(u) / weight`` wins. A further shard therefore only takes keys, and shares follow the weights.
Nulls: a null key is the key ''. Repeated keys go to the same shard. An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import bucket_hash, unit_hash

#: Rows of a shard are numbered in so many blocks, so that no task numbers a whole shard.
SLOT_BLOCKS = 4096
#: Rows of a table of block sizes that go to every executor.
MOST_BROADCAST = 200_000


def key_text(key: Column) -> Column:
    return F.coalesce(key.cast("string"), F.lit(""))


def arrivals(key: Column, weights: list[float]) -> list[Column]:
    return [-F.ln(unit_hash(key_text(key), F.lit(str(s)))) / F.lit(float(w)) for s, w in enumerate(weights)]


def shard_of(key: Column, weights: list[float]) -> Column:
    """Number of the shard that wins the key; a shard of weight 0 wins none."""
    live = [(s, w) for s, w in enumerate(weights) if w > 0]
    if not live:
        raise ValueError("at least one shard needs a positive weight")
    by_shard = arrivals(key, [w if w > 0 else 1.0 for w in weights])
    best = F.least(*[by_shard[s] for s, _ in live]) if len(live) > 1 else by_shard[live[0][0]]
    out = F.lit(live[-1][0])
    for s, _ in reversed(live[:-1]):
        out = F.when(by_shard[s] == best, F.lit(s)).otherwise(out)
    return out.cast("int")


def assign_shards(df: DataFrame, key: str, weights: list[float], out: str = "shard") -> DataFrame:
    """df with the column `out`; a narrow projection without a shuffle."""
    return df.withColumn(out, shard_of(F.col(key), weights))


def number_slots(df: DataFrame, shard: str, key: str, order: list[str], n_shards: int, out: str = "slot") -> DataFrame:
    """Gapless positions from 0 within each shard.

    Blocks of a shard are numbered apart from each other and then moved by the sizes of the blocks before them: the
    table of block sizes has at most n_shards * SLOT_BLOCKS rows, whatever the input. It is broadcast while that is few, else joined by block, of which each is small.
    """
    blocked = df.withColumn("_block", bucket_hash(SLOT_BLOCKS, key_text(F.col(key))))
    sizes = blocked.groupBy(shard, "_block").agg(F.count("*").alias("_n"))
    before = Window.partitionBy(shard).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select(shard, "_block", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    within = Window.partitionBy(shard, "_block").orderBy(*order)
    numbered = blocked.withColumn("_at", F.row_number().over(within) - 1)
    return numbered.join(F.broadcast(starts) if n_shards * SLOT_BLOCKS <= MOST_BROADCAST else starts, [shard, "_block"]).withColumn(out, (F.col("_start") + F.col("_at")).cast("long")).drop("_block", "_start", "_at")


def shard_documents(docs: DataFrame, n_shards: int = 8, weights: list[float] | None = None, new_weight: float = 1.0) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every document.

    size: UTF-8 bytes of the text (null: none) plus 1; text_crc32 of a null text is that of the empty one.
    grown_shard: the shard once a further one of weight `new_weight` has been added.
    """
    weights = list(weights or [1.0] * n_shards)
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(
        "doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.lit("key").alias("law"),
        shard_of(F.col("doc_id"), weights).alias("shard"), shard_of(F.col("doc_id"), [*weights, new_weight]).alias("grown_shard"),
    )
    return number_slots(rows, "shard", "doc_id", ["doc_id", "text_crc32", "size"], len(weights)).select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")
