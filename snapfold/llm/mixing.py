"""Mixing sources to target weights by systematic sampling.

Targets: sources in code-point order (null last) weigh as the pattern says; they share `share` of all sizes; a target
stops at `most` times its source's size and the excess is shared again by weight. Within a source every document
expects target / size copies: these are summed along an order by size, one random offset a source is added, and a
document is taken once per integer boundary that its stretch crosses. Reruns agree: hashes take the place of random numbers.
Nulls: a null text has size 0, a null source is a source of its own, a null doc_id sorts first. Sources without words get target 0.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import bucket_hash, n_words, unit_hash

PATTERN = (3, 1, 2)
#: Documents of a size class are numbered in so many blocks, so that no task numbers a hot source.
BLOCKS = 16
#: Size classes per doubling.
CLASSES = 8


def source_targets(sizes: DataFrame, pattern: tuple[float, ...] = PATTERN, share: float = 1.5, most: float = 2.0) -> DataFrame:
    """source, source_size -> source, source_size, weight, target; one row a source.

    Sources in order of cap / weight reach their caps one after the other as the common level rises, so the level
    is found from running sums instead of rounds of resharing.
    """
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in pattern]), (rank % len(pattern) + 1).cast("int"))
    weighed = sizes.withColumn("weight", weight).withColumn("_cap", F.col("source_size") * F.lit(float(most)))
    order = Window.orderBy(F.col("_cap") / F.col("weight"), F.col("source").asc_nulls_last())
    before, onward, every = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(0, Window.unboundedFollowing), Window.partitionBy()
    total = F.least(F.sum("source_size").over(every) * F.lit(float(share)), F.sum("_cap").over(every))
    level = (total - F.coalesce(F.sum("_cap").over(before), F.lit(0.0))) / F.sum("weight").over(onward)
    levelled = weighed.withColumn("_level", level).withColumn("_full", F.col("_cap") <= F.col("_level") * F.col("weight"))
    # the first source that stays below its cap fixes the level; what later ones compute is lower, as it takes caps for levels
    fixed = F.max(F.when(~F.col("_full"), F.col("_level"))).over(every)
    target = F.when(F.col("_full") | (F.col("source_size") == 0), F.col("_cap")).otherwise(F.least(F.col("_cap"), fixed * F.col("weight")))
    return levelled.select("source", "source_size", "weight", target.alias("target"))


def size_class(size: Column) -> Column:
    return F.floor(F.log2(size.cast("double") + 1.0) * CLASSES + 1e-9).cast("int")  # the term: any engine's logarithm gives the same class


def copies(docs: DataFrame, targets: DataFrame, seed: str = "mix", most: int = 2) -> DataFrame:
    """docs (doc_id, source, size, ...) with source_size, target and taken_copies.

    The place of a document in its source is found in two steps: within (source, size class, block), and from the
    sizes of the blocks before. Sorting by size first makes the words taken come near the target, not just the number of documents.
    """
    key = F.coalesce(F.col("doc_id").cast("string"), F.lit(""))
    placed = docs.withColumn("_class", size_class(F.col("size"))).withColumn("_block", bucket_hash(BLOCKS, F.lit(seed), key))
    counts = placed.groupBy("source", "_class", "_block").agg(F.count("*").alias("_n"))
    before = Window.partitionBy("source").orderBy("_class", "_block").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("source", "_class", "_block", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    named = targets.select(F.col("source").alias("_t"), "source_size", "target")
    starts = starts.join(named, F.col("source").eqNullSafe(F.col("_t")))
    expected = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    starts = starts.withColumn("_each", expected).withColumn("_offset", unit_hash(F.lit(seed), F.coalesce(F.col("source"), F.lit("\x00"))))
    within = Window.partitionBy("source", "_class", "_block").orderBy("size", "doc_id")
    rows = placed.withColumn("_at", F.row_number().over(within) - 1)
    starts = starts.select(F.col("source").alias("_s"), F.col("_class").alias("_c"), F.col("_block").alias("_b"), "_start", "_each", "_offset", "source_size", "target")
    joined = rows.join(starts, F.col("source").eqNullSafe(F.col("_s")) & (F.col("_class") == F.col("_c")) & (F.col("_block") == F.col("_b")))
    crossed = F.floor(F.col("_each") * (F.col("_start") + F.col("_at") + 1) + F.col("_offset")) - F.floor(F.col("_each") * (F.col("_start") + F.col("_at")) + F.col("_offset"))
    return joined.withColumn("taken_copies", F.least(crossed, F.lit(most)).cast("int")).drop("_class", "_block", "_at", "_start", "_each", "_offset", "_s", "_c", "_b")


def mix_plan(docs: DataFrame, pattern: tuple[float, ...] = PATTERN, share: float = 1.5, most: float = 2.0, seed: str = "mix") -> DataFrame:
    """doc_id, source, size, source_size, target, taken_copies, taken of every document."""
    sized = docs.select("doc_id", "source", n_words("text").alias("size"))
    targets = source_targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), pattern, share, most)
    return copies(sized, targets, seed, int(most)).withColumn("taken", F.col("size") * F.col("taken_copies"))


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: whole rows of docs, repeated as often as the plan says; columns as in docs.

    doc_id is the key of a document here: rows that share a doc_id (also null) are taken as often as their own plan row says only
    if they are equal; the plan is computed on the full rows, so no join by key is needed.
    """
    own = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), "doc_id", "source", n_words("text").alias("size"))
    targets = source_targets(docs.select("source", n_words("text").alias("size")).groupBy("source").agg(F.sum("size").alias("source_size")), options.get("pattern", PATTERN), options.get("share", 1.5), options.get("most", 2.0))
    taken = copies(own, targets, options.get("seed", "mix"), int(options.get("most", 2.0))).filter("taken_copies > 0")
    return taken.select("_row", F.explode(F.sequence(F.lit(1), F.col("taken_copies"))).alias("_copy")).select("_row.*")
