"""Snapshot deletion: Bloom summaries, approximate deletion, repair, and the exact sweeps it is measured against.

recipe: vm_id, version, fp, hot (in the shared pool), chunk_bytes; distinct by (vm_id, version, fp). Or, with versions (an array) in place of version, one row for each
(vm_id, fp): then no shuffle is needed to see when a chunk dies. Hot and chunk_bytes are functions of (vm_id, fp); fingerprints are digests in lower-case digits.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import models
from ..functions.fingerprint import bloom_bits, digits, sweep_phase


def private(recipe: DataFrame) -> DataFrame:
    """Shared chunks are left alone: other VMs are assumed to use them."""
    return recipe.filter(~F.col("hot"))


def lives(recipe: DataFrame, *kept: str) -> DataFrame:
    """vm_id, fp, chunk_bytes, versions (and the greatest of other columns) of the private chunks, one row each."""
    own, columns = private(recipe), ["vm_id", "fp", "chunk_bytes", "versions", *kept]
    if "versions" in own.columns:
        return own.select(*columns)
    return own.groupBy("vm_id", "fp").agg(F.max("chunk_bytes").alias("chunk_bytes"), F.collect_set("version").alias("versions"), *[F.max(c).alias(c) for c in kept]).select(*columns)


def references(recipe: DataFrame) -> Column:
    """How many snapshots a row of the recipe stands for."""
    return (F.size("versions") if "versions" in recipe.columns else F.lit(1)).cast("bigint")


def packed(df: DataFrame) -> DataFrame:
    """df with its fingerprints as bytes, half as long as their digits."""
    if dict(df.dtypes)["fp"] == "binary":
        return df
    return df.withColumn("fp", F.coalesce(F.when(F.length("fp") == 40, F.unhex("fp")), F.col("fp").cast("binary")))


# ---------------------------------------------------------------- summaries


def summary_positions(recipe: DataFrame, z: int, j: int) -> DataFrame:
    """vm_id, version, bit: the set bits of each snapshot's summary."""
    return private(recipe).select("vm_id", "version", F.explode(bloom_bits(F.col("fp"), z, j)).alias("bit")).distinct()


def summary_sizes(recipe: DataFrame, rate: float, versions: int, growth: float) -> DataFrame:
    """vm_id, u, capacity, z of each VM: u references in its first snapshot, capacity those of all planned versions, z the bits for that many at the false rate.

    Sizes are skewed: one z would waste memory on small VMs and fail on large ones. Planned from the first snapshot alone, so z stays when snapshots are added.
    """
    first = (F.array_min("versions") if "versions" in recipe.columns else F.col("version")).alias("_f")
    u = private(recipe).groupBy("vm_id", first).agg(F.count("*").alias("_n")).groupBy("vm_id").agg(F.min_by("_n", "_f").alias("u"))
    more = int(round(1000 * growth * (versions - 1)))
    capacity = (F.col("u") + F.expr(f"(u * {more} + 999) div 1000")).alias("capacity")
    return u.select("vm_id", "u", capacity).withColumn("z", models.bloom_size("capacity", rate)[0])


#: Bits of a bitmap, and bytes.
BITMAP, BITMAP_BYTES = 1 << 15, 1 << 12


def summarise(recipe: DataFrame, z: int | Column, j: int) -> DataFrame:
    """vm_id, version, bucket, bits: the same as bitmaps of 4 KB. A VM's chunks meet in one task, which sets the bits of all its snapshots in place: bits don't travel."""
    own = private(recipe)
    listed = F.col("versions") if "versions" in own.columns else F.array("version")
    rows = own.select("vm_id", digits(F.col("fp"), 1).alias("h1"), digits(F.col("fp"), 9).alias("h2"), (z if isinstance(z, Column) else F.lit(z)).cast("bigint").alias("z"), listed.cast("array<int>").alias("versions"))

    def emit(vm: object, maps: dict[int, np.ndarray]) -> Iterator[pa.RecordBatch]:
        for version, bits in sorted(maps.items()):
            blocks = bits.reshape(-1, BITMAP_BYTES)
            some = np.flatnonzero(blocks.any(axis=1))
            columns = [pa.array([vm] * len(some)), pa.array(np.full(len(some), version, np.int32)), pa.array(some + 1), pa.array([blocks[i].tobytes() for i in some], pa.binary())]
            yield pa.record_batch(columns, names=["vm_id", "version", "bucket", "bits"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, maps = None, {}
        for batch in batches:
            vms, (h1, h2, size) = batch.column(0).dictionary_encode(), (c.to_numpy() for c in batch.columns[1:4])
            version, row = np.asarray(batch.column(4).flatten()), np.repeat(np.arange(batch.num_rows), np.asarray(batch.column(4).value_lengths()))
            whose = np.asarray(vms.indices)[row]
            for k, vm in enumerate(vms.dictionary.to_pylist()):  # in the order of their rows
                if vm != current:
                    yield from emit(current, maps)
                    current, maps = vm, {}
                mine, at = row[whose == k], version[whose == k]
                for v in np.unique(at).tolist():
                    own = mine[at == v]
                    if v not in maps:
                        maps[v] = np.zeros(-(-int(size[own[0]]) // BITMAP) * BITMAP_BYTES, np.uint8)
                    bit = (h1[own] + h2[own] * np.arange(j)[:, None]) % size[own]
                    np.bitwise_or.at(maps[v], (bit >> 3).ravel(), (1 << (bit & 7)).astype(np.uint8).ravel())
        yield from emit(current, maps)

    dealt = rows.filter("vm_id is not null and h1 is not null and h2 is not null").repartition("vm_id").sortWithinPartitions("vm_id")
    return dealt.mapInArrow(run, f"vm_id {dict(own.dtypes)['vm_id']}, version int, bucket bigint, bits binary")


def merge_summaries(summaries: DataFrame) -> DataFrame:
    """vm_id, bucket, bits: OR over the versions given."""
    return summaries.groupBy("vm_id", "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


def _map_words(merged: DataFrame, *keys: str) -> DataFrame:
    """keys, bucket, words: bitmaps as numbers of 64 bits; a byte's bits are those of the bitmap, four bytes the other way round (see `_is_set`)."""
    four = lambda at: F.conv(F.hex(F.substring("bits", at, F.lit(4))), 16, 10).cast("bigint")
    words = F.transform(F.sequence(F.lit(0), F.lit(BITMAP_BYTES // 8 - 1)), lambda w: four(w * 8 + 1).bitwiseOR(F.shiftleft(four(w * 8 + 5), 32)))
    return merged.select(*keys, "bucket", words.alias("words"))


def _position_words(bits: DataFrame, *keys: str) -> DataFrame:
    """The same from set positions: keys, bit."""
    bit, one = F.col("bit"), F.lit(1).cast("bigint")
    value = F.call_function("shiftleft", one, bit.bitwiseAND(F.lit(63)).bitwiseXOR(F.lit(24)).cast("int"))
    each = bits.groupBy(*keys, F.shiftright("bit", 15).alias("_b"), F.shiftright(bit.bitwiseAND(F.lit(BITMAP - 1)), 6).alias("_w")).agg(F.bit_or(value).alias("_v"))
    held = each.groupBy(*keys, (F.col("_b") + 1).alias("bucket")).agg(F.map_from_entries(F.collect_list(F.struct("_w", "_v"))).alias("_m"))
    nothing = F.lit(0).cast("bigint")
    return held.select(*keys, "bucket", F.transform(F.sequence(nothing, F.lit(BITMAP // 64 - 1).cast("bigint")), lambda w: F.coalesce(F.try_element_at("_m", w), nothing)).alias("words"))


def _whole(words: DataFrame, *keys: str) -> DataFrame:
    """keys, _words: the numbers of all buckets in a row, zeros where there is none."""
    held = words.groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct("bucket", "words"))).alias("_m"), F.max("bucket").alias("_n"))
    nothing = F.array_repeat(F.lit(0).cast("bigint"), BITMAP // 64)
    return held.select(*keys, F.flatten(F.transform(F.sequence(F.lit(1).cast("bigint"), F.col("_n").cast("bigint")), lambda b: F.coalesce(F.try_element_at("_m", b), nothing))).alias("_words"))


def _hashed(df: DataFrame) -> DataFrame:
    """df with the two numbers that the positions of a fingerprint are made of: read from its digits once a row, not once a position."""
    return df.withColumn("_h1", digits(F.col("fp"), 1)).withColumn("_h2", digits(F.col("fp"), 9))


def _positions(z: int | Column, j: int) -> list[Column]:
    return [(F.col("_h1") + F.col("_h2") * i) % (z if isinstance(z, Column) else F.lit(z)) for i in range(j)]


def _tested(chunks: DataFrame, words: DataFrame, z: int | Column, j: int, *keys: str, name: str = "passes") -> DataFrame:
    """chunks with whether all their bits are set in the words of their keys: a summary is one value there, so no bit of a chunk travels."""
    is_set = lambda bit: F.getbit(F.coalesce(F.get("_words", F.shiftright(bit, 6).cast("int")), F.lit(0).cast("bigint")), bit.bitwiseAND(F.lit(63)).bitwiseXOR(F.lit(24)).cast("int")) == 1
    asked = _hashed(chunks).join(_whole(words, *keys), list(keys), "left")
    return asked.withColumn(name, reduce(lambda a, b: a & b, map(is_set, _positions(z, j)))).drop("_words", "_h1", "_h2")


def passing(chunks: DataFrame, merged: DataFrame, z: int | Column, j: int) -> DataFrame:
    """chunks (vm_id, fp, ...) with passes: all their bits are set in the VM's merged summary (false where there is none)."""
    return _tested(chunks, _map_words(merged, "vm_id"), z, j, "vm_id")


# ---------------------------------------------------------------- approximate deletion


def fast_delete(victims: DataFrame, summaries: DataFrame, sizes: DataFrame, j: int, *kept: str) -> DataFrame:
    """vm_id, fp, chunk_bytes, passes (and other columns of the victims): the private chunks of the victims' recipes against the stored summaries (vm_id, version, bucket, bits)
    of the versions that stay.

    Reads nothing else: no live recipe, no chunk table. What doesn't pass is freed at once; what passes may be in use, or leaks until the next repair.
    """
    gone = lives(victims, *kept).join(sizes.select("vm_id", "z"), "vm_id")
    return passing(gone, merge_summaries(summaries), F.col("z"), j).select("vm_id", "fp", "chunk_bytes", "passes", *kept)


def judged(tested: DataFrame, live: DataFrame) -> DataFrame:
    """tested with is_dead, the truth by the live recipes: for measures only, deletion never asks for it."""
    used = private(live).select("vm_id", "fp").distinct().withColumn("_used", F.lit(True))
    return tested.join(used, ["vm_id", "fp"], "left").select("vm_id", "fp", "chunk_bytes", F.col("_used").isNull().alias("is_dead"), "passes")


def delete_batch(recipe: DataFrame, z: int, j: int, victims: list[int], method: str = "positions") -> DataFrame:
    """vm_id, fp, chunk_bytes, is_dead, passes: one z for all VMs, summaries made on the spot from the recipes (an experiment, not the service's way), and the truth."""
    dead = F.array(*[F.lit(v) for v in victims]).cast("array<int>")
    own = lives(recipe).withColumn("versions", F.col("versions").cast("array<int>")).withColumn("is_dead", F.size(F.array_except("versions", dead)) == 0)
    gone, live = own.filter(F.arrays_overlap("versions", dead)), own.filter(~F.col("is_dead")).withColumn("versions", F.array_except("versions", dead)).withColumn("hot", F.lit(False))
    if method == "bitmap":
        tested = passing(gone, merge_summaries(summarise(live, z, j)), z, j)
    else:
        bits = _hashed(live).select("vm_id", F.explode(F.array(*_positions(z, j))).alias("bit"))
        tested = _tested(gone, _position_words(bits, "vm_id"), z, j, "vm_id")
    return tested.select("vm_id", "fp", "chunk_bytes", "is_dead", "passes")


def delete_sequence(recipe: DataFrame, z: int | Column, j: int, deletions: int, newest_first: bool = False, summaries: DataFrame | None = None) -> DataFrame:
    """vm_id, fp, chunk_bytes, died, leaked for `deletions` versions deleted one by one, the oldest (or the newest) first. z may be a column of recipe.

    A chunk dies with the last version left that has it; it leaks if each of its bits is also set by a chunk that lives longer, which is one of a version that stays.
    So one pass over last versions decides all deletions: no loop. died: the number of the deletion. summaries: stored ones of all versions (vm_id, version, bucket, bits),
    with the same z and j; where there are none, what longer lives set is found from the chunks.
    """
    size = z if isinstance(z, Column) else F.lit(z)
    own = lives(recipe.withColumn("_z", size), "_z")
    ends = own.agg(F.min(F.array_min("versions")).alias("_low"), F.max(F.array_max("versions")).alias("_top"))
    turned = lambda v: F.col("_top") + 1 - v
    died = turned(F.array_min("versions")) if newest_first else F.array_max("versions")  # the newest first: the same with versions counted from the end
    last = own.crossJoin(F.broadcast(ends)).select("vm_id", "fp", "chunk_bytes", "_z", died.cast("int").alias("died"), (F.lit(1) if newest_first else F.col("_low")).alias("_low"))
    if summaries is None:
        bits = _hashed(last).select("vm_id", "died", "_low", F.explode(F.array(*_positions(F.col("_z"), j))).alias("bit"))
        until = bits.groupBy("vm_id", "bit").agg(F.max("died").alias("_until"), F.max("_low").alias("_low")).filter("_until > _low")
        words = _position_words(until.select("vm_id", "bit", F.explode(F.sequence("_low", F.least(F.col("_until") - 1, F.greatest("_low", F.lit(deletions))))).alias("died")), "vm_id", "died")
    else:
        version = turned(F.col("version")) if newest_first else F.col("version")
        kept = summaries.crossJoin(F.broadcast(ends)).select("vm_id", "bucket", version.cast("int").alias("died"), F.lit(1).alias("_kind"), "bits")
        low = F.lit(1) if newest_first else F.col("_low")
        asked = summaries.select("vm_id", "bucket").distinct().crossJoin(F.broadcast(ends)).select("vm_id", "bucket", F.explode(F.sequence(low.cast("int"), F.greatest(low.cast("int"), F.lit(deletions)))).alias("died"), F.lit(0).alias("_kind"), F.unhex(F.lit("00")).alias("bits"))
        stay = Window.partitionBy("vm_id", "bucket").orderBy(F.desc("died"), "_kind").rowsBetween(Window.unboundedPreceding, 0)
        words = _map_words(kept.unionByName(asked).withColumn("bits", F.bitmap_or_agg("bits").over(stay)).filter("_kind = 0"), "vm_id", "died")
    return _tested(last.filter(F.col("died") <= deletions), words, F.col("_z"), j, "vm_id", "died", name="leaked").select("vm_id", "fp", "chunk_bytes", "died", "leaked")


def delete_sliding(runs: DataFrame, z: int | Column, j: int, live: int, top: int) -> DataFrame:
    """vm_id, fp, chunk_bytes, died, leaked where one version is created and one deleted a day: version v goes when v + live exists, the last one being `top`.

    runs: vm_id, fp, first, last, chunk_bytes: stretches of versions that hold a private chunk, so no row is spread over its versions. z may be a column of runs.
    Deleting v tests against versions v+1 .. v+live. A bit is set in one of these if a stretch with this bit begins by v+live and ends after v: of the stretches
    that begin by then, the latest end decides, so one window over (VM, bit) answers all deletions.
    """
    size = z if isinstance(z, Column) else F.lit(z)
    held = runs.withColumn("_z", size)
    dying = held.groupBy("vm_id", "fp").agg(F.max("last").alias("died"), F.max("chunk_bytes").alias("chunk_bytes"), F.max("_z").alias("_z")).filter(F.col("died") + live <= top)
    bits = F.explode(bloom_bits(F.col("fp"), F.col("_z"), j)).alias("bit")
    nothing = F.lit(None)
    sets = held.select("vm_id", bits, F.col("first").alias("at"), F.lit(0).alias("asks"), F.col("last").alias("until"), nothing.cast("string").alias("fp"), nothing.cast("int").alias("died"))
    asks = dying.select("vm_id", bits, (F.col("died") + live).cast("int").alias("at"), F.lit(1).alias("asks"), nothing.cast("int").alias("until"), "fp", "died")
    until = F.max("until").over(Window.partitionBy("vm_id", "bit").orderBy("at", "asks").rowsBetween(Window.unboundedPreceding, 0))
    answered = sets.unionByName(asks).withColumn("_until", until).filter("asks = 1")
    verdict = answered.groupBy("vm_id", "fp").agg(F.bool_and(F.coalesce(F.col("_until") > F.col("died"), F.lit(False))).alias("leaked"))
    return dying.drop("_z").join(verdict, ["vm_id", "fp"])


def leak_by_deletion(fates: DataFrame, recipe: DataFrame, deletions: list[int]) -> DataFrame:
    """n, leaked_chunks, leaked_bytes, private_bytes, leak_ratio (of all bytes) and vm_mean_ratio (averaged over VMs) after n deletions."""
    total = lives(recipe).groupBy("vm_id").agg(F.sum("chunk_bytes").alias("own_bytes"))
    steps = fates.filter("leaked").groupBy("vm_id", "died").agg(F.count("*").alias("c"), F.sum("chunk_bytes").alias("b"))
    wanted = total.withColumn("n", F.explode(F.array(*[F.lit(n) for n in deletions])))
    each = wanted.join(steps, (wanted["vm_id"] == steps["vm_id"]) & (F.col("died") <= F.col("n")), "left").groupBy(wanted["vm_id"], "n", "own_bytes").agg(F.coalesce(F.sum("c"), F.lit(0)).alias("c"), F.coalesce(F.sum("b"), F.lit(0)).alias("b"))
    summed = each.groupBy("n").agg(F.sum("c").alias("leaked_chunks"), F.sum("b").alias("leaked_bytes"), F.sum("own_bytes").alias("private_bytes"), F.avg(F.col("b") / F.col("own_bytes")).alias("vm_mean_ratio"))
    return summed.withColumn("leak_ratio", F.round(F.col("leaked_bytes") / F.col("private_bytes"), 9))


# ---------------------------------------------------------------- exact methods


def stored_private(recipe: DataFrame) -> DataFrame:
    return lives(recipe).drop("versions")


def repair_leaks(stored: DataFrame, recipe: DataFrame, live: list[int]) -> DataFrame:
    """Stored private chunks that no live recipe of their own VM lists: an anti join inside each VM."""
    used = private(recipe).filter(F.col("version").isin(live)).select("vm_id", "fp").distinct()
    return stored.join(used, ["vm_id", "fp"], "left_anti")


local_exact = repair_leaks


def owner() -> Column:
    """Whose table a chunk is in: its VM's, or the shared one (-1)."""
    return F.when(F.col("hot"), F.lit(-1)).otherwise(F.col("vm_id")).cast("bigint").alias("owner")


def chunk_table(recipe: DataFrame) -> DataFrame:
    """owner, fp, chunk_bytes: a VM's own chunks as they are where they have one row each; those of the shared pool meet."""
    rows = recipe.select(owner(), "fp", "chunk_bytes", "hot")
    pooled = lambda x: x.groupBy("owner", "fp").agg(F.max("chunk_bytes").alias("chunk_bytes"))
    if "versions" not in recipe.columns:
        return pooled(rows)
    return rows.filter("not hot").drop("hot").union(pooled(rows.filter("hot")))


def marks_of(recipe: DataFrame, block: int) -> DataFrame:
    """grp, owner, fp: what the snapshots of each block of versions use."""
    if "versions" not in recipe.columns:
        return grouped(recipe, block).select("grp", owner(), "fp").distinct()
    groups = F.array_distinct(F.transform("versions", lambda v: F.floor((v - 1) / block).cast("int")))
    rows = recipe.select(F.explode(groups).alias("grp"), owner(), "fp", "hot")
    return rows.filter("not hot").drop("hot").union(rows.filter("hot").drop("hot").distinct())


def _one_phase(chunks: DataFrame, recipes: DataFrame, marks: DataFrame | None, phase: int, phases: int) -> DataFrame:
    """One row: phase, rows_read and marks_read (all rows of the recipes and of the kept marks), rows_held (this phase's part of the chunk table), freed_chunks, freed_bytes.

    Rows of other phases are read and counted, but only those of this phase are moved.
    """
    mine = sweep_phase(F.col("fp"), phases) == phase
    one = F.lit(1).cast("bigint")
    rows = recipes.select(owner(), "fp", references(recipes).alias("_r")).withColumn("_n", F.col("_r"))
    if marks is not None:
        rows = rows.union(marks.select("owner", "fp", one - 1, one))
    rows = packed(rows.withColumn("owner", F.when(mine, F.col("owner"))).withColumn("fp", F.when(mine, F.col("fp"))))
    used = rows.groupBy("owner", "fp").agg(F.sum("_r").alias("_r"), F.sum("_n").alias("_n"))
    both = packed(chunks.filter(mine)).withColumn("_held", F.lit(1)).join(used, ["owner", "fp"], "full_outer")
    dead = F.col("_n").isNull()
    every = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("bigint")
    return both.agg(every("_r").alias("rows_read"), every(F.col("_n") - F.col("_r")).alias("marks_read"), F.count("_held").alias("rows_held"), F.count_if(dead).alias("freed_chunks"), every(F.when(dead, F.col("chunk_bytes"))).alias("freed_bytes")).select(F.lit(phase).alias("phase"), "*")


def mark_sweep(chunks: DataFrame, recipes: DataFrame, phases: int = 1, ended: Callable[[DataFrame], DataFrame] = lambda x: x) -> DataFrame:
    """Plain mark and sweep of the whole cluster: phase, rows_read, marks_read, rows_held, freed_chunks, freed_bytes.

    chunks: owner, fp, chunk_bytes; recipes: those of all live snapshots. A phase holds one part of the chunk table and reads all recipes again, whatever VM they are of.
    ended: what is done with the row of a phase; one that writes it ends the phase before the next begins, so that what a phase shuffles is not held with that of others.
    """
    return reduce(DataFrame.union, [ended(_one_phase(chunks, recipes, None, i, phases)) for i in range(phases)])


def grouped(recipe: DataFrame, block: int) -> DataFrame:
    """recipe with grp: the block of versions that a snapshot belongs to."""
    return recipe.withColumn("grp", F.floor((F.col("version") - 1) / block).cast("int"))


def grouped_sweep(chunks: DataFrame, changed: DataFrame, marks: DataFrame, phases: int = 1, ended: Callable[[DataFrame], DataFrame] = lambda x: x) -> DataFrame:
    """The same where groups of snapshots keep what they use: recipes are read only of the groups that changed since (`changed`: their live ones), of the others the kept marks."""
    return reduce(DataFrame.union, [ended(_one_phase(chunks, changed, marks, i, phases)) for i in range(phases)])


def local_sweep(chunks: DataFrame, recipes: DataFrame) -> DataFrame:
    """owner, rows_read, rows_held, freed_chunks, freed_bytes: each VM marks its own private chunks by its own live recipes, once. Shared chunks take no part."""
    used = packed(private(recipes).select(owner(), "fp", references(recipes).alias("_n")))
    if "versions" not in recipes.columns:
        used = used.groupBy("owner", "fp").agg(F.sum("_n").alias("_n"))
    both = packed(chunks.filter("owner >= 0")).withColumn("_held", F.lit(1)).join(used, ["owner", "fp"], "full_outer")
    dead = F.col("_n").isNull()
    every = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("bigint")
    return both.groupBy("owner").agg(every("_n").alias("rows_read"), F.count("_held").alias("rows_held"), F.count_if(dead).alias("freed_chunks"), every(F.when(dead, F.col("chunk_bytes"))).alias("freed_bytes"))


def refcount(recipe: DataFrame, live: list[int]) -> DataFrame:
    """owner, fp, refs, chunk_bytes: exact reference counts, zero for what can go."""
    return recipe.groupBy(owner(), "fp").agg(F.count_if(F.col("version").isin(live)).alias("refs"), F.max("chunk_bytes").alias("chunk_bytes"))


def sweep_popular(recipe: DataFrame, live: list[int]) -> DataFrame:
    """fp of shared chunks that no live version of any VM uses: counted part by part of the index, long after the deletions."""
    return recipe.filter("hot").groupBy("fp").agg(F.count_if(F.col("version").isin(live)).alias("refs"), F.max("chunk_bytes").alias("chunk_bytes")).filter("refs = 0")


def victims_keep_last(snapshots: DataFrame, keep: int) -> DataFrame:
    n = F.row_number().over(Window.partitionBy("vm_id").orderBy(F.desc("version")))
    return snapshots.withColumn("_n", n).filter(F.col("_n") > keep).drop("_n")


def victims_by_label(snapshots: DataFrame, keep: dict[str, int]) -> DataFrame:
    """Of each VM and label (a column) the newest so many stay; labels that are not named keep none, null labels are never victims."""
    n = F.row_number().over(Window.partitionBy("vm_id", "label").orderBy(F.desc("version")))
    kept = F.coalesce(reduce(lambda a, x: a.when(F.col("label") == x[0], F.lit(x[1])), keep.items(), F.when(F.lit(False), F.lit(0))), F.lit(0))
    return snapshots.withColumn("_n", n).filter(F.col("label").isNotNull() & (F.col("_n") > kept)).drop("_n")


def usage_after(before: DataFrame, freed: DataFrame) -> DataFrame:
    """vm_id, bytes_before, bytes_freed, bytes_after: storage accounts right after a deletion."""
    b = before.groupBy("vm_id").agg(F.sum("chunk_bytes").alias("bytes_before"))
    f = freed.groupBy("vm_id").agg(F.sum("chunk_bytes").alias("bytes_freed"))
    return b.join(f, "vm_id", "full_outer").select("vm_id", F.coalesce("bytes_before", F.lit(0)).alias("bytes_before"), F.coalesce("bytes_freed", F.lit(0)).alias("bytes_freed"), (F.coalesce("bytes_before", F.lit(0)) - F.coalesce("bytes_freed", F.lit(0))).alias("bytes_after"))


def deferred_accounting(fates: DataFrame, sweep_every: int) -> DataFrame:
    """deletion, dead_bytes, days_late, byte_days: what users pay while dead chunks wait for the next sweep (none under immediate deletion)."""
    dead = fates.groupBy("died").agg(F.sum("chunk_bytes").alias("dead_bytes"))
    late = (F.ceil(F.col("died") / F.lit(sweep_every)) * sweep_every - F.col("died")).cast("bigint")
    return dead.select(F.col("died").alias("deletion"), "dead_bytes", late.alias("days_late"), (F.col("dead_bytes") * late).alias("byte_days"))


def restore_check(pieces: DataFrame, originals: DataFrame) -> DataFrame:
    """key, built, ok: the digest of the text put together again from its pieces by recipe order, and whether it is the original's."""
    built = pieces.groupBy("key").agg(F.sha1(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "piece"))), lambda x: x["piece"]), "").cast("binary")).alias("built"))
    whole = F.coalesce("built", F.sha1(F.lit("").cast("binary")))
    return originals.join(built, "key", "left").select("key", whole.alias("built"), (whole == F.col("original")).alias("ok"))
