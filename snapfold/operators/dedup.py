"""Source-side deduplication: dirty segments, chunking, inner-VM and cross-VM stages, the popular set and its index."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.fingerprint import fingerprint, home_machine, local_slot
from ..sources.sinks import overwrite_partitions, staged

# ---------------------------------------------------------------- chunking


def cut_fixed(df: DataFrame, text: str, length: int) -> DataFrame:
    """df's other columns with seg_no, piece: fixed-size segments of a text; an empty or null text has none."""
    n = F.ceil(F.length(text) / F.lit(length)).cast("int")
    rows = df.filter(F.length(text) > 0).withColumn("seg_no", F.explode(F.sequence(F.lit(0), n - 1)))
    return rows.withColumn("piece", F.substring(F.col(text), F.col("seg_no") * length + 1, F.lit(length))).drop(text)


def by_delimiter(df: DataFrame, text: str, mark: str) -> DataFrame:
    """Pieces between marks (a literal, escaped by the caller for use as a pattern); empty pieces are dropped."""
    return df.select("*", F.posexplode(F.split(text, mark, -1)).alias("chunk_no", "piece")).drop(text).filter("piece <> ''")


def _gear_table() -> np.ndarray:
    """256 pseudo-random words by a linear congruential rule."""
    x, out = 0x9E3779B97F4A7C15, []
    for _ in range(256):
        x = (x * 6364136223846793005 + 1442695040888963407) % (1 << 64)
        out.append(x >> 16)
    return np.array(out, np.uint64)


GEAR = _gear_table()


def boundaries(data: np.ndarray, least: int, average: int, most: int, width: int = 32) -> list[int]:
    """Ends of content-defined chunks: places where a hash of the last `width` bytes is 0 modulo the average (a power of two), within [least, most]."""
    n = len(data)
    if n == 0:
        return []
    g = GEAR[data]
    rolled = np.zeros(n, np.uint64)
    for k in range(min(width, n)):  # sum of shifted table words: depends on the last `width` bytes only
        rolled[k:] += g[: n - k] << np.uint64(k)
    hits = np.flatnonzero((rolled >> np.uint64(32)) % np.uint64(average) == 0) + 1
    ends, start = [], 0
    while start < n:
        at = int(np.searchsorted(hits, start + least))
        end = min(int(hits[at]) if at < len(hits) else n, start + most, n)
        ends.append(end)
        start = end
    return ends


def content_defined(df: DataFrame, key: list[str], text: str, least: int = 256, average: int = 1024, most: int = 4096) -> DataFrame:
    """key columns, chunk_no, start, chunk_bytes, fp of variable-size chunks. Narrow: Arrow batches, no shuffle. Only the cuts need Python; a null text has no chunks."""
    rows = df.select(*key, F.col(text).cast("binary").alias("_t")).filter("_t is not null")
    schema = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes[:-1])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                row, no, start, piece = [], [], [], []
                for i, t in enumerate(part.column(len(key)).to_pylist()):
                    begin = 0
                    for k, end in enumerate(boundaries(np.frombuffer(t, np.uint8), least, average, most)):
                        row.append(i), no.append(k), start.append(begin), piece.append(t[begin:end])
                        begin = end
                at = pa.array(row, pa.int64())
                yield pa.record_batch([*[part.column(c).take(at) for c in range(len(key))], pa.array(no, pa.int32()), pa.array(start, pa.int64()), pa.array(piece, pa.binary())], names=[*key, "chunk_no", "start", "piece"])

    cut = rows.mapInArrow(run, f"{schema}, chunk_no int, start long, piece binary")
    return cut.select(*key, "chunk_no", "start", F.octet_length("piece").cast("bigint").alias("chunk_bytes"), F.sha1("piece").alias("fp"))


# ---------------------------------------------------------------- dirty segments


def dirty_segments(segments: DataFrame, keys: list[str], version: str = "version", fp: str = "seg_fp") -> DataFrame:
    """segments with is_dirty: new, or other than the same segment of the version before. Segments that vanish have no row.

    One window over the segment's own key: any number of versions are compared in one shuffle.
    """
    w = Window.partitionBy(*keys).orderBy(version)
    before, at = F.lag(fp).over(w), F.lag(version).over(w)
    return segments.withColumn("is_dirty", ~(F.coalesce(at == F.col(version) - 1, F.lit(False)) & F.col(fp).eqNullSafe(before)))


def dirty_against(now: DataFrame, before: DataFrame, keys: list[str], fp: str = "seg_fp") -> DataFrame:
    """The same for two single versions: an outer join, none where both are bucketed by the keys."""
    old = before.select(*keys, F.col(fp).alias("_old"), F.lit(True).alias("_had"))
    return now.join(old, keys, "left").withColumn("is_dirty", ~(F.coalesce("_had", F.lit(False)) & F.col(fp).eqNullSafe(F.col("_old")))).drop("_old", "_had")


def dirty_ratio(dirty: DataFrame, by: list[str], bytes_col: str = "seg_bytes") -> DataFrame:
    total = F.sum(bytes_col)
    shipped = F.sum(F.when(F.col("is_dirty"), F.col(bytes_col)).otherwise(0))
    return dirty.groupBy(*by).agg(shipped.alias("dirty_bytes"), total.alias("all_bytes"), F.round(shipped / total, 6).alias("dirty_ratio"))


# ---------------------------------------------------------------- inner-VM stage


def undetermined(chunks: DataFrame, mode: str = "snapshot", order: tuple[str, ...] = ("version", "pos")) -> DataFrame:
    """Chunks that their own VM cannot settle: one row for each (vm, version, fp) that is new under the mode.

    snapshot: first in its snapshot; parent: also not in the version before; history: first in the VM's life.
    """
    if mode == "history":
        w = Window.partitionBy("vm_id", "fp").orderBy(*order)
        return chunks.withColumn("_n", F.row_number().over(w)).filter("_n = 1").drop("_n")
    w = Window.partitionBy("vm_id", "fp", "version").orderBy(*order)
    once = chunks.withColumn("_n", F.row_number().over(w)).filter("_n = 1").drop("_n")
    if mode == "snapshot":
        return once
    if mode == "parent":
        before = F.lag("version").over(Window.partitionBy("vm_id", "fp").orderBy("version"))
        return once.withColumn("_b", before).filter("_b is null or _b < version - 1").drop("_b")
    raise ValueError(f"unknown mode {mode!r}")


# ---------------------------------------------------------------- popular set


def popularity(chunks: DataFrame) -> DataFrame:
    """fp, ref_count, vm_count, chunk_bytes. Two partial aggregations: first by (vm, fp), so a hot fingerprint is combined before it moves."""
    per_vm = chunks.groupBy("fp", "vm_id").agg(F.count("*").alias("_r"), F.max("chunk_bytes").alias("_b"))
    return per_vm.groupBy("fp").agg(F.sum("_r").alias("ref_count"), F.count("*").alias("vm_count"), F.max("_b").alias("chunk_bytes"))


def _measure(by: str) -> str:
    return {"refs": "ref_count", "vms": "vm_count"}[by]


def select_top(counts: DataFrame, fraction: float, by: str = "refs", min_vms: int = 1) -> DataFrame:
    """The top ceil(fraction * all) fingerprints, ties by fingerprint.

    No global sort of all fingerprints: the histogram of counts (small) gives the count at the cut; all above it are in, and only
    the ones at the cut are ranked, each within its leading digits first.
    """
    n = _measure(by)
    levels = counts.groupBy(F.col(n).alias("_level")).agg(F.count("*").alias("_m"))
    total = counts.agg(F.ceil(F.count("*") * F.lit(float(fraction))).cast("bigint").alias("_k"))
    above = F.coalesce(F.sum("_m").over(Window.orderBy(F.desc("_level")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    cut = levels.withColumn("_above", above).crossJoin(F.broadcast(total)).filter("_above < _k").withColumn("_left", F.col("_k") - F.col("_above"))
    taken = counts.join(F.broadcast(cut.select("_level", "_m", "_left")), F.col(n) == F.col("_level"))
    whole = taken.filter("_m <= _left")
    tied = taken.filter("_m > _left").withColumn("_lead", F.substring("fp", 1, 3))
    leads = tied.groupBy("_lead").agg(F.count("*").alias("_c")).withColumn("_before", F.coalesce(F.sum("_c").over(Window.orderBy("_lead").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    rank = F.row_number().over(Window.partitionBy("_lead").orderBy("fp"))
    some = tied.join(F.broadcast(leads.select("_lead", "_before")), "_lead").withColumn("_rank", rank + F.col("_before")).filter("_rank <= _left")
    columns = counts.columns
    return whole.select(*columns).union(some.select(*columns)).filter(F.col("vm_count") >= min_vms)


def select_per_slot(counts: DataFrame, fraction: float, p: int, q: int, by: str = "refs") -> DataFrame:
    """The top fraction inside every index part by itself: no step sees all fingerprints."""
    n = _measure(by)
    placed = place(counts, p, q)
    w = Window.partitionBy("home_machine", "slot")
    rank = F.row_number().over(w.orderBy(F.desc(n), "fp"))
    return placed.withColumn("_rank", rank).withColumn("_k", F.ceil(F.count("*").over(w) * F.lit(float(fraction)))).filter("_rank <= _k").drop("_rank", "_k")


def select_sketch(chunks: DataFrame, k: int, max_items: int = 10_000) -> DataFrame:
    """Heavy hitters in one pass (a sketch of bounded size), then counted exactly by a semi join."""
    top = chunks.agg(F.expr(f"approx_top_k(fp, {k}, {max_items})").alias("top")).select(F.explode("top").alias("x")).select(F.col("x.item").alias("fp"))
    return popularity(chunks.join(F.broadcast(top), "fp", "left_semi"))


def seed(lines: DataFrame, text: str = "text") -> DataFrame:
    """fp of known content (a golden image) before any backup."""
    return lines.filter(F.col(text).isNotNull() & (F.col(text) != "")).select(fingerprint(F.col(text)).alias("fp")).distinct()


def refresh(old: DataFrame, new: DataFrame) -> DataFrame:
    """fp, change: kept, promoted or demoted."""
    a, b = old.select("fp", F.lit(1).alias("_o")), new.select("fp", F.lit(1).alias("_n"))
    change = F.when(F.col("_o").isNull(), "promoted").when(F.col("_n").isNull(), "demoted").otherwise("kept")
    return a.join(b, "fp", "full_outer").select("fp", change.alias("change"))


def coverage(counts: DataFrame, fractions: list[float]) -> DataFrame:
    """fraction, k, found, duplicates, efficiency: what a popular set of each size finds of all cross-VM duplicates.

    A fingerprint in n VMs has n - 1 duplicates. Every fraction comes from one histogram of VM counts: how many fingerprints, so no sort of all.
    """
    levels = counts.groupBy("vm_count").agg(F.count("*").alias("m"))
    every = levels.agg(F.sum("m").alias("c"), F.sum(F.col("m") * (F.col("vm_count") - 1)).alias("duplicates"))
    above = Window.orderBy(F.desc("vm_count")).rowsBetween(Window.unboundedPreceding, -1)
    run = levels.withColumn("_before", F.coalesce(F.sum("m").over(above), F.lit(0)))
    wanted = run.sparkSession.createDataFrame([(float(f),) for f in fractions], "fraction double")
    k = F.ceil(F.col("fraction") * F.col("c"))
    cut = wanted.crossJoin(F.broadcast(every)).withColumn("k", k.cast("bigint"))
    part = cut.crossJoin(F.broadcast(run)).withColumn("_take", F.greatest(F.lit(0), F.least(F.col("m"), F.col("k") - F.col("_before"))))
    found = part.groupBy("fraction", "k", "duplicates").agg(F.sum(F.col("_take") * (F.col("vm_count") - 1)).cast("bigint").alias("found"))
    return found.select("fraction", "k", "found", F.col("duplicates").cast("bigint").alias("duplicates"), F.round(F.col("found") / F.col("duplicates"), 6).alias("efficiency"))


# ---------------------------------------------------------------- index and cross-VM stage


def place(df: DataFrame, p: int, q: int) -> DataFrame:
    """df with home_machine and slot of each fingerprint."""
    return df.withColumn("home_machine", home_machine(F.col("fp"), p)).withColumn("slot", local_slot(F.col("fp"), q))


def touched_slots(index: DataFrame, candidates: DataFrame, p: int, q: int) -> DataFrame:
    """fp, home_machine, slot, is_new of the slots that candidates (fp) change, whole: what has to be written anew. Slots without a new fingerprint are not in it.

    index: fp, home_machine, slot.
    """
    slots = ["home_machine", "slot"]
    new = place(candidates.select("fp").distinct(), p, q).join(index.select("fp", *slots), ["fp", *slots], "left_anti")
    old = index.select("fp", *slots).join(new.select(*slots).distinct(), slots, "left_semi")
    return old.withColumn("is_new", F.lit(False)).unionByName(new.withColumn("is_new", F.lit(True))).select("fp", *slots, "is_new")


def update_index(path: str, candidates: DataFrame, p: int, q: int) -> DataFrame:
    """Absorb candidates into the index at `path`, a table in folders by home machine and slot; only the folders of touched slots are replaced. Returns the rows that were written."""
    spark = candidates.sparkSession
    made = staged(touched_slots(spark.read.parquet(path), candidates, p, q), "slots")
    overwrite_partitions(made.drop("is_new"), path, "home_machine", "slot")
    return made


def probe(requests: DataFrame, index: DataFrame, how: str = "auto") -> DataFrame:
    """requests with is_dup: the fingerprint is in the index. how: 'auto' (Spark picks by size), 'shuffle_hash' or 'merge'."""
    entries = index.select("fp").distinct().withColumn("_hit", F.lit(True))
    entries = entries if how == "auto" else entries.hint(how)
    return requests.join(entries, "fp", "left").withColumn("is_dup", F.coalesce("_hit", F.lit(False))).drop("_hit")


def full_dedup(requests: DataFrame, order: list[str]) -> DataFrame:
    """Global deduplication: the first request of each fingerprint is unique, all others are duplicates."""
    first = F.row_number().over(Window.partitionBy("fp").orderBy(*order))
    return requests.withColumn("is_dup", first > 1)


def shipped(requests: DataFrame, by: list[str] | None = None) -> DataFrame:
    kept = F.col("is_dup") == False  # noqa: E712
    aggregates = [F.count("*").alias("chunks"), F.sum(kept.cast("bigint")).alias("shipped_chunks"), F.sum(F.when(kept, F.col("chunk_bytes")).otherwise(0)).cast("bigint").alias("shipped_bytes")]
    return requests.groupBy(*by).agg(*aggregates) if by else requests.agg(*aggregates)


