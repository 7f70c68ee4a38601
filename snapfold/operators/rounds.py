"""Multi-round asynchronous collaboration: who is backed up in which round, what is asked of whom, and what becomes of the answers."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .dedup import place, probe


def assign(fleet: DataFrame, k: int, order: str = "small_first", balance: str = "count") -> DataFrame:
    """fleet with round_no (1..k): the VMs of a machine, small ones first, dealt into k batches of even number or even bytes."""
    ways = {"small_first": ["vm_bytes", "vm_id"], "large_first": [F.desc("vm_bytes"), F.col("vm_id")], "fifo": ["vm_id"]}
    w = Window.partitionBy("machine_id").orderBy(*ways[order])
    if balance == "count":
        return fleet.withColumn("round_no", F.ntile(k).over(w))
    total = F.sum("vm_bytes").over(Window.partitionBy("machine_id"))
    done = F.sum("vm_bytes").over(w.rowsBetween(Window.unboundedPreceding, 0))
    return fleet.withColumn("round_no", F.greatest(F.lit(1), F.ceil(done * k / total)).cast("int"))


def split_large(fleet: DataFrame, limit: float = 1.0) -> DataFrame:
    """vm_id, sub_vm, machine_id, slice_bytes: VMs beyond limit times the mean are cut into slices of the mean size; the last is the rest."""
    mean = fleet.agg(F.floor(F.avg("vm_bytes")).cast("bigint").alias("_mean"))
    sized = fleet.crossJoin(F.broadcast(mean))
    n = F.when(F.col("vm_bytes") > F.col("_mean") * F.lit(float(limit)), F.ceil(F.col("vm_bytes") / F.col("_mean"))).otherwise(1).cast("int")
    cut = sized.withColumn("_n", n).withColumn("sub_vm", F.explode(F.sequence(F.lit(0), F.col("_n") - 1)))
    size = F.when(F.col("_n") == 1, F.col("vm_bytes")).otherwise(F.least(F.col("_mean"), F.col("vm_bytes") - F.col("_mean") * F.col("sub_vm")))
    return cut.select("vm_id", "sub_vm", "machine_id", size.cast("bigint").alias("slice_bytes"))


def append_recipes(parts: DataFrame) -> DataFrame:
    """vm_id, n, recipe_fp: the slices' references put one behind the other, as the digest of the slices' digests. No row is larger than a slice, which is a mean VM's size."""
    slices = parts.groupBy("vm_id", "sub_vm").agg(F.count("*").alias("n"), F.array_sort(F.collect_list(F.struct("pos", "fp"))).alias("_all"))
    digests = slices.select("vm_id", "sub_vm", "n", F.sha1(F.array_join(F.transform("_all", lambda x: x["fp"]), "").cast("binary")).alias("_d"))
    listed = digests.groupBy("vm_id").agg(F.sum("n").alias("n"), F.array_sort(F.collect_list(F.struct("sub_vm", "_d"))).alias("_s"))
    return listed.select("vm_id", "n", F.sha1(F.array_join(F.transform("_s", lambda x: x["_d"]), "").cast("binary")).alias("recipe_fp"))


def renumber(parts: DataFrame) -> DataFrame:
    """parts with position: the place in the whole VM, without gathering a VM's references in one row."""
    sizes = parts.groupBy("vm_id", "sub_vm").agg(F.count("*").alias("_n"))
    starts = sizes.withColumn("_start", F.coalesce(F.sum("_n").over(Window.partitionBy("vm_id").orderBy("sub_vm").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("_n")
    own = F.row_number().over(Window.partitionBy("vm_id", "sub_vm").orderBy("pos")) - 1
    return parts.withColumn("_own", own).join(starts, ["vm_id", "sub_vm"]).withColumn("position", F.col("_start") + F.col("_own")).drop("_own", "_start")


def requests(undetermined: DataFrame, scheduled: DataFrame, p: int, q: int) -> DataFrame:
    """One request for each (vm, fp): its round, source machine, home machine and slot."""
    asked = undetermined.groupBy("vm_id", "fp").agg(F.min("pos").alias("pos"), F.max("chunk_bytes").alias("chunk_bytes"))
    return place(asked.join(scheduled.select("vm_id", F.col("machine_id").alias("src_machine"), "round_no"), "vm_id"), p, q)


def compare_round(asked: DataFrame, index: DataFrame, round_no: int) -> DataFrame:
    """Answers of one round, slot by slot.

    Entries and requests are dealt by (home machine, slot), so a slot is in one task with all that is asked of it; a task sorts by slot and fingerprint and goes through its slots
    in turn. What it holds is the rows of one fingerprint: neither the index nor a slot has to fit in memory, whatever q is.
    """
    here = asked.filter(F.col("round_no") == round_no)
    entries = index.select("fp", "home_machine", "slot").withColumn("_entry", F.lit(True))
    both = here.withColumn("_entry", F.lit(False)).unionByName(entries, allowMissingColumns=True).repartition("home_machine", "slot")
    hit = F.max("_entry").over(Window.partitionBy("home_machine", "slot", "fp"))
    return both.withColumn("is_dup", hit).filter(~F.col("_entry")).drop("_entry")


def answer(asked: DataFrame, index: DataFrame, mode: str = "never") -> DataFrame:
    """Answers of all rounds in one plan. New fingerprints that qualify (`popular` true) enter the index

    never; after their round (all who asked in it are unique); or at once (only the first who asked is).
    """
    probed = asked.join(index.select("fp").distinct().withColumn("_hit", F.lit(True)), "fp", "left").withColumn("_hit", F.coalesce("_hit", F.lit(False)))
    if mode == "never":
        return probed.withColumn("is_dup", F.col("_hit")).drop("_hit")
    w = Window.partitionBy("fp")
    if mode == "after_round":
        earlier = F.min("round_no").over(w) < F.col("round_no")
    elif mode == "immediate":
        earlier = F.row_number().over(w.orderBy("round_no", "vm_id", "pos")) > 1
    else:
        raise ValueError(f"unknown mode {mode!r}")
    return probed.withColumn("is_dup", F.col("_hit") | (F.col("popular") & earlier)).drop("_hit")


def accumulate(asked: DataFrame, answers: DataFrame) -> DataFrame:
    """vm_id, asked, answered, duplicates, is_ready: a VM is ready when all its requests have been answered."""
    got = answers.select("vm_id", "fp", "is_dup")
    both = asked.select("vm_id", "fp").join(got, ["vm_id", "fp"], "left")
    done = F.count("is_dup")
    return both.groupBy("vm_id").agg(F.count("*").alias("asked"), done.alias("answered"), F.count_if(F.col("is_dup")).alias("duplicates"), (done == F.count("*")).alias("is_ready"))


def ship(chunks: DataFrame, answers: DataFrame) -> DataFrame:
    """What travels: the first chunk of every (vm, fp) that isn't answered as a duplicate."""
    dup = answers.filter("is_dup").select("vm_id", "fp").distinct()
    return chunks.groupBy("vm_id", "fp").agg(F.max("chunk_bytes").alias("chunk_bytes")).join(dup, ["vm_id", "fp"], "left_anti")


def is_late(deadline_s: int) -> Column:
    """No answer by the deadline."""
    return F.col("delay_s").isNull() | (F.col("delay_s") > deadline_s)


def apply_timeout(asked: DataFrame, deadline_s: int) -> DataFrame:
    """asked (vm_id, fp, asked_at, delay_s, is_dup) with status: duplicate, unique or assumed_unique: without an answer by the deadline a chunk counts as unique."""
    base = F.when(F.col("is_dup"), "duplicate").otherwise("unique")
    return asked.withColumn("status", F.when(is_late(deadline_s), "assumed_unique").otherwise(base))


def reassign(asked: DataFrame, index: DataFrame, deadline_s: int, p: int) -> DataFrame:
    """The same where late requests move to the next machine, which detects anew: it probes the index as it is now and throws a late first answer away.

    status: duplicate, unique, reassigned_duplicate, reassigned_unique; home_machine is the one that answered. Only late requests are probed.
    """
    timed = asked.withColumn("_late", is_late(deadline_s))
    moved = timed.filter("_late").drop("is_dup").withColumn("home_machine", ((F.col("home_machine") + 1) % p).cast("int"))
    every = timed.filter("not _late").unionByName(probe(moved, index))
    base = F.when(F.col("is_dup"), "duplicate").otherwise("unique")
    return every.withColumn("status", F.when(F.col("_late"), F.concat(F.lit("reassigned_"), base)).otherwise(base)).drop("_late")


def stragglers(times: DataFrame, factor: float = 1.5) -> DataFrame:
    """machine_id, round_no, seconds, median_seconds of the machines slower than factor times their round's median."""
    mid = times.groupBy("round_no").agg(F.expr("percentile(seconds, 0.5)").alias("median_seconds"))
    return times.join(F.broadcast(mid), "round_no").filter(F.col("seconds") > F.col("median_seconds") * factor)


def run(asked: DataFrame, index: DataFrame, k: int, shared: str, mode: str = "never") -> DataFrame:
    """The driver's loop: k rounds, each ends in a table in the shared folder, so lineage and lost executors cost one round at most."""
    spark, out, known = asked.sparkSession, [], index.select("fp", "home_machine", "slot")
    for r in range(1, k + 1):
        got = compare_round(asked, known, r)
        if mode == "immediate":
            got = got.withColumn("_n", F.row_number().over(Window.partitionBy("fp").orderBy("vm_id", "pos"))).withColumn("is_dup", F.col("is_dup") | (F.col("popular") & (F.col("_n") > 1))).drop("_n")
        path = f"{shared}/round-{r}-{uuid.uuid4().hex}"
        got.write.parquet(path)
        done = spark.read.schema(got.schema).parquet(path)
        out.append(done)
        if mode != "never":
            known = known.union(done.filter("popular and not is_dup").select("fp", "home_machine", "slot")).distinct()
    every = out[0]
    for x in out[1:]:
        every = every.unionByName(x)
    return every


def global_sweep(stored: DataFrame) -> DataFrame:
    """stored (owner_vm, fp, chunk_bytes) with keeper: the copy that stays of each fingerprint; the shared one (-1), else the least owner's."""
    return stored.withColumn("keeper", F.min("owner_vm").over(Window.partitionBy("fp"))).withColumn("freed", F.col("keeper") != F.col("owner_vm"))


def global_cleanup(stored: DataFrame) -> DataFrame:
    """fp, keeper, copies, freed_bytes of the fingerprints stored more than once, by one partial aggregation."""
    return stored.groupBy("fp").agg(F.min("owner_vm").alias("keeper"), F.count("*").alias("copies"), (F.sum("chunk_bytes") - F.max("chunk_bytes")).alias("freed_bytes")).filter("copies > 1")


def rewrite_recipes(recipes: DataFrame, stored: DataFrame) -> DataFrame:
    """recipes (vm_id, ..., fp) with stored_at, the owner of the copy that stays after the cleanup, and is_moved: the reference pointed to a copy that goes.

    Before it, a reference points to its own VM's copy if there is one, else to the shared one (-1).
    """
    swept = global_sweep(stored)
    own = swept.select(F.col("owner_vm").alias("vm_id"), "fp", F.col("freed").alias("_freed"))
    keepers = swept.groupBy("fp").agg(F.min("keeper").alias("stored_at"))
    found = recipes.join(own, ["vm_id", "fp"], "left").join(keepers, "fp")
    return found.withColumn("is_moved", F.coalesce("_freed", F.lit(False))).drop("_freed")
