"""Simulated backups of a fleet: when each VM is done under each scheme. Windows over the fleet; nothing loops.

A VM's work is its dirty bytes; a machine reads `rate` bytes a second. Times are in hours.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import rounds


@dataclass(frozen=True)
class Setting:
    #: Mean dirty bytes of a VM, to which a fleet is scaled; bytes a second a machine may read; share of the mean machine's dirty bytes that one pass over its index costs.
    mean_bytes: float = 9.6e9
    rate: float = 60e6
    index_share: float = 0.042


def scaled(fleet: DataFrame, s: Setting = Setting()) -> DataFrame:
    """fleet with hours: time to read a VM's dirty bytes once, the mean VM being s.mean_bytes."""
    mean = fleet.agg(F.avg("vm_bytes").alias("_mean"))
    return fleet.crossJoin(F.broadcast(mean)).withColumn("hours", F.col("vm_bytes") / F.col("_mean") * F.lit(s.mean_bytes / s.rate / 3600)).drop("_mean")


def dirty_only(fleet: DataFrame, s: Setting = Setting()) -> DataFrame:
    """scheme, span, per_vm: VMs of a machine one after the other; a VM's time counts from its own start."""
    v = scaled(fleet, s)
    span = v.groupBy("machine_id").agg(F.sum("hours").alias("_h")).agg(F.max("_h").alias("span"))
    return v.agg(F.avg("hours").alias("per_vm")).crossJoin(span).select(F.lit("dirty").alias("scheme"), "span", "per_vm")


def synchronous(fleet: DataFrame, s: Setting = Setting(), barrier: str = "wave") -> DataFrame:
    """Data is read twice and all machines wait for each other; every VM is done when the job is.

    barrier 'stage': once for a whole pass; 'wave': machines take their i-th VM (by vm_id) together; 'worst': each wave lasts as long as the largest VM.
    """
    v = scaled(fleet, s)
    if barrier == "stage":
        span = v.groupBy("machine_id").agg(F.sum("hours").alias("_h")).agg((F.max("_h") * 2).alias("span"))
    else:
        waves = v.withColumn("_i", F.row_number().over(Window.partitionBy("machine_id").orderBy("vm_id")))
        if barrier == "wave":
            span = waves.groupBy("_i").agg(F.max("hours").alias("_h")).agg((F.sum("_h") * 2).alias("span"))
        else:
            span = waves.agg((F.max("_i") * F.max("hours") * 2).alias("span"))
    return span.select(F.lit(f"synchronous_{barrier}").alias("scheme"), "span", F.col("span").alias("per_vm"))


def collaborative(fleet: DataFrame, k: int, s: Setting = Setting(), order: str = "small_first", split: bool = True) -> DataFrame:
    """scheme, k, span, per_vm, since_start: k rounds a machine, each reads its batch twice and its index once.

    per_vm counts from the round before a VM's first to its last; since_start from the job's start.
    """
    v = scaled(fleet, s)
    per_byte = F.col("hours") / F.col("vm_bytes")
    if split:
        # large VMs in slices; the last round of any slice ends its VM
        one = v.select("vm_id", per_byte.alias("_per"))
        slices = rounds.split_large(fleet).join(one, "vm_id").select("vm_id", "sub_vm", "machine_id", F.col("slice_bytes").alias("vm_bytes"), (F.col("slice_bytes") * F.col("_per")).alias("hours"))
    else:
        slices = v.withColumn("sub_vm", F.lit(0))
    # the slices of a VM stay together: it counts with its largest slice
    slices = slices.withColumn("_lead", F.max("vm_bytes").over(Window.partitionBy("vm_id")))
    by = {"small_first": [F.col("_lead"), F.col("vm_id"), F.col("sub_vm")], "large_first": [F.desc("_lead"), F.col("vm_id"), F.col("sub_vm")], "fifo": [F.col("vm_id"), F.col("sub_vm")]}[order]
    dealt = slices.withColumn("round_no", F.ntile(k).over(Window.partitionBy("machine_id").orderBy(*by)))
    mean_machine = dealt.agg((F.sum("hours") / F.countDistinct("machine_id") * F.lit(s.index_share)).alias("_c"))
    work = dealt.groupBy("machine_id", "round_no").agg((F.sum("hours") * 2).alias("_w")).crossJoin(F.broadcast(mean_machine)).withColumn("_w", F.col("_w") + F.col("_c"))
    run = Window.partitionBy("machine_id").orderBy("round_no").rowsBetween(Window.unboundedPreceding, 0)
    ends = work.withColumn("ends", F.sum("_w").over(run)).withColumn("begins", F.col("ends") - F.col("_w")).select("machine_id", "round_no", "begins", "ends")
    vms = dealt.join(ends, ["machine_id", "round_no"]).groupBy("vm_id").agg((F.max("ends") - F.min("begins")).alias("_own"), F.max("ends").alias("_end"))
    return vms.agg(F.max("_end").alias("span"), F.avg("_own").alias("per_vm"), F.avg("_end").alias("since_start")).select(F.lit("collaborative").alias("scheme"), F.lit(k).alias("k"), "span", "per_vm", "since_start")
