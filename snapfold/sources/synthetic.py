"""A data source of synthetic fleets: VM sizes by a power law, made partition by partition on the executors.

spark.dataSource.register(FleetSource); spark.read.format("synthetic_fleet").option("vms", 2500).option("skew", 1.87).option("machines", 100).load()
"""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Stretch(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class FleetReader(DataSourceReader):
    def __init__(self, vms: int, power: float, machines: int, mean: float, parts: int):
        self.vms, self.power, self.machines, self.mean, self.parts = vms, power, machines, mean, parts

    def partitions(self):
        step = -(-self.vms // self.parts)
        return [Stretch(lo, min(lo + step, self.vms)) for lo in range(0, self.vms, step)]

    def read(self, partition):
        # rank r of n has a size in proportion to (r / n) ** (1 / power - 1): the density that the derived fleets have
        for vm in range(partition.first, partition.last):
            share = ((vm + 1) / self.vms) ** (1 / self.power - 1) / self.power
            yield vm, vm % self.machines, int(self.mean * share)


class FleetSource(DataSource):
    @classmethod
    def name(cls):
        return "synthetic_fleet"

    def schema(self):
        return "vm_id bigint, machine_id int, vm_bytes bigint"

    def reader(self, schema):
        o = self.options
        return FleetReader(int(o.get("vms", 2500)), float(o.get("skew", 1.87)), int(o.get("machines", 100)), float(o.get("mean", 40e9)), int(o.get("parts", 8)))
