"""A generated topology as a Python data source: spark.read.format('graphplace_topology').option('k', ...)."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Pod(InputPartition):
    def __init__(self, k: int, pod: int):
        self.k, self.pod = k, pod


class TopologySource(DataSource):
    """Servers of pod_clos(k), one partition a pod."""

    @classmethod
    def name(cls) -> str:
        return "graphplace_topology"

    def schema(self) -> str:
        return "node_id long, pod int, cpu_cap long"

    def reader(self, schema):
        return PodReader(int(self.options.get("k", "4")))


class PodReader(DataSourceReader):
    def __init__(self, k: int):
        self.k = k

    def partitions(self):
        return [Pod(self.k, p) for p in range(self.k)]

    def read(self, partition):
        per = (partition.k // 2) ** 2
        for i in range(per):
            yield partition.pod * per + i, partition.pod, 20
