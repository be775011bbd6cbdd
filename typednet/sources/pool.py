"""A Python data source that emits generated patterns: format("pattern_pool")."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class PatternPool(DataSource):
    """Options: network, n, roles, seed, revisit. One row per pattern edge."""

    @classmethod
    def name(cls):
        return "pattern_pool"

    def schema(self):
        return "pattern_id int, occ int, relation string, role_a string, role_b string, size int, diameter int, density double"

    def reader(self, schema):
        return PoolReader(self.options)


class PoolReader(DataSourceReader):
    def __init__(self, options):
        self.options = dict(options)

    def partitions(self):
        return [InputPartition(0)]

    def read(self, partition):
        from ..workload import random_patterns
        from .catalog import NETWORKS, schema_of

        o = self.options
        schema = schema_of(NETWORKS[o.get("network", "retail")]).with_reverses()
        pool = random_patterns(schema, int(o.get("n", 20)), int(o.get("roles", 5)), int(o.get("seed", 1)), o.get("revisit", "true") == "true")
        for i, p in enumerate(pool):
            m = p.metrics()
            for e in p.edges:
                yield (i, e.occ, e.relation, e.a, e.b, m["size"], m["diameter"], float(m["density"]))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PatternPool)
