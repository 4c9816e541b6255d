"""A reader of generated interactions: ``spark.read.format("synthetic_interactions").option("users", n)``."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Reader(DataSourceReader):
    def __init__(self, options):
        self.users, self.items, self.mean = int(options.get("users", 1000)), int(options.get("items", 100)), int(options.get("mean", 20))
        self.seed, self.parts = int(options.get("seed", 42)), int(options.get("partitions", 8))
        if self.users < 1 or self.items < 1:
            raise ValueError("users and items must be at least 1")

    def partitions(self):
        return [InputPartition(k) for k in range(min(self.parts, self.users))]

    def read(self, partition):
        import numpy as np
        import pyarrow as pa

        parts = min(self.parts, self.users)
        low, high = self.users * partition.value // parts, self.users * (partition.value + 1) // parts
        for at in range(low, high, 4096):
            users = range(at, min(high, at + 4096))
            rows, cols, vals = [], [], []
            for u in users:
                rng = np.random.default_rng([self.seed, u])  # by user, so the number of partitions changes nothing
                n = min(self.items, 1 + rng.poisson(self.mean))
                cols.append(np.unique(np.floor(self.items * rng.random(n) ** 2).astype(np.int64)))
                rows.append(np.full(len(cols[-1]), u))
                vals.append(rng.integers(1, 6, len(cols[-1])).astype(float))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in (rows, cols, vals)], ["user", "item", "rating"])


class SyntheticInteractions(DataSource):
    @classmethod
    def name(cls):
        return "synthetic_interactions"

    def schema(self):
        return "user long, item long, rating double"

    def reader(self, schema):
        return Reader(self.options)
