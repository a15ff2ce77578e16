"""A Python data source of Gaussian-mixture points of any size: spark.read.format("gaussian_mixture")."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        super().__init__(start)
        self.start, self.end = start, end


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.n = int(options.get("n", 1000))
        self.axes = int(options.get("dimensions", 3))
        self.components = int(options.get("components", 8))
        self.parts = int(options.get("partitions", 8))
        self.seed = int(options.get("seed", 0))

    def partitions(self):
        cuts = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts[:-1], cuts[1:], strict=True) if b > a]

    def read(self, partition):
        import numpy as np
        import pyarrow as pa

        centres = np.random.Generator(np.random.PCG64(self.seed)).uniform(0, 10, (self.components, self.axes))
        for at in range(partition.start, partition.end, 10_000):
            ids = np.arange(at, min(at + 10_000, partition.end))
            rng = np.random.Generator(np.random.PCG64([self.seed, at]))
            points = centres[rng.integers(0, self.components, len(ids))] + rng.normal(0, 0.5, (len(ids), self.axes))
            flat = pa.ListArray.from_arrays(pa.array(np.arange(len(ids) + 1) * self.axes, pa.int32()), pa.array(points.ravel()))
            yield pa.RecordBatch.from_arrays([pa.array(ids), flat], ["node_id", "point"])


class GaussianMixture(DataSource):
    """Options: n, dimensions, components, partitions, seed."""

    @classmethod
    def name(cls) -> str:
        return "gaussian_mixture"

    def schema(self) -> str:
        return "node_id long, point array<double>"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)
