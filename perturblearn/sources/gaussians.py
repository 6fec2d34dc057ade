"""The two-class Gaussian law as a Python data source: `spark.read.format("two_gaussians")`."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Part(InputPartition):
    def __init__(self, number: int, rows: int) -> None:
        self.number, self.rows = number, rows


class Reader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.rows, self.parts, self.seed = int(options.get("rows", 1000)), int(options.get("partitions", 4)), int(options.get("seed", 0))

    def partitions(self) -> list[Part]:
        return [Part(i, self.rows // self.parts + (i < self.rows % self.parts)) for i in range(self.parts)]

    def read(self, partition: Part) -> Iterator[tuple]:
        import numpy as np

        random = np.random.default_rng([self.seed, partition.number])
        for i in range(partition.rows):
            y = 1 if i % 2 else -1
            x = random.normal((10.0, 0.0) if y > 0 else (0.0, 10.0))
            yield f"{partition.number}-{i}", [float(x[0]), float(x[1])], y


class TwoGaussians(DataSource):
    @classmethod
    def name(cls) -> str:
        return "two_gaussians"

    def schema(self) -> str:
        return "rec_id string, x array<double>, label int"

    def reader(self, schema) -> Reader:
        return Reader(self.options)
