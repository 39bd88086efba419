"""A batch data source of synthetic graphs: ``spark.read.format("synthetic_graph").option("kind", "random")...load()``."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Slice(InputPartition):
    def __init__(self, number: int, first: int, last: int):
        self.number, self.first, self.last = number, first, last


class SyntheticGraph(DataSource):
    """Options: kind (random, torus, path, star), n, m, partitions, seed; a torus of ``vertices`` places has rows of ``n`` and a last one that may be short."""

    @classmethod
    def name(cls) -> str:
        return "synthetic_graph"

    def schema(self) -> str:
        return "u bigint, v bigint"

    def reader(self, schema) -> DataSourceReader:
        return SyntheticReader(self.options)


class SyntheticReader(DataSourceReader):
    def __init__(self, options):
        self.kind = options.get("kind", "random")
        self.n, self.seed, self.parts = int(options.get("n", 1000)), int(options.get("seed", 42)), int(options.get("partitions", 4))
        self.m = int(options.get("m", 4 * self.n))
        self.vertices = int(options.get("vertices", self.n * self.n))
        if self.kind not in ("random", "torus", "path", "star"):
            raise ValueError(f"unknown kind {self.kind!r}")

    def partitions(self):
        rows = {"random": self.m, "torus": self.vertices, "path": self.n - 1, "star": self.n - 1}[self.kind]
        cut = [rows * k // self.parts for k in range(self.parts + 1)]
        return [Slice(k, a, z) for k, (a, z) in enumerate(zip(cut, cut[1:], strict=False)) if z > a]

    def read(self, part):
        for lo in range(part.first, part.last, 1 << 16):
            i = np.arange(lo, min(part.last, lo + (1 << 16)), dtype=np.int64)
            if self.kind == "random":
                rng = np.random.default_rng([self.seed, part.number, lo])
                u, v = rng.integers(0, self.n, len(i)), rng.integers(0, self.n, len(i))
            elif self.kind == "torus":
                r, c = i // self.n, i % self.n
                across, high = np.minimum(self.n, self.vertices - r * self.n), (self.vertices - c + self.n - 1) // self.n
                u, v = np.repeat(i, 2), np.stack([r * self.n + (c + 1) % across, (r + 1) % high * self.n + c], axis=1).ravel()
            else:
                u, v = (i if self.kind == "path" else np.zeros_like(i)), i + 1
            yield pa.RecordBatch.from_pydict({"u": pa.array(u), "v": pa.array(v)})
