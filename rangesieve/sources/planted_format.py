"""Data source `planted`: synthetic records with hidden sets, for trials without input tables.

spark.dataSource.register(PlantedSource); spark.read.format("planted").options(rows=..., sets=...,
record_bits=..., delta=..., eps=..., seed=..., parts=...).load() gives record_id, true_set, bits (most significant
bit first). A record depends on its id and the options alone, so any partitioning gives equal rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

CHUNK = 4096


class Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class PlantedSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "planted"

    def schema(self) -> str:
        return "record_id long, true_set int, bits binary"

    def reader(self, schema) -> DataSourceReader:
        return PlantedReader(self.options)


class PlantedReader(DataSourceReader):
    def __init__(self, options):
        number = lambda key, default, kind=int: kind(options.get(key, default))
        self.rows, self.parts, self.seed = number("rows", 1000), max(1, number("parts", 8)), number("seed", 1)
        self.sets, self.width = number("sets", 4), number("record_bits", 512)
        self.delta, self.eps = number("delta", 0.25, float), number("eps", 0.1, float)
        self.block = round(self.width * self.delta / 2)
        if self.width % 8 or self.sets < 1 or self.sets * self.block > self.width:
            raise ValueError("record_bits must be whole bytes, and sets * delta / 2 at most 1")

    def partitions(self):
        cut = [self.rows * i // self.parts for i in range(self.parts + 1)]
        return [Range(a, b) for a, b in zip(cut, cut[1:]) if a < b] or [Range(0, 0)]

    def centres(self) -> np.ndarray:
        """A common base with an own block of bits flipped for each set: any two are delta apart."""
        out = np.tile(np.random.default_rng([self.seed, 1 << 40]).integers(0, 2, self.width, np.uint8), (self.sets, 1))
        for j in range(self.sets):
            out[j, j * self.block : (j + 1) * self.block] ^= 1
        return out

    def read(self, partition: Range):
        centres = self.centres()
        for at in range(partition.first, partition.last, CHUNK):
            ids = np.arange(at, min(at + CHUNK, partition.last))
            flips = np.stack([np.random.default_rng([self.seed, i]).random(self.width) < self.eps / 2 for i in ids.tolist()])
            packed = np.packbits(centres[ids % self.sets] ^ flips, axis=1)
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids), pa.array((ids % self.sets).astype(np.int32)), pa.array([x.tobytes() for x in packed], pa.binary())],
                names=["record_id", "true_set", "bits"],
            )
