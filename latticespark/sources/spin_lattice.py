"""Synthetic lattices as a data source: ``spark.read.format("spin_lattice")``, one partition per block, rows made in the readers.

Options: extents and block (comma-separated, fastest axis first), start (hot or cold), seed, rng (counter or md5).
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class BlockPartition(InputPartition):
    def __init__(self, block: int) -> None:
        self.block = block


class SpinLatticeReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        numbers = lambda key, default: tuple(int(x) for x in options.get(key, default).split(","))
        if "extents" not in options:
            raise ValueError("option extents is missing")
        self.extents = numbers("extents", "")
        self.block = numbers("block", ",".join("1024" for _ in self.extents))
        self.start, self.seed, self.rng = options.get("start", "hot"), int(options.get("seed", "7")), options.get("rng", "counter")
        if self.start not in ("hot", "cold") or self.rng not in ("counter", "md5"):
            raise ValueError("start is hot or cold, rng is counter or md5")

    def _layout(self):
        from latticespark.operators.blocks import Layout
        from latticespark.operators.lattice import LatticeSpec

        return Layout.of(LatticeSpec(self.extents), self.block)

    def partitions(self) -> list:
        return [BlockPartition(i) for i in range(self._layout().blocks)]

    def read(self, partition: BlockPartition) -> Iterator[pa.RecordBatch]:
        import numpy as np

        from latticespark.operators.blocks import DRAWS

        sites = self._layout().sites(partition.block)
        up = np.ones(len(sites), bool) if self.start == "cold" else DRAWS[self.rng](self.seed, 0, "start", sites, 0) >= 2**31
        yield pa.RecordBatch.from_arrays([pa.array(sites), pa.array(np.where(up, 1, -1).astype(np.int32))], ["site_id", "spin"])


class SpinLatticeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "spin_lattice"

    def schema(self) -> str:
        return "site_id long, spin int"

    def reader(self, schema) -> SpinLatticeReader:
        return SpinLatticeReader(dict(self.options))
