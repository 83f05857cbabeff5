"""The synthetic sets as a data source: spark.read.format("treejoin_synth").option("set", "MLLH").option("large", n).load()."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..joins.shipping import ship
from .synthetic import LOWEST, SHAPES, SLOT_BITS, SPREAD, sizes


class Range(InputPartition):
    def __init__(self, side: str, first: int, last: int):
        self.side, self.first, self.last = side, first, last


class Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.name = options.get("set", "SLLH").upper()
        large = int(options.get("large", 100_000))
        self.z = sizes(self.name, large, large // 100)
        self.rows = int(options.get("rows_per_partition", 250_000))

    def partitions(self) -> list[InputPartition]:
        return [Range(side, k, min(n, k + self.rows)) for side, n in (("a", self.z.n_a), ("d", self.z.n_d)) for k in range(0, n, self.rows)]

    def read(self, part: Range):
        s, z = SHAPES[self.name], self.z
        base = lambda q: (q * SPREAD & (1 << z.bits) - 1) << SLOT_BITS
        for i in range(part.first, part.last):
            if part.side == "a":
                q, k = divmod(i, s.chain)
                code = base(q) + (1 << LOWEST + (q + k) % s.a_heights)
            elif i < z.matched:
                t, q = divmod(i, z.slots)
                code = base(q) + (2 * t + 1 << i % s.d_heights)
            elif i < z.matched + z.near:
                code = base((i - z.matched) * s.a_heights) + (1 << LOWEST + s.a_heights - 1) + (1 << i % s.d_heights)
            else:
                t, q = divmod(i - z.matched - z.near, z.free)
                code = base(z.slots + q) + (2 * t + 1 << i % s.d_heights)
            yield part.side, i, code


class SyntheticSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "treejoin_synth"

    def schema(self) -> str:
        return "side string, row bigint, code bigint"

    def reader(self, schema) -> DataSourceReader:
        return Reader(self.options)


def register(spark: SparkSession) -> None:
    ship(spark)
    spark.dataSource.register(SyntheticSource)
