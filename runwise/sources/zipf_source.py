"""A Python data source of Zipf rows: ``spark.read.format("zipf")`` and ``spark.readStream.format("zipf")``.

Options: rows (batch) or rows_per_batch (stream), spec such as ``10:0,20:1.5`` (cardinality:exponent), seed, partitions.
"""
from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader


def parse_spec(text: str) -> list[tuple[int, float]]:
    return [(int(c), float(z)) for c, z in (part.split(":") for part in text.split(","))]


def rows_of(lo: int, hi: int, spec: list[tuple[int, float]], seed: int):
    """Rows lo..hi - 1; a row depends on its id, the seed and the spec only."""
    import numpy as np

    from runwise.functions.zipf import pmf

    step = 65_536
    cdfs = [np.cumsum(pmf(c, z)) for c, z in spec]
    for at in range(lo, hi, step):
        ids = np.arange(at, min(hi, at + step), dtype=np.uint64)
        cols = []
        for k, cdf in enumerate(cdfs):
            x = ids + np.uint64((seed * 1_000_003 + k * 7919 + 1) * 0x9E3779B97F4A7C15 & (2**64 - 1))
            x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            u = ((x ^ (x >> np.uint64(31))) >> np.uint64(11)).astype(np.float64) / 2.0**53
            cols.append(np.minimum(np.searchsorted(cdf, u, "right"), len(cdf) - 1) + 1)
        for i, *v in zip(ids.tolist(), *[c.tolist() for c in cols], strict=True):
            yield (i, *v)


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.n, self.parts = int(options.get("rows", 1000)), int(options.get("partitions", 4))
        self.spec, self.seed = parse_spec(options.get("spec", "10:1")), int(options.get("seed", 1))

    def partitions(self):
        return [_Range(self.n * i // self.parts, self.n * (i + 1) // self.parts) for i in range(self.parts)]

    def read(self, partition):
        yield from rows_of(partition.lo, partition.hi, self.spec, self.seed)


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, options):
        self.step, self.spec, self.seed = int(options.get("rows_per_batch", 100)), parse_spec(options.get("spec", "10:1")), int(options.get("seed", 1))

    def initialOffset(self):
        return {"at": 0}

    def read(self, start):
        at = start["at"]
        return iter(list(rows_of(at, at + self.step, self.spec, self.seed))), {"at": at + self.step}

    def readBetweenOffsets(self, start, end):
        return iter(list(rows_of(start["at"], end["at"], self.spec, self.seed)))


class ZipfDataSource(DataSource):
    @classmethod
    def name(cls):
        return "zipf"

    def schema(self):
        return "id long, " + ", ".join(f"c{i + 1} int" for i in range(len(parse_spec(self.options.get("spec", "10:1")))))

    def reader(self, schema):
        return _Reader(self.options)

    def simpleStreamReader(self, schema):
        return _Stream(self.options)


def register(spark) -> None:
    from runwise.session import ship_code

    ship_code(spark)
    spark.dataSource.register(ZipfDataSource)
