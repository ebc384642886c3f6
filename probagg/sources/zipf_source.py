"""A Python data source of Zipf-distributed uncertain rows, for load tests: spark.read / readStream.format("zipf_uncertain").

Options: rows, z, items, parts (batch); rate (rows a micro-batch). Each row is a hash of its number, so retries agree.
"""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

SCHEMA = "item long, p double, row_id long"


class Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


def rows(first: int, last: int, z: float, items: int):
    """Columns of the rows numbered first..last-1."""
    import numpy as np

    from probagg.functions import hashing as H
    from probagg.sources.workloads import ZIPF_SEED, zipf_cuts

    ids = np.arange(first, last, dtype=np.int64)
    item = np.searchsorted(np.array(zipf_cuts(z, items)), H.hash_np(ids, H.coefficients(ZIPF_SEED, 0, "zipf")), side="right") + 1
    return item, (H.hash_np(ids, H.coefficients(ZIPF_SEED, 0, "prob")) + 1) / float(H.P), ids


class _Options:
    def __init__(self, options):
        self.n, self.z = int(options.get("rows", 1_000_000)), float(options.get("z", 1.0))
        self.items, self.parts, self.rate = int(options.get("items", 1000)), int(options.get("parts", 8)), int(options.get("rate", 1000))


class Reader(DataSourceReader):
    def __init__(self, options: _Options):
        self.o = options

    def partitions(self):
        n, k = self.o.n, self.o.parts
        return [Range(n * i // k, n * (i + 1) // k) for i in range(k)]

    def read(self, partition):
        import pyarrow as pa

        for at in range(partition.first, partition.last, 65_536):
            item, p, ids = rows(at, min(at + 65_536, partition.last), self.o.z, self.o.items)
            yield pa.RecordBatch.from_arrays([pa.array(item, pa.int64()), pa.array(p, pa.float64()), pa.array(ids, pa.int64())], names=["item", "p", "row_id"])


class StreamReader(SimpleDataSourceStreamReader):
    def __init__(self, options: _Options):
        self.o = options

    def initialOffset(self):
        return {"row": 0}

    def _between(self, first: int, last: int):
        return iter([(int(i), float(p), int(r)) for i, p, r in zip(*rows(first, last, self.o.z, self.o.items), strict=True)])

    def read(self, start):
        end = min(self.o.n, start["row"] + self.o.rate)
        return self._between(start["row"], end), {"row": end}

    def readBetweenOffsets(self, start, end):
        return self._between(start["row"], end["row"])


class ZipfSource(DataSource):
    @classmethod
    def name(cls):
        return "zipf_uncertain"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return Reader(_Options(self.options))

    def simpleStreamReader(self, schema):
        return StreamReader(_Options(self.options))


def register(spark) -> None:
    spark.dataSource.register(ZipfSource)
