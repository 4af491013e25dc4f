"""A sensor network as a Python data source: readings laid out in files, or simulated ones, batch and stream, which depend on node and epoch alone."""

from __future__ import annotations

import hashlib

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader


def _reading(node: int, epoch: int) -> float:
    """The same as the draws of the engine, for the key ``r|node|epoch``, times 100."""
    return int(hashlib.md5(f"r|{node}|{epoch}".encode()).hexdigest()[:8], 16) / 2**32 * 100


class _Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Batch(DataSourceReader):
    def __init__(self, nodes: int, epochs: int, parts: int):
        self.nodes, self.epochs, self.parts = nodes, epochs, parts

    def partitions(self):
        step = -(-self.nodes // self.parts)
        return [_Range(a, min(self.nodes, a + step)) for a in range(0, self.nodes, step)]

    def read(self, partition):
        for node in range(partition.first + 1, partition.last + 1):
            for epoch in range(self.epochs):
                yield node, epoch, _reading(node, epoch)


class _File(InputPartition):
    def __init__(self, place: str):
        self.place = place


class _Laid(DataSourceReader):
    """Readings from Parquet files that every executor can open, a task a file."""

    def __init__(self, files: list[str]):
        self.files = files

    def partitions(self):
        return [_File(x) for x in self.files]

    def read(self, partition):
        import pyarrow.parquet as pq
        from pyarrow import fs

        store, path = fs.FileSystem.from_uri(partition.place)
        with store.open_input_file(path) as f:
            yield from pq.ParquetFile(f).iter_batches(columns=["node", "epoch", "value"])


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, nodes: int, epochs: int):
        self.nodes, self.epochs = nodes, epochs

    def initialOffset(self):
        return {"epoch": 0}

    def read(self, start):
        at = start["epoch"]
        if at >= self.epochs:
            return iter(()), start
        return iter([(n, at, _reading(n, at)) for n in range(1, self.nodes + 1)]), {"epoch": at + 1}

    def readBetweenOffsets(self, start, end):
        return iter([(n, e, _reading(n, e)) for e in range(start["epoch"], end["epoch"]) for n in range(1, self.nodes + 1)])

    def commit(self, end):
        pass


class SensorSource(DataSource):
    """``format("sensors")`` with options ``nodes``, ``epochs`` and ``parts``, or with ``files``, a URI a line, of readings."""

    @classmethod
    def name(cls):
        return "sensors"

    def schema(self):
        return "node bigint, epoch bigint, value double"

    def _option(self, key: str, default: int) -> int:
        return int(self.options.get(key, default))

    def reader(self, schema):
        if "files" in self.options:
            return _Laid(self.options["files"].split("\n"))
        return _Batch(self._option("nodes", 54), self._option("epochs", 10), self._option("parts", 4))

    def simpleStreamReader(self, schema):
        return _Stream(self._option("nodes", 54), self._option("epochs", 10))
