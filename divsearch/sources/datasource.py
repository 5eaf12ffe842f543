"""A data source of seeded uniform vectors."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def register(spark: SparkSession) -> None:
    """``spark.read.format('divsearch_uniform')`` with options rows, d, seed, partitions:
    (id, vec) alike on every run, made by the executors (no file).  The classes are made
    here so that executors get them with the plan."""

    class Part(InputPartition):
        def __init__(self, first: int, last: int):
            self.first, self.last = first, last

    class UniformReader(DataSourceReader):
        def __init__(self, rows: int, d: int, seed: str, parts: int):
            self.rows, self.d, self.seed, self.parts = rows, d, seed, parts

        def partitions(self):
            step = -(-self.rows // self.parts) or 1
            return [Part(a, min(a + step, self.rows)) for a in range(0, self.rows, step)] or [Part(0, 0)]

        def read(self, part):
            from hashlib import md5

            for i in range(part.first, part.last):
                shares = [int(md5(f"{self.seed}|{i}|{c}".encode()).hexdigest()[:8], 16) / 4294967296.0 for c in range(self.d)]
                yield i, [round(0.001 + 0.999 * s, 6) for s in shares]

    class Uniform(DataSource):
        @classmethod
        def name(cls):
            return "divsearch_uniform"

        def schema(self):
            return "id bigint, vec array<double>"

        def reader(self, schema):
            o = self.options
            rows, d, parts = int(o.get("rows", 1000)), int(o.get("d", 8)), int(o.get("partitions", 8))
            if rows < 0 or d < 1 or parts < 1:
                raise ValueError("rows must not be negative, d and partitions must be positive")
            return UniformReader(rows, d, o.get("seed", "u"), parts)

    spark.dataSource.register(Uniform)


def register_index(spark: SparkSession) -> None:
    """``spark.read.format('divsearch_index').load(path)``: the boxes (leaf_id, lo, hi, n) of an
    R-tree folder, one task a file, from any store that Arrow opens."""
    class File(InputPartition):
        def __init__(self, path: str):
            self.path = path

    class BoxReader(DataSourceReader):
        def __init__(self, path: str):
            self.path = path

        def partitions(self):
            from pyarrow import fs

            store, base = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
            found = store.get_file_info(fs.FileSelector(f"{base}/leaves"))
            return [File(f.path) for f in found if f.path.endswith(".parquet")] or [File("")]

        def read(self, part):
            import pyarrow.parquet as pq
            from pyarrow import fs

            if not part.path:
                return
            store = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path else fs.LocalFileSystem()
            with store.open_input_file(part.path) as f:
                yield from pq.ParquetFile(f).iter_batches(columns=["leaf_id", "lo", "hi", "n"])

    class Index(DataSource):
        @classmethod
        def name(cls):
            return "divsearch_index"

        def schema(self):
            return "leaf_id bigint, lo array<double>, hi array<double>, n bigint"

        def reader(self, schema):
            return BoxReader(self.options["path"])

    spark.dataSource.register(Index)
