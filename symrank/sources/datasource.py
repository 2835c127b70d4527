"""A readable source of pattern counts: spark.read.format("fmindex").option("index", …).option("patterns", "a\\nb").load()."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class ShardFile(InputPartition):
    def __init__(self, path: str):
        self.path = path


class CountReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.patterns = options["index"].rstrip("/"), [p for p in options.get("patterns", "").split("\n") if p]

    def partitions(self):
        from pyarrow import fs

        where, base = fs.FileSystem.from_uri(self.path if "://" in self.path or self.path.startswith("/") else f"file://{self.path}")
        files = where.get_file_info(fs.FileSelector(f"{base}/shards", recursive=True))
        return [ShardFile(f.path) for f in files if f.is_file and f.path.endswith(".parquet")]

    def read(self, partition) -> Iterator[tuple]:
        import pyarrow.parquet as pq
        from pyarrow import fs

        from symrank.kernels.shard import ShardIndex

        where, base = fs.FileSystem.from_uri(self.path if "://" in self.path or self.path.startswith("/") else f"file://{self.path}")
        spec = json.loads(pq.read_table(f"{base}/spec", filesystem=where).column("spec")[0].as_py())
        options = {k: spec[k] for k in ("probe", "bounds") if spec.get(k)}
        with where.open_input_file(partition.path) as f:
            table = pq.ParquetFile(f).read(columns=["shard", "blob"])
        for shard, blob in zip(table.column("shard").to_pylist(), table.column("blob")):
            ix = ShardIndex.load(blob.as_buffer(), spec["structure"], spec["layout"], spec["unit"], **options)
            for p, n in zip(self.patterns, ix.count(self.patterns).tolist()):
                yield (shard, p, n)


class CountSource(DataSource):
    """One input partition per file of shards; rows (shard, pattern, n)."""

    @classmethod
    def name(cls):
        return "fmindex"

    def schema(self):
        return "shard long, pattern string, n long"

    def reader(self, schema):
        return CountReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(CountSource)
