"""A reader of shard manifests: a text file that names one Parquet or JSON-lines shard a line.

Registered as ``shard_manifest``; each shard is one partition, read by the task
that holds it, so the driver reads nothing but the manifest.  Lines that are
empty or start with # are skipped; names are relative to the manifest's folder.
A row is (shard, record, doc_id, text).
"""

from __future__ import annotations

import json
import os
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType


class Shard(InputPartition):
    def __init__(self, name: str, path: str) -> None:
        self.name, self.path = name, path


class ShardReader(DataSourceReader):
    def __init__(self, manifest: str) -> None:
        self.manifest = manifest

    def partitions(self) -> list[Shard]:
        root = os.path.dirname(self.manifest)
        with open(self.manifest, encoding="utf-8") as f:
            names = [line.strip() for line in f]
        return [Shard(n, os.path.join(root, n)) for n in names if n and not n.startswith("#")]

    def read(self, partition: Shard | None) -> Iterator[tuple]:
        if partition is None:  # a manifest without shards
            return
        if partition.path.endswith(".parquet"):
            import pyarrow.parquet as pq

            at = 0
            with pq.ParquetFile(partition.path) as f:
                for batch in f.iter_batches(columns=["doc_id", "text"]):
                    for row in batch.to_pylist():
                        yield partition.name, at, row["doc_id"], row["text"]
                        at += 1
        else:
            with open(partition.path, encoding="utf-8") as f:
                for at, line in enumerate(f):
                    row = json.loads(line)
                    yield partition.name, at, row.get("doc_id"), row.get("text")


class ShardSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "shard_manifest"

    def schema(self) -> str:
        return "shard string, record long, doc_id long, text string"

    def reader(self, schema: StructType) -> ShardReader:
        return ShardReader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ShardSource)
