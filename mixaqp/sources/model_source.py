"""A Spark data source over a model store: one row for each network of each version.

    spark.dataSource.register(ModelSource)
    spark.read.format("mixaqp_models").load("/shared/models")

It reads files where the path is local or mounted; ``ModelStore`` itself goes through
Spark's readers and needs no mount.
"""
from __future__ import annotations

import glob

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class ModelSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "mixaqp_models"

    def schema(self) -> str:
        return "model_id string, template string, role string, version int, config string, bytes bigint"

    def reader(self, schema):
        return ModelReader(self.options.get("path", ""))


class ModelReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path.removeprefix("file:").rstrip("/")

    def partitions(self):
        """One partition for each version's folder."""
        return [InputPartition(p) for p in sorted(glob.glob(f"{self.path}/*/v*/models"))]

    def read(self, partition):
        import pyarrow.parquet as pq

        for file in sorted(glob.glob(f"{partition.value}/*.parquet")):
            for r in pq.read_table(file).to_pylist():
                yield r["model_id"], r["template"], r["role"], r["version"], r["config"], r["bytes"]
