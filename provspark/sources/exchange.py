"""Files in other formats and partitioned tables, written to the shared folder and read back with a declared schema; and stored states as a data source."""

from __future__ import annotations

import os

from pyspark.sql import DataFrame
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from provspark.sources.tables import new_path


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """kind: json, csv, orc, xml or text (one string column)."""
    path, spark = new_path(df.sparkSession, kind), df.sparkSession
    options = {"csv": {"header": "true"}, "xml": {"rowTag": "row"}}.get(kind, {})
    df.write.format(kind).options(**options).save(path)
    reader = spark.read.format(kind).options(**options)
    return (reader if kind == "text" else reader.schema(df.schema)).load(path)


def partitioned(df: DataFrame, by: list[str], rows_each: int) -> DataFrame:
    """Written by partition with bounded files; overwriting replaces only the partitions that come again."""
    path = new_path(df.sparkSession, "partitioned")
    df.write.partitionBy(*by).option("maxRecordsPerFile", rows_each).option("partitionOverwriteMode", "dynamic").mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class StateShards(DataSource):
    """Precomputed states as .npz shards (arrays seq_id, layer, pos, h) in the folder of option `path`: format name `state_shards`. A shard is a partition."""

    @classmethod
    def name(cls) -> str:
        return "state_shards"

    def schema(self) -> str:
        return "seq_id long, layer int, pos int, h array<float>"

    def reader(self, schema) -> DataSourceReader:
        return _Shards(self.options["path"])


class _Shards(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        return [InputPartition(f"{self.path}/{f}") for f in sorted(os.listdir(self.path)) if f.endswith(".npz")]

    def read(self, partition):
        import numpy as np

        with np.load(partition.value) as z:
            for row in zip(z["seq_id"].tolist(), z["layer"].tolist(), z["pos"].tolist(), z["h"].tolist(), strict=True):
                yield row
