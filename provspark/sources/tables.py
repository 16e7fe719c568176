"""The given tables, with event times that streams accept, and tables stored between steps."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_STORED: list[tuple[SparkSession, str]] = []


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table. Zone-less times become timestamps of the session's zone, as watermarks want them."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    times = {c: F.col(c).cast("timestamp") for c, t in df.dtypes if t == "timestamp_ntz"}
    return df.withColumns(times) if times else df


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, or on a local master without one a temporary folder."""
    there = spark.conf.get("spark.checkpoint.dir", None)
    if there:
        return there.rstrip("/")
    master = spark.sparkContext.master
    if master.startswith("local-cluster") or not master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    there = getattr(spark, "_stored_dir", None)
    if there is None:
        there = spark._stored_dir = tempfile.mkdtemp(prefix="provspark-")
    return there


def new_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/provspark/{name}-{uuid.uuid4().hex}"
    _STORED.append((spark, path))
    return path


def stored(df: DataFrame, name: str = "step") -> DataFrame:
    """The rows written to the shared folder and read back: what several steps use is computed once, and lineage ends there."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@atexit.register
def _remove() -> None:
    for spark, path in _STORED:
        try:
            where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
        except Exception:  # the JVM may have ended before
            return


def spread(df: DataFrame) -> DataFrame:
    """df in as many partitions as there are cores, if it comes in fewer (small tables are one file)."""
    n = df.sparkSession.sparkContext.defaultParallelism
    return df if df.rdd.getNumPartitions() >= n else df.repartition(n)
