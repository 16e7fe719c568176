"""What the pipeline operators share: folds, durable tables, and re-cutting of sorted Arrow streams."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of this remainder of crc32(doc_id as text) mod 4 are held out: no label of theirs is ever learned from.
HELD_OUT = 2

_MADE: list[tuple[SparkSession, str]] = []


def held_out(doc_id: str = "doc_id") -> Column:
    """True for held-out rows. A null id is not held out."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == HELD_OUT, F.lit(False))


def may_learn(doc_id: str = "doc_id") -> Column:
    """True for rows whose labels may be learned. A null id has no fold, so its row is never learned from."""
    return F.col(doc_id).isNotNull() & ~held_out(doc_id)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or on a local master without one a temporary folder."""
    there = spark.conf.get("spark.checkpoint.dir", None)
    if there:
        return there.rstrip("/")
    if spark.sparkContext.master.startswith("local-cluster") or not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    there = getattr(spark, "_provspark_dir", None)
    if there is None:
        there = spark._provspark_dir = tempfile.mkdtemp(prefix="provspark-")
    return there


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder, removed when the driver's process ends."""
    path = f"{shared_dir(spark)}/provspark/{name}-{uuid.uuid4().hex}"
    _MADE.append((spark, path))
    return path


@atexit.register
def _remove_scratch() -> None:
    for spark, path in _MADE:
        try:
            remove(spark, path)
        except Exception:  # the JVM may have ended before
            return


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a path through Spark's file systems, whatever store it is in."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def durable(df: DataFrame, name: str) -> DataFrame:
    """The rows of df written as Parquet to the shared folder and read back: lineage ends there, and a lost executor loses nothing."""
    path = scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._provspark_path = path
    return out


def fresh(df: DataFrame, name: str) -> str:
    """A column name that df doesn't have."""
    while name.lower() in {c.lower() for c in df.columns}:
        name += "_"
    return name


def discard(*tables: DataFrame) -> None:
    """Removes tables that durable() wrote, once nothing that is still to be computed reads them."""
    for df in tables:
        remove(df.sparkSession, df._provspark_path)


def release(spark: SparkSession) -> None:
    """Asks for a collection, upon which Spark removes the shuffle files of tables that nothing holds any more."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def whole_groups(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Tables that cut no group: batches must come sorted by keys (integers, not null). Holds one group more than a batch at most."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [batch.column(batch.schema.get_field_index(k)).to_numpy(zero_copy_only=False) for k in keys]
        differs = np.zeros(batch.num_rows, bool)
        for c in columns:
            differs |= c != c[-1]
        where = np.flatnonzero(differs)
        cut = int(where[-1]) + 1 if len(where) else 0
        if cut:
            yield pa.Table.from_batches([*held, batch.slice(0, cut)])
            held = []
        elif held:
            last = held[-1]
            if any(last.column(last.schema.get_field_index(k))[last.num_rows - 1].as_py() != c[0] for k, c in zip(keys, columns, strict=True)):
                yield pa.Table.from_batches(held)
                held = []
        held.append(batch.slice(cut))
    if held:
        yield pa.Table.from_batches(held)


def many_groups(batches: Iterator[pa.RecordBatch], keys: list[str], rows: int) -> Iterator[pa.Table]:
    """As whole_groups, but tables of about so many rows, or one group more."""
    held: list[pa.Table] = []
    for table in whole_groups(batches, keys):
        held.append(table)
        if sum(t.num_rows for t in held) >= rows:
            yield pa.concat_tables(held)
            held = []
    if held:
        yield pa.concat_tables(held)


@contextmanager
def shuffles_go(spark: SparkSession) -> Iterator[None]:
    """Within it, the shuffle files of a query are removed as it ends; else the last query's stay, as the listeners' queue holds its plan until another ends, whatever is collected."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    old = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if old is None else spark.conf.set(key, old)


def group_bounds(*columns: np.ndarray) -> np.ndarray:
    """Where runs of equal values begin in columns sorted alike, and their length at the end."""
    n = len(columns[0])
    if not n:
        return np.zeros(1, np.int64)
    new = np.ones(n, bool)
    new[1:] = False
    for c in columns:
        new[1:] |= c[1:] != c[:-1]
    return np.append(np.flatnonzero(new), n)
