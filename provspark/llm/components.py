"""Connected components of links between ids, by rounds of joins: no task and no driver holds a component or the list of links."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provspark.llm.common import durable


def forest(links: DataFrame) -> DataFrame:
    """The links (a, b) of each partition replaced by (least of the part, member), which connect the same ids: at most one row for each id."""

    def work(batches):
        parent: dict[int, int] = {}

        def find(x):
            while (p := parent.setdefault(x, x)) != x:
                parent[x] = parent[p]
                x = p
            return x

        for batch in batches:
            for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                a, b = find(a), find(b)
                if a != b:
                    parent[max(a, b)] = min(a, b)
        rows = [(find(x), x) for x in parent]
        rows = np.array([r for r in rows if r[0] != r[1]], np.int64).reshape(-1, 2)
        yield pa.RecordBatch.from_arrays([pa.array(rows[:, 0]), pa.array(rows[:, 1])], names=["a", "b"])

    return links.select("a", "b").mapInArrow(work, "a long, b long")


def components(links: DataFrame, name: str = "components") -> DataFrame:
    """(id, component) for every id of a link, component being the least id that can be reached. links: long columns a, b, not null.

    Each round links every id to the least of its neighbours, first among the greater ones and then among the rest, which at least
    halves the depth; it ends when a round changes nothing. A hub's links meet in a partial minimum, and in a join whose
    other side has one row for each id."""
    spark = links.sparkSession
    now = durable(links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter("a <> b").distinct(), name)
    count = mark = None
    while True:
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy(F.col("a")).agg(F.least(F.col("a"), F.min("b")).alias("m"))
        large = both.filter("b > a").join(least, "a").select(F.col("m").alias("a"), "b").filter("a <> b").distinct()
        large = durable(large, name)
        # now each id b against the least of the ids below it
        low = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(low, "b")
        small = small.select(F.col("m").alias("a"), "b").union(small.filter("a <> m").select(F.col("m").alias("a"), F.col("a").alias("b"))).distinct()
        now = durable(small, name)
        got = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if (got[0], got[1]) == (count, mark):
            break
        count, mark = got[0], got[1]
    roots = now.select(F.col("a").alias("id"), F.col("a").alias("component")).distinct()
    return now.select(F.col("b").alias("id"), F.col("a").alias("component")).union(roots)


