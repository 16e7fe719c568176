"""Arrow user-defined functions for what expressions do slowly: cosine and mean of vector columns, and a table function for SQL."""

from __future__ import annotations

import re
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf


@pandas_udf("double")
def fp_cosine(a: pd.Series, b: pd.Series) -> pd.Series:
    """Null if either vector is null or zero."""
    out = []
    for x, y in zip(a, b, strict=True):
        n = 0.0 if x is None or y is None else float(np.sqrt(np.dot(np.asarray(x, float), np.asarray(x, float)) * np.dot(np.asarray(y, float), np.asarray(y, float))))
        out.append(float(np.dot(np.asarray(x, float), np.asarray(y, float))) / n if n else None)
    return pd.Series(out, dtype="float64")


@pandas_udf("long")
def compressed_size(text: pd.Series) -> pd.Series:
    """Bytes of each text compressed by zlib."""
    return text.map(lambda t: len(zlib.compress((t or "").encode())))


@pandas_udf("array<double>")
def vec_mean(v: pd.Series) -> list:
    """Mean of a group's vectors; the group is in memory, so groups must be of bounded size (a cell, a batch)."""
    return np.mean([np.asarray(x, float) for x in v if x is not None], 0).tolist()


@udtf(returnType="pos: int, tok: string")
class fp_tokens:  # noqa: N801  it is called by this name in SQL
    def eval(self, text: str):
        for i, t in enumerate(x for x in re.split(r"[\W_]+", (text or "").lower()) if x):
            yield i, t


def register(spark: SparkSession) -> None:
    """Makes fp_cosine and fp_tokens known to SQL."""
    spark.udf.register("fp_cosine", fp_cosine)
    spark.udtf.register("fp_tokens", fp_tokens)
