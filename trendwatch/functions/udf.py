"""Functions for SQL users: vectorised inversion, an aggregate, and a table function for one series."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from trendwatch.spec import MonitorSpec


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def invert_gram(gram: pd.Series) -> pd.Series:
    """Inverse of a flattened K x K matrix, a batch at a time."""
    from trendwatch.plans.kernels import invert_block

    if gram.empty:
        return pd.Series([], dtype=object)
    m = np.stack(gram.to_list()).astype(float)
    K = int(round(m.shape[1] ** 0.5))
    return pd.Series(list(invert_block(m.reshape(-1, K, K))[0].reshape(len(m), -1)))


@F.pandas_udf(T.DoubleType())
def mosum_mean(values: pd.Series) -> float:
    """Mean of a moving-sum process as a grouped aggregate (the hash aggregate ``avg`` is the faster way)."""
    return float(values.mean()) if len(values) else float("nan")


@F.udtf(returnType=T.StructType([T.StructField("t", T.IntegerType()), T.StructField("mosum", T.DoubleType()), T.StructField("bound", T.DoubleType()), T.StructField("is_break", T.IntegerType())]))
class MonitorSeries:
    """``monitor_series(y, n, k, f, h, lam)``: the monitoring part of one packed series, row by row."""

    def eval(self, y: list, n: int, k: int, f: float, h: float, lam: float) -> Iterator[tuple]:
        from trendwatch.plans.kernels import monitor_block

        spec = MonitorSpec(n=n, N=len(y), k=k, freq=float(f), bandwidth=float(h), lam=float(lam)).validate()
        block = np.array([[np.nan if v is None or not np.isfinite(v) else v for v in y]], float)
        out = monitor_block(block, spec)
        if out["code"][0]:
            return
        for t in range(n, spec.N):
            if not np.isnan(block[0, t]):
                yield t + 1, float(out["mosum"][0, t]), float(out["bound"][0, t]), int(out["flags"][0, t])


def register_all(spark: SparkSession) -> None:
    spark.udf.register("invert_gram", invert_gram)
    spark.udtf.register("monitor_series", MonitorSeries)
