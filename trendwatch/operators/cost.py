"""Cost measures: worst-case operations from sizes, memory traffic and rates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Published data sets, (name, series M, dates N, history n)
SETS = [
    ("D1", 16384, 1024, 512), ("D2", 16384, 512, 256), ("D3", 32768, 512, 256), ("D4", 32768, 256, 128), ("D5", 65536, 256, 128),
    ("D6", 16384, 1024, 256), ("Peru (Small)", 111556, 235, 113), ("Africa (Small)", 589824, 327, 160),
]


def flops_gram(M: int, n: int, K: int) -> int:
    """Multiply, test, multiply by the mask, add for each cell of each matrix and each history date."""
    return 4 * M * n * K * K


def flops_inverse(M: int, K: int) -> int:
    return 6 * M * K**3


def flops_total(M: int, N: int, n: int, K: int) -> int:
    """Derived: both steps above, right-hand side, coefficients, prediction, residuals, scale, sums, bounds, tests."""
    return flops_gram(M, n, K) + flops_inverse(M, K) + 4 * M * n * K + 2 * M * K * K + 2 * M * N * K + M * N + 3 * M * n + 10 * M * (N - n)


def traffic(strategy: str, M: int | Column, n: int | Column, K: int, tile: int = 30) -> float | Column:
    """Main-memory accesses of the masked product. The tiled form reuses each access over ``tile`` series (the factor
    needs K squared; see the blueprint's note on the printed formula)."""
    return {"flat_padded": 3.0 * M * n * K * K, "flat_filtered": 4.5 * M * n * K * K, "tiled": 3.0 * M * n * K * K / tile}[strategy]


def reuse_factor(kind: str, K: int, tile: int = 30) -> int:
    return tile if kind == "gram" else 3 * K


def spec_rate(flops: float, seconds: float) -> float:
    return flops / seconds


def spec_bandwidth(M: int, K: int, seconds: float, bytes_each: int = 4) -> float:
    """Bytes that an inversion with every step in memory would move, by second."""
    return 3 * 2 * M * K**3 * bytes_each / seconds


def table(spark: SparkSession, K: int = 8) -> DataFrame:
    rows = [(name, M, N, n, flops_gram(M, n, K), flops_inverse(M, K), flops_total(M, N, n, K)) for name, M, N, n in SETS]
    return spark.createDataFrame(rows, "name string, M long, N long, n long, flops_gram long, flops_inverse long, flops_total long")


def traffic_table(sizes: DataFrame, K: int = 8) -> DataFrame:
    """Traffic of each cube of ``name, M, n``."""
    by_strategy = [traffic(s, F.col("M"), F.col("n"), K).alias(s) for s in ("flat_padded", "flat_filtered", "tiled")]
    return sizes.select("name", *by_strategy, F.lit(reuse_factor("gram", K)).alias("gram_reuse"), F.lit(reuse_factor("inverse", K)).alias("inverse_reuse"))
