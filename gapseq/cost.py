"""Cost measures: bytes and operations of the bitmap search, and what a run really did."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def bitmap_bytes(sequences: float, positions: float, items: float) -> float:
    """The item bitmaps: one bit per sequence, position and item."""
    return sequences * positions * items / 8


def tree_bytes(sequences: float, positions: float, patterns: float) -> float:
    """The bitmaps of all output patterns, if the whole tree is kept."""
    return sequences * positions * patterns / 8


def memory_estimate(sequences: float, positions: float, items: float, patterns: float, depth: float = 1) -> dict[str, float]:
    """total: both parts; doubled: with an unconstrained bitmap beside each pattern's own; path: only one root-to-leaf path is kept."""
    own, tree = bitmap_bytes(sequences, positions, items), tree_bytes(sequences, positions, patterns)
    return {"input": own, "tree": tree, "total": own + tree, "doubled": own + 2 * tree, "path": own + 2 * tree_bytes(sequences, positions, depth)}


def query_cost(sequences: float, positions: float, patterns: float) -> float:
    """Bit operations that scanning all pattern bitmaps for the answer takes, beside mining."""
    return sequences * positions * patterns


def word_bytes(seqs: DataFrame, items: int) -> DataFrame:
    """(sequences, mean_positions, model_bytes, word_bytes): the model on real lengths, and with whole 63-bit words."""
    return seqs.agg(F.count("*").alias("sequences"), F.avg("n_pos").alias("mean_positions"), (F.sum("n_pos") * items / 8).alias("model_bytes"), (F.sum(F.ceil(F.col("n_pos") / 63)) * items * 8).cast("bigint").alias("word_bytes"))


def measure_runtime(run: Callable[[], DataFrame], repeats: int = 1) -> float:
    """Least wall seconds of running the plan without keeping its rows."""
    best = float("inf")
    for _ in range(repeats):
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        best = min(best, time.perf_counter() - began)
    return best


def output_size(result: DataFrame, by_length: bool = False) -> DataFrame:
    n = F.count("*").alias("patterns")
    return result.groupBy("n_elements").agg(n) if by_length else result.agg(n)


def linear_fit(points: DataFrame, x: str, y: str, by: list[str] | None = None) -> DataFrame:
    """Slope and fit of y over x."""
    return points.groupBy(*(by or [])).agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))
