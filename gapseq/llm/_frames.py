"""Helpers that every operator here shares: tables written to the shared folder, size-checked broadcasts, let-bindings."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gapseq.plans.shared import written  # noqa: F401  operators take it from here

#: A side of at most this many narrow rows (ids and hashes, about 32 bytes each) is broadcast; a larger one is shuffled.
BROADCAST_ROWS = 200_000


#: Bytes of rows that a Python worker is handed at once; long texts make smaller batches of rows.
BATCH_BYTES = 4 << 20


def bounded_batches(spark: SparkSession) -> None:
    """Bounds what workers hold, whatever the length of the texts; the setting is one of those a running session may change."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


_kept: dict[str, dict] = {}


def kept_by(owner: str) -> dict:
    """What a Python worker keeps for an operator from task to task. Workers serve one operator after another, so what is kept for any
    other is dropped, and its memory goes back to the system."""
    if others := [k for k in _kept if k != owner]:
        for k in others:
            del _kept[k]
        gc.collect()
        if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
            trim(0)
    return _kept.setdefault(owner, {})


def broadcast_if_small(df: DataFrame, rows: int, limit: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint when its counted rows are within the limit, else as it is."""
    return F.broadcast(df) if rows <= limit else df


def least_of_most(counts: DataFrame, most: int) -> int | None:
    """The lowest n at or above which no more than most rows of (.., n) lie, from a histogram of the logarithms of n, so that nothing is
    sorted in one place; None where even the highest bar holds more, or there is no row."""
    step = F.floor(F.log2(F.col("n").cast("double")) * 16)
    bars = sorted(counts.groupBy(step.alias("k")).agg(F.count("*").alias("rows"), F.min("n").alias("least")).collect(), key=lambda r: -r.k)
    rows, least = 0, None
    for bar in bars:
        rows += bar.rows
        if rows > most:
            break
        least = bar.least
    return least


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once, however often the body names it."""
    return F.transform(F.array(value), body)[0]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
