"""Relational operators that users of the methods need around them, as thin, declarative DataFrame functions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gapseq.gaps import GapWindow


def project(df: DataFrame, exprs: dict[str, Column | str]) -> DataFrame:
    return df.select(*[(F.expr(e) if isinstance(e, str) else e).alias(n) for n, e in exprs.items()])


def keep(df: DataFrame, predicate: Column | str) -> DataFrame:
    return df.where(predicate)


def equi_join(a: DataFrame, b: DataFrame, on: Sequence[str] | Column, how: str = "inner", hint: str | None = None) -> DataFrame:
    """hint: broadcast, merge, shuffle_hash; without one adaptive execution decides."""
    return a.join(b.hint(hint) if hint else b, on, how)


#: Rows of a side that a join without an equality may send to every task.
MOST_THETA_ROWS = 100_000


def theta_join(a: DataFrame, b: DataFrame, condition: Column) -> DataFrame:
    """Any condition; b is sent to every task once its rows are counted. A larger b is refused: range_join serves conditions on ranges."""
    n = b.limit(MOST_THETA_ROWS + 1).count()
    if n > MOST_THETA_ROWS:
        raise ValueError(f"more than {MOST_THETA_ROWS} rows for a join without an equality; take range_join or name a key")
    return a.join(F.broadcast(b), condition)


def range_join(a: DataFrame, b: DataFrame, key: str, a_pos: str, b_pos: str, lo: float, hi: float) -> DataFrame:
    """Pairs of one key with lo <= b_pos - a_pos <= hi, through bins as wide as the range: equi-join, then the exact test."""
    width = max(hi - lo, 1)
    left = a.withColumn("_bin", F.explode(F.sequence(F.floor((F.col(a_pos) + lo) / width), F.floor((F.col(a_pos) + hi) / width))))
    right = b.withColumn("_bin", F.floor(F.col(b_pos) / width))
    return left.join(right, [key, "_bin"]).where((F.col(b_pos) - F.col(a_pos)).between(lo, hi)).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, by: str, time: str, value: str, tolerance: float | None = None) -> DataFrame:
    """left with the last earlier value of right in its group, and that row's time: one exchange, no range explosion.

    Right rows of the same time count as earlier. With a tolerance, older ones are null.
    """
    both = left.select("*", F.lit(1).alias("_side"), F.lit(None).alias("_v")).unionByName(right.select(by, time, F.lit(0).alias("_side"), F.struct(F.col(time).alias("t"), F.col(value).alias("v")).alias("_v")), allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("_v", F.last("_v", ignorenulls=True).over(w)).where("_side = 1")
    if tolerance is not None:
        found = found.withColumn("_v", F.when(F.col(time) - F.col("_v.t") <= tolerance, F.col("_v")))
    return found.withColumns({f"{value}_asof": F.col("_v.v"), f"{time}_asof": F.col("_v.t")}).drop("_side", "_v", *([value] if value not in left.columns else []))


def ordered_pairs(transactions: DataFrame, gaps: GapWindow) -> DataFrame:
    """(first, second, support_count): item pairs whose second may follow the first within the window."""
    rows = transactions.select("cid", "tid", F.explode("items").alias("item"))
    a = rows.select("cid", F.col("tid").alias("p"), F.col("item").alias("first"))
    b = rows.select("cid", F.col("tid").alias("q"), F.col("item").alias("second"))
    if gaps.max is None:
        near = a.join(b, "cid").where(F.col("q") - F.col("p") > gaps.min)
    else:
        near = range_join(a, b, "cid", "p", "q", gaps.min + 1, gaps.max + 1)
    return near.groupBy("first", "second").agg(F.countDistinct("cid").alias("support_count"))


def top_k(df: DataFrame, by: Sequence[Column], k: int, per: Sequence[str] | None = None, offset: int = 0) -> DataFrame:
    """The first k rows, or the first k of each group."""
    if per is None:
        return df.orderBy(*by).offset(offset).limit(k) if offset else df.orderBy(*by).limit(k)
    rn = F.row_number().over(Window.partitionBy(*per).orderBy(*by))
    return df.withColumn("_rn", rn).where((F.col("_rn") > offset) & (F.col("_rn") <= offset + k)).drop("_rn")


def pivot_items(df: DataFrame, keys: Sequence[str], column: str, values: list, agg: Column) -> DataFrame:
    return df.groupBy(*keys).pivot(column, values).agg(agg)


def melt(df: DataFrame, ids: Sequence[str], values: Sequence[str], name: str, value: str) -> DataFrame:
    return df.unpivot(list(ids), list(values), name, value)


def hash_sample(df: DataFrame, key: str, percent: int, seed: int = 0) -> DataFrame:
    """The same rows whatever the partitioning: those whose key's hash falls below the share."""
    return df.where(F.pmod(F.xxhash64(F.lit(seed), F.col(key)), F.lit(100)) < percent)


def stratified_sample(df: DataFrame, column: str, fractions: dict, seed: int = 0) -> DataFrame:
    return df.sampleBy(column, fractions, seed)
