"""The methods as functions of SQL and of columns."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from gapseq.automaton import compile_regex
from gapseq.gaps import GapWindow, plan_of
from gapseq.kernel import block_of, search
from gapseq.pattern import decoded, to_elements, to_text


def contains_pattern(seq: Column, pattern: list[list[str]], min_gap: int = 0, max_gap: int | None = None) -> Column:
    """Whether a sequence holds a pattern within the window, from built-in functions: the ends reached are folded over the pattern."""
    GapWindow(min_gap, max_gap)

    def places(element: list[str]) -> Column:
        own = F.array(*map(F.lit, element))
        return F.filter(F.sequence(F.lit(1), F.greatest(F.size(seq), F.lit(1))), lambda p: (p <= F.size(seq)) & (F.size(F.array_except(own, F.get(seq, p - 1))) == 0))

    ends = places(pattern[0])
    for element in pattern[1:]:
        ends = _next(ends, places(element), min_gap, max_gap)
    return F.size(ends) > 0


def _next(ends: Column, places: Column, lo: int, hi: int | None) -> Column:
    def reachable(p: Column) -> Column:
        def fits(e: Column) -> Column:
            gap = p - e - 1
            return (gap >= lo) & (gap <= hi) if hi is not None else gap >= lo

        return F.exists(ends, fits)

    return F.filter(places, reachable)


def regex_state(regex: str, alphabet: list[str], mode: str = "linear"):
    """An Arrow function: elements -> 'valid', 'legal' or 'illegal'."""
    automaton = compile_regex(regex, alphabet)

    @F.udf("string", useArrow=True)
    def state(elements):
        states = automaton.walk(elements or [], mode)
        return "valid" if states & automaton.accept else "legal" if states else "illegal"

    return state


def support_bits():
    """A grouped aggregate: positions -> bitmap; the built-in twin is bit_or of shifted ones."""

    @F.pandas_udf("bigint")
    def bits(places: pd.Series) -> int:
        return int(np.bitwise_or.reduce(np.int64(1) << (places.to_numpy(np.int64) - 1))) if len(places) else 0

    return bits


class _Matches:
    """Table function: the end positions of one contiguous or gapped pattern in one sequence."""

    def eval(self, seq: list, pattern: str, min_gap: int, max_gap: int):
        ends = None
        for element in to_elements(pattern):
            own = set(element)
            here = [k for k, e in enumerate(seq or []) if own <= set(e)]
            ends = here if ends is None else [p for p in here if any(min_gap <= p - e - 1 <= max_gap for e in ends)]
        for p in ends or []:
            yield (p + 1,)


class _MineTable:
    """Table function over a table argument: the local strategy on the rows it is given. Rows: cid, seq."""

    def __init__(self) -> None:
        self.rows: list = []
        self.min_count, self.max_gap = 1, 0

    def eval(self, row, min_count: int, max_gap: int):
        self.min_count, self.max_gap = min_count, max_gap
        self.rows.append(row["seq"])

    def terminate(self):
        items = sorted({i for s in self.rows for e in s for i in e})
        block = block_of(pa.array(self.rows, pa.list_(pa.list_(pa.string()))), np.ones(len(self.rows), np.int64), items)
        for f in search(block, self.min_count, plan_of((0, self.max_gap))):
            yield to_text(decoded(f.pattern, items)), f.count


def register(spark: SparkSession) -> None:
    """explode_matches(seq, pattern, min_gap, max_gap), mine_table(TABLE(...), min_count, max_gap) and, as plain SQL, gap_advance(bits, gap)."""
    spark.udtf.register("explode_matches", F.udtf(_Matches, returnType="end int"))
    spark.udtf.register("mine_table", F.udtf(_MineTable, returnType="pattern string, support_count bigint"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION gap_advance(bits BIGINT, gap INT) RETURNS BIGINT RETURN shiftleft(bits, gap + 1) & 9223372036854775807")
