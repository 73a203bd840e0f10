"""Structure queries: segments of symbols with length ranges and gaps, answered by four engines.

`<h 2 3><? 0 *><P 5 5>` asks for two or three positions labelled h, any number of positions, five residues P. `*` has no upper
bound. Segments that follow each other directly are adjacent. Symbols match a position's residue or its label; upper and lower
case differ. A leading or trailing `<? n m>` asks for n positions outside the match. By default a segment may lie inside
a longer run; with maximal=True it must be a whole run of its symbol.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gapseq.automaton import compile_regex
from gapseq.gaps import GapWindow, plan_of
from gapseq.kernel import Block, advance, block_of
from gapseq.kernel import first_bits as _first_bits
from gapseq.pattern import to_text
from gapseq.windows import search_windows

_SEGMENT = re.compile(r"\s*<\s*(\S+)\s+(\d+)\s+(\d+|\*)\s*>")


@dataclass(frozen=True)
class Segment:
    symbol: str
    lo: int
    hi: int | None

    @property
    def is_gap(self) -> bool:
        return self.symbol == "?"


@dataclass(frozen=True)
class Query:
    """lead, tail: positions that must be outside the match; gaps[k]: the window before segment k + 1."""

    segments: tuple[Segment, ...]
    gaps: tuple[GapWindow, ...]
    lead: int = 0
    tail: int = 0

    @property
    def symbols(self) -> list[str]:
        return sorted({s.symbol for s in self.segments})


def parse_query(text: str) -> list[Segment]:
    out, at = [], 0
    while text[at:].strip():
        m = _SEGMENT.match(text, at)
        if not m:
            raise ValueError(f"cannot read {text[at:]!r}")
        lo, hi = int(m[2]), None if m[3] == "*" else int(m[3])
        if hi is not None and hi < lo or (m[1] != "?" and lo < 1):
            raise ValueError(f"no length is between {m[2]} and {m[3]}")
        out.append(Segment(m[1], lo, hi))
        at = m.end()
    if not any(not s.is_gap for s in out):
        raise ValueError("a query needs a symbol")
    return out


def compile_query(parts: list[Segment]) -> Query:
    """Gap segments become windows between symbols; neighbouring gaps add up."""
    segments, gaps, lo, hi, lead = [], [], 0, 0, 0
    for s in parts:
        if s.is_gap:
            lo, hi = lo + s.lo, None if hi is None or s.hi is None else hi + s.hi
            continue
        if segments:
            gaps.append(GapWindow(lo, hi))
        else:
            lead = lo
        segments.append(s)
        lo = hi = 0
    return Query(tuple(segments), tuple(gaps), lead, lo)


def mining_regex(q: Query) -> str:
    """The query as an expression of the miner: runs of symbols, and windows at the places of its gaps alone; elsewhere positions are neighbours."""
    if odd := [s for s in q.symbols if not re.fullmatch(r"[^\s\[\]()|+*?.{}/<>]*[^\s\[\]()|+*?.{}/<>\d]", s)]:
        raise ValueError(f"no plain symbols: {odd}")

    def span(lo: int, hi: int | None, none: str) -> str:
        return f"{lo},{none if hi is None else hi}"

    text = f"<{q.lead},*> " if q.lead else ""
    for k, s in enumerate(q.segments):
        if k and q.gaps[k - 1] != GapWindow(0, 0):
            text += f"<{span(q.gaps[k - 1].min, q.gaps[k - 1].max, '*')}> "
        text += f"{s.symbol}{{{span(s.lo, s.hi, '')}}} "
    return (text + (f"<{q.tail},*>" if q.tail else "")).strip()


def of(query: str | Query) -> Query:
    return query if isinstance(query, Query) else compile_query(parse_query(query))


def labelled_db(positions: DataFrame) -> DataFrame:
    """Positions (seq_id, pos, residue, label) as sequences of {residue, label}."""
    from gapseq.model import as_set, to_sequences

    return to_sequences(positions.select(F.col("seq_id").alias("cid"), F.col("pos").alias("tid"), as_set(F.array("residue", "label")).alias("items")))


def prefilter(seqs: DataFrame, query: str | Query) -> DataFrame:
    """Sequences that have every symbol often enough; nothing that matches is lost."""
    q = of(query)
    needs: dict[str, int] = {}
    for s in q.segments:
        needs[s.symbol] = needs.get(s.symbol, 0) + s.lo
    least = sum(needs.values()) + sum(g.min for g in q.gaps) + q.lead + q.tail
    out = seqs.where(F.col("n_pos") >= least)
    for symbol, n in needs.items():
        out = out.where(_holds(symbol) >= n)
    return out


def _holds(symbol: str):
    return F.size(F.filter("seq", lambda e: F.array_contains(e, symbol)))


def _edges(block: Block, items: list[str], q: Query, maximal: bool):
    """For each segment: its symbol's bits, where it may start and where it may end."""
    for s in q.segments:
        own = block.bits[items.index(s.symbol)]
        if maximal:
            start = own & ~advance(own, GapWindow(0, 0))
            end = own & ~_back(own)
        else:
            start = end = own
        yield s, own, start, end


def _back(b: np.ndarray) -> np.ndarray:
    """Bits moved one position earlier."""
    out = b >> np.uint64(1)
    out[..., :-1] |= b[..., 1:] << np.uint64(63)
    return out


def end_bits(block: Block, items: list[str], q: Query, maximal: bool = False) -> np.ndarray:
    """Positions where a match can end: one set of bits per automaton state, for all sequences at once."""
    contiguous = GapWindow(0, 0)
    valid = _first_bits(block.n_pos, block.bits.shape[-1])
    ends = None
    for k, (s, own, start, end) in enumerate(_edges(block, items, q, maximal)):
        if ends is None:
            at = start & ~_first_bits(np.full(len(block.n_pos), q.lead), block.bits.shape[-1])
        else:
            at = start & advance(ends, q.gaps[k - 1])
        reach = np.zeros_like(at)
        length = 1
        longest = s.hi if s.hi is not None else 64 * block.bits.shape[-1]
        while at.any() and length <= longest:
            if length >= s.lo:
                grown = reach | (at & end)
                reach = grown
            at = advance(at, contiguous) & own
            length += 1
        ends = reach
    return ends & _first_bits(np.maximum(block.n_pos - q.tail, 0), block.bits.shape[-1]) & valid


def by_automaton(seqs: DataFrame, query: str | Query, maximal: bool = False) -> DataFrame:
    """(cid): no pattern is listed and nothing is shuffled."""
    q = of(query)

    def matched(parts):
        for part in parts:
            own = block_of(part.column("seq"), np.ones(part.num_rows), q.symbols)
            hit = end_bits(own, q.symbols, q, maximal).any(-1)
            yield pa.RecordBatch.from_arrays([part.column("cid").filter(pa.array(hit))], ["cid"])

    return prefilter(seqs, q).select("cid", "seq").mapInArrow(matched, "cid string")


def query_many(seqs: DataFrame, queries: dict[str, str]) -> DataFrame:
    """(query, cid) for several queries in one scan."""
    compiled = {name: of(text) for name, text in queries.items()}
    symbols = sorted({s for q in compiled.values() for s in q.symbols})

    def matched(parts):
        for part in parts:
            own = block_of(part.column("seq"), np.ones(part.num_rows), symbols)
            for name, q in compiled.items():
                cids = part.column("cid").filter(pa.array(end_bits(own, symbols, q).any(-1)))
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(cids), pa.string()), cids], ["query", "cid"])

    return seqs.select("cid", "seq").mapInArrow(matched, "query string, cid string")


def query_positions(seqs: DataFrame, query: str | Query, maximal: bool = False) -> DataFrame:
    """(cid, end): every position, counted from 1, where a match can end."""
    q = of(query)

    def matched(parts):
        for part in parts:
            own = block_of(part.column("seq"), np.ones(part.num_rows), q.symbols)
            bits = np.unpackbits(end_bits(own, q.symbols, q, maximal).view(np.uint8), axis=-1, bitorder="little")
            row, pos = np.nonzero(bits)
            yield pa.RecordBatch.from_arrays([part.column("cid").take(pa.array(row)), pa.array((pos + 1).astype(np.int32))], ["cid", "end"])

    return prefilter(seqs, q).select("cid", "seq").mapInArrow(matched, "cid string, end int")


def regex_text(q: Query) -> str:
    """The query as a regular expression over two characters per position, residue then label; anchored at the start."""

    def span(lo: int, hi: int | None) -> str:
        return f"{{{lo},{'' if hi is None else hi}}}"

    def one(symbol: str) -> str:
        s = re.escape(symbol)
        return f"(?:{s}.|.{s})"

    text = f"^(?:..){span(q.lead, None)}"
    for k, s in enumerate(q.segments):
        if k:
            text += f"(?:..){span(q.gaps[k - 1].min, q.gaps[k - 1].max)}"
        text += f"{one(s.symbol)}{span(s.lo, s.hi)}"
    return text + (f"(?:..){span(q.tail, q.tail)}" if q.tail else "")


def pair_strings(positions: DataFrame) -> DataFrame:
    """(cid, pairs): residue and label of each position, one character each."""
    rows = F.array_sort(F.collect_list(F.struct("pos", F.concat("residue", "label").alias("x"))))
    return positions.groupBy(F.col("seq_id").alias("cid")).agg(F.array_join(F.transform(rows, lambda r: r["x"]), "").alias("pairs"))


def by_regex(positions: DataFrame, query: str | Query) -> DataFrame:
    """(cid): an anchored regular expression in generated code; residues and labels of one character each."""
    return pair_strings(positions).where(F.col("pairs").rlike(regex_text(of(query)))).select("cid")


def runs_of(positions: DataFrame, symbols: list[str]) -> DataFrame:
    """(cid, symbol, first, last): the maximal runs of each symbol, the table of the segment method."""
    each = positions.select(F.col("seq_id").alias("cid"), "pos", F.explode(F.array("residue", "label")).alias("symbol")).where(F.col("symbol").isin(symbols)).distinct()
    island = F.col("pos") - F.row_number().over(Window.partitionBy("cid", "symbol").orderBy("pos"))
    return each.withColumn("island", island).groupBy("cid", "symbol", "island").agg(F.min("pos").alias("first"), F.max("pos").alias("last")).drop("island")


def by_segments(positions: DataFrame, query: str | Query, maximal: bool = False) -> DataFrame:
    """(cid): stored runs joined segment after segment; each join keeps the distinct ends reached so far."""
    q = of(query)
    runs = runs_of(positions, q.symbols)
    length = positions.groupBy(F.col("seq_id").alias("cid")).agg(F.max("pos").alias("n"))
    ends = None
    for k, s in enumerate(q.segments):
        own = runs.where(F.col("symbol") == s.symbol).drop("symbol")
        if maximal:
            size = F.col("last") - F.col("first") + 1
            own = own.where((size >= s.lo) & (size <= s.hi if s.hi is not None else F.lit(True)))
        if ends is None:
            low = F.greatest(F.col("first"), F.lit(q.lead + 1)) if not maximal else F.col("first")
            spans = own.where(F.col("first") > q.lead) if maximal else own
            spans = spans.select("cid", low.alias("a"), (F.col("first") if maximal else F.col("last")).alias("b"), "last")
        else:
            g = q.gaps[k - 1]
            met = own.join(ends, "cid")
            low = F.greatest(F.col("first"), F.col("end") + 1 + g.min)
            high = F.col("last") if g.max is None else F.least(F.col("last"), F.col("end") + 1 + g.max)
            spans = met.select("cid", low.alias("a"), (F.least(high, F.col("first")) if maximal else high).alias("b"), "last")
        starts = spans.where("a <= b")
        if maximal:
            ends = starts.select("cid", F.col("last").alias("end")).distinct()
        else:
            top = F.col("last") if s.hi is None else F.least(F.col("last"), F.col("b") + s.hi - 1)
            reach = starts.select("cid", (F.col("a") + s.lo - 1).alias("e"), top.alias("t")).where("e <= t")
            ends = reach.select("cid", F.explode(F.sequence("e", "t")).alias("end")).distinct()
    return ends.join(length, "cid").where(F.col("end") + q.tail <= F.col("n")).select("cid").distinct()


def query_patterns(seqs: DataFrame, query: str | Query) -> DataFrame:
    """(pattern, cid): every symbol string that the query accepts and a sequence holds, by mining at a support of one sequence.

    The query is an expression with windows; which sequences hold a pattern is read off its bitmaps, so blocks of sequences need
    nothing from each other.
    """
    q = of(query)
    automaton = compile_regex(mining_regex(q), q.symbols, windowed=True)

    def mined(parts):
        for part in parts:
            own = block_of(part.column("seq"), np.ones(part.num_rows), q.symbols)
            found = search_windows(own, 1, plan_of((0, 0)), automaton, q.symbols, allow_istep=False, keep_rows=True)
            answers = [(to_text([[q.symbols[c] for c in e] for e in f.pattern]), f.rows) for f in found if f.states & automaton.accept]
            at = np.concatenate([np.empty(0, np.int64), *(rows for _, rows in answers)])
            names = [text for text, rows in answers for _ in range(len(rows))]
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), part.column("cid").take(pa.array(at))], ["pattern", "cid"])

    return prefilter(seqs, q).select("cid", "seq").mapInArrow(mined, "pattern string, cid string")


def by_mining(seqs: DataFrame, query: str | Query) -> DataFrame:
    """(cid): the union of the sequences of all mined patterns."""
    return query_patterns(seqs, query).select("cid").distinct()


def query_supports(seqs: DataFrame, query: str | Query, min_sup=1, strategy: str = "auto") -> DataFrame:
    """mine() under the query's expression: the symbol strings that min_sup sequences hold, with their supports."""
    from gapseq.miner.planner import mine

    return mine(seqs, min_sup, (0, 0), mining_regex(of(query)), strategy=strategy, allow_istep=False)
