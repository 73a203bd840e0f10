"""All patterns of one length in one job, in native columns.

The frontier has a row per pattern and sequence with the end positions as a BIGINT. A level joins it with the sequence's item bitmaps, one
row per cid, and with its node's candidates; only the items that are candidates become rows, and two weights are summed per candidate. Of
those sums alone what can survive comes to the driver. The frontier of each level is written, so lineage does not pile up; the next level's join shuffles it by cid again,
which is why deep runs over large inputs are better served by two_pass. For sequences of up to 63 positions; longer ones take the other strategies.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gapseq.functions.bits import advance, after_first
from gapseq.kernel import Pattern, RegexCut
from gapseq.miner.planner import Job
from gapseq.model import to_bitmaps
from gapseq.pattern import decoded
from gapseq.plans.shared import written

#: Numbers of a table that is broadcast; a longer one is shuffled.
MOST_BROADCAST = 1_000_000


@dataclass
class Node:
    pattern: Pattern
    states: frozenset[int] | None
    before: frozenset[int] | None
    s_items: list[int]
    i_items: list[int]
    count: int = 0
    free_count: int = 0
    #: no answer itself, but its last element may still grow into one
    open: bool = False


def cut_of(job: Job) -> RegexCut:
    return RegexCut(job.automaton, job.prune.regex, job.itemset_mode, job.items, job.max_len, job.max_items, job.allow_istep)


def first_nodes(counts: dict[int, int], job: Job, on_cut, usable: list[int], cut: RegexCut) -> list[Node]:
    """The nodes of one item."""
    frequent = [c for c in usable if counts.get(c, 0) >= job.threshold]
    nodes: list[Node] = []
    for c in frequent:
        states = job.automaton.step(frozenset([0]), job.items[c]) if job.automaton else None
        before = frozenset([0]) if job.automaton else None
        why = cut(states, before, ((c,),), frequent)
        if why and on_cut:
            on_cut(((c,),), counts[c], counts[c], "S", why, states)
        if why != "regex":
            nodes.append(Node(((c,),), states, before, frequent, [i for i in frequent if i > c], counts[c], counts[c], why == "open"))
    return nodes


def wanted_of(nodes: list[Node], job: Job) -> list[tuple[int, int, list[int], list[int]]]:
    """(node, depth, items for a new element, items for the last element) of the nodes that have candidates."""
    wanted = []
    for pid, n in enumerate(nodes):
        s_codes = n.s_items if job.max_len is None or len(n.pattern) < job.max_len else []
        i_codes = n.i_items if job.allow_istep else []
        if s_codes or i_codes:
            wanted.append((pid, len(n.pattern), list(map(int, s_codes)), list(map(int, i_codes))))
    return wanted


def grown_by(pattern: Pattern, code: int, kind: str) -> Pattern:
    return (*pattern, (code,)) if kind == "S" else (*pattern[:-1], (*pattern[-1], code))


def levels(seqs: DataFrame, job: Job, on_cut=None):
    """Yields the surviving nodes level by level, as lists."""
    spark = seqs.sparkSession
    if job.windowed:
        raise ValueError("an expression with windows keeps positions state by state: take another strategy")
    codes = F.create_map(*[x for k, i in enumerate(job.items) for x in (F.lit(i), F.lit(k))]) if job.items else None
    if codes is None:
        return
    cut = cut_of(job)
    usable = [k for k in range(len(job.items)) if cut.usable(k)]
    bitmaps = to_bitmaps(seqs).where(F.col("item").isin(list(job.items))).select("cid", "weight", F.element_at(codes, F.col("item")).alias("code"), "bits")
    bitmaps = written(bitmaps.repartition("cid"), "bitmaps")
    # A sequence has 63 positions at most, so its items are a short list.
    held = written(bitmaps.groupBy("cid", "weight").agg(F.collect_list(F.struct("code", "bits")).alias("held")), "held")
    counts = {r.code: r.n for r in bitmaps.groupBy("code").agg(F.sum("weight").alias("n")).collect()}
    nodes = first_nodes(counts, job, on_cut, usable, cut)
    yield [n for n in nodes if not n.open]
    alive = {n.pattern[0][0]: k for k, n in enumerate(nodes)}
    frontier = bitmaps.where(F.col("code").isin(list(alive)) if alive else F.lit(False)).select(_mapped(F.col("code"), alive).alias("pid"), "cid", F.col("bits").alias("free"), F.col("bits").alias("gap"))
    two, size = not job.gaps.free, 1
    while nodes and (job.max_items is None or size < job.max_items):
        wanted = wanted_of(nodes, job)
        if not wanted:
            return
        cands = _sized(spark.createDataFrame(wanted, "pid int, depth int, s_codes array<int>, i_codes array<int>"), sum(2 + len(s) + len(i) for _, _, s, i in wanted))
        met = frontier.join(held, "cid").join(cands, "pid")
        asked = lambda codes, kind: F.transform(F.filter("held", lambda x: F.array_contains(codes, x["code"])), lambda x: F.struct(F.lit(kind).alias("kind"), x["code"].alias("code"), x["bits"].alias("bits")))
        joined = met.select("pid", "depth", "cid", "weight", "free", "gap", F.inline(F.concat(asked(F.col("s_codes"), "S"), asked(F.col("i_codes"), "I"))))
        is_s = F.col("kind") == "S"
        free = F.when(is_s, after_first(F.col("free"))).otherwise(F.col("free")).bitwiseAND(F.col("bits"))
        gap = F.when(is_s, _by_depth(F.col("gap"), job)).otherwise(F.col("gap")).bitwiseAND(F.col("bits")) if two else free
        grown = joined.select("pid", "code", "kind", "cid", "weight", free.alias("free"), gap.alias("gap")).where("free <> 0")
        sums = grown.groupBy("pid", "code", "kind").agg(F.sum("weight").alias("free_n"), F.sum(F.when(F.col("gap") != 0, F.col("weight")).otherwise(0)).alias("gap_n"))
        if on_cut is None:
            # What is below the threshold without windows is neither a node nor in a list, unless lists are off.
            prunes = job.prune.lists and job.prune.count == "double"
            sums = sums.where(F.col("free_n" if prunes else "gap_n") >= job.threshold)
        sums = sums.collect()
        nodes, frontier = _next(nodes, sums, grown, job, on_cut, usable, cut)
        if nodes:
            frontier = written(frontier, "frontier")
            yield [n for n in nodes if not n.open]
        size += 1


def _sized(df: DataFrame, n: int) -> DataFrame:
    """df with a broadcast hint while its numbers are few."""
    return F.broadcast(df) if n <= MOST_BROADCAST else df


def _mapped(code: Column, table: dict) -> Column:
    if not table:
        return F.lit(None).cast("int")
    return F.element_at(F.create_map(*[x for k, v in table.items() for x in (F.lit(k), F.lit(v))]), code)


def _by_depth(gap: Column, job: Job) -> Column:
    windows = job.gaps.windows
    out = advance(gap, windows[-1])
    for d in range(len(windows) - 1, 0, -1):
        out = F.when(F.col("depth") == d, advance(gap, windows[d - 1])).otherwise(out)
    return out


def judged(nodes: list[Node], sums, job: Job, on_cut, usable, cut: RegexCut) -> tuple[list[Node], list[tuple[int, int, str, int]]]:
    """Survivors of a level, and (parent, code, kind, place) of each. Lists shrink by the unconstrained counts only.

    sums: pid, code, kind, free_n and gap_n of each candidate.
    """
    prune = job.prune.lists and job.prune.count == "double"
    passed: dict[tuple[int, str], list[int]] = {}
    for r in sums:
        if not prune or r.free_n >= job.threshold:
            passed.setdefault((r.pid, r.kind), []).append(r.code)
    out, keys = [], []
    for r in sorted(sums, key=lambda r: (r.pid, r.kind, r.code)):
        parent = nodes[r.pid]
        item = job.items[r.code]
        pattern = grown_by(parent.pattern, r.code, r.kind)
        states = before = None
        if job.automaton:
            if r.kind == "S":
                states, before = job.automaton.step(parent.states, item), parent.states
            else:
                before = parent.before
                states = job.automaton.step(parent.states, item) if job.itemset_mode == "linear" else parent.states | job.automaton.step(before, item)
        if prune and r.free_n < job.threshold:
            why = "support"
        else:
            why = cut(states, before, pattern, passed.get((r.pid, r.kind), ()) if prune else usable)
            if why != "regex" and r.gap_n < job.threshold:
                why = "gap" if r.free_n >= job.threshold else "support"
        if why and on_cut:
            on_cut(pattern, r.gap_n, r.free_n, r.kind, why, states)
        if why not in (None, "open"):
            continue
        full = job.max_len is not None and len(parent.pattern) >= job.max_len
        s_list = parent.s_items if full else passed.get((r.pid, "S"), [])
        own = s_list if r.kind == "S" else passed.get((r.pid, "I"), [])
        out.append(Node(pattern, states, before, sorted(s_list) if prune else usable, [i for i in (own if prune else usable) if i > r.code], r.gap_n, r.free_n, why == "open"))
        keys.append((r.pid, r.code, r.kind, len(out) - 1))
    return out, keys


def _next(nodes: list[Node], sums, grown: DataFrame, job: Job, on_cut, usable, cut: RegexCut) -> tuple[list[Node], DataFrame]:
    """Survivors of a level and their frontier."""
    out, keys = judged(nodes, sums, job, on_cut, usable, cut)
    if not out:
        return [], grown
    kept = _sized(grown.sparkSession.createDataFrame(keys, "pid int, code int, kind string, child int"), len(keys))
    return out, grown.join(kept, ["pid", "code", "kind"]).select(F.col("child").alias("pid"), "cid", "free", "gap")


def run(seqs: DataFrame, job: Job) -> DataFrame:
    rows = [(decoded(n.pattern, job.items), int(n.count)) for level in levels(seqs, job) for n in level if job.final(n.states)]
    kind = T.StructType([T.StructField("elements", T.ArrayType(T.ArrayType(T.StringType()))), T.StructField("support_count", T.LongType())])
    return seqs.sparkSession.createDataFrame(rows, kind)
