"""The search tree with the verdict on every node, and the counters of a run; top-k mining."""

from __future__ import annotations

from collections import Counter
from collections.abc import Mapping
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from gapseq.functions.bits import USABLE
from gapseq.kernel import Found, Pattern, Prune, RegexCut, search, trie_of
from gapseq.miner.blocks import block, blocks
from gapseq.miner.levelwise import Node, cut_of, first_nodes, grown_by, judged, levels, wanted_of
from gapseq.miner.planner import ONE_TASK_BYTES, Job, job_of, mine
from gapseq.miner.two_pass import BATCH
from gapseq.model import threshold_of, total_weight
from gapseq.pattern import decoded, to_text
from gapseq.plans.shared import settled, written

TRACE = "pattern string, kind string, sup_free bigint, sup_gap bigint, state string, verdict string"


def mine_trace(seqs: DataFrame, min_sup, gaps=None, regex: str | None = None, **options) -> DataFrame:
    """Every node the search looked at: kept, valid (kept and accepting), open (no answer, but its last element may still grow), or cut by
    support, gap or regex.

    One task for what fits it, else level by level; the trace itself is the output, and levels hold it on the driver.
    """
    seqs = settled(seqs, "sequences")
    job, stats = job_of(seqs, min_sup, gaps, regex, **options)
    if stats["bytes"] > ONE_TASK_BYTES and stats["longest"] <= USABLE and not job.windowed:
        return _by_levels(seqs, job)

    def traced(parts):
        batches = list(parts)
        if not batches:
            return
        rows: list[tuple] = []

        def note(f: Found) -> None:
            accepting = job.automaton is not None and f.verdict == "kept" and bool(f.states & job.automaton.accept)
            state = None if f.states is None else ",".join(map(str, sorted(f.states)))
            rows.append((to_text(decoded(f.pattern, job.items)), f.kind, f.free_count, f.count, state, "valid" if accepting else f.verdict))

        for f in search(block(pa.Table.from_batches(batches), job), job.threshold, job.gaps, job.automaton, list(job.items), on_cut=note, **job.search_options):
            note(f)
        kinds = (pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
        columns = list(zip(*rows, strict=True)) if rows else [()] * 6
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["pattern", "kind", "sup_free", "sup_gap", "state", "verdict"])

    return seqs.select("seq", "weight").repartition(1).mapInArrow(traced, TRACE)


def _by_levels(seqs: DataFrame, job) -> DataFrame:
    rows: list[tuple] = []

    def note(pattern, gap_n: int, free_n: int, kind: str, verdict: str, states) -> None:
        state = None if states is None or verdict == "support" else ",".join(map(str, sorted(states)))
        rows.append((to_text(decoded(pattern, job.items)), kind, int(free_n), int(gap_n), state, verdict))

    for level in levels(seqs, job, on_cut=note):
        for n in level:
            valid = job.automaton is not None and bool(n.states & job.automaton.accept)
            # A pattern of one item, or whose last element was begun by its last item, came by an S-step.
            note(n.pattern, n.count, n.free_count, "S" if len(n.pattern[-1]) == 1 else "I", "valid" if valid else "kept", n.states)
    return seqs.sparkSession.createDataFrame(rows, TRACE)


def search_counters(trace: DataFrame) -> DataFrame:
    return trace.groupBy("verdict").agg(F.count("*").alias("nodes"))


@dataclass
class _Search:
    """One of several searches over the same sequences, as it stands after a level."""

    job: Job
    cut: RegexCut
    usable: list[int]
    verdicts: Counter
    nodes: list[Node]

    def note(self, pattern, gap_n: int, free_n: int, kind: str, verdict: str, states) -> None:
        self.verdicts[verdict] += 1

    def keep(self, nodes: list[Node]) -> None:
        self.nodes = nodes
        for n in nodes:
            if not n.open:
                self.verdicts["valid" if self.job.automaton is not None and n.states & self.job.automaton.accept else "kept"] += 1

    def asked(self) -> list[tuple[int, int, str, Pattern]]:
        return [(pid, c, kind, grown_by(self.nodes[pid].pattern, c, kind)) for pid, _, s, i in wanted_of(self.nodes, self.job) for kind, codes in (("S", s), ("I", i)) for c in codes]


def prune_counts(seqs: DataFrame, min_sup, gaps, regex: str | None, prunes: Mapping[str, Prune], **options) -> DataFrame:
    """(prune, verdict, nodes): the counters of the trace under each prune, nodes that no sequence holds included.

    What a pattern counts is the same under every prune, so the searches go level by level together: a level's candidates, of all prunes, are counted
    block by block in one scan, and the verdicts are given on the driver.
    """
    seqs = settled(seqs, "sequences")
    job, _ = job_of(seqs, min_sup, gaps, regex, **options)
    if job.windowed:
        raise ValueError("an expression with windows is counted state by state: trace each prune by itself")
    searches = {}
    first = {p[0][0]: free for p, (free, _) in both_counts(seqs, job, [((c,),) for c in range(len(job.items))]).items()}
    for name, prune in prunes.items():
        own = replace(job, prune=prune)
        cut = cut_of(own)
        s = searches[name] = _Search(own, cut, [k for k in range(len(job.items)) if cut.usable(k)], Counter(), [])
        s.keep(first_nodes(first, own, s.note, s.usable, cut))
    size = 1
    while job.max_items is None or size < job.max_items:
        asked = {name: s.asked() for name, s in searches.items()}
        counts = both_counts(seqs, job, list(dict.fromkeys(p for a in asked.values() for *_, p in a)))
        if not counts:
            break
        for name, s in searches.items():
            sums = [Row(pid=pid, code=c, kind=kind, free_n=counts[p][0], gap_n=counts[p][1]) for pid, c, kind, p in asked[name]]
            s.keep(judged(s.nodes, sums, s.job, s.note, s.usable, s.cut)[0])
        size += 1
    rows = [(name, verdict, n) for name, s in searches.items() for verdict, n in s.verdicts.items()]
    return seqs.sparkSession.createDataFrame(rows, "prune string, verdict string, nodes bigint")


def both_counts(seqs: DataFrame, job: Job, patterns: list[Pattern]) -> dict[Pattern, tuple[int, int]]:
    """What each pattern counts without and with the gap windows, exactly; BATCH of them in a scan."""
    out: dict[Pattern, tuple[int, int]] = {}
    for at in range(0, len(patterns), BATCH):
        some = patterns[at : at + BATCH]
        shared = seqs.sparkSession.sparkContext.broadcast(some)

        def counted(parts, shared=shared):
            trie, place = trie_of(shared.value), {p: k for k, p in enumerate(shared.value)}
            totals = np.zeros((2, len(place)), np.int64)
            for own in blocks(parts, job):
                for f in search(own, 0, job.gaps, None, list(job.items), trie=trie):
                    if (k := place.get(f.pattern)) is not None:
                        totals[:, k] += (f.free_count, f.count)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(place))), pa.array(totals[0]), pa.array(totals[1])], ["k", "free_n", "gap_n"])

        sums = seqs.select("seq", "weight").mapInArrow(counted, "k bigint, free_n bigint, gap_n bigint").groupBy("k").agg(F.sum("free_n").alias("free_n"), F.sum("gap_n").alias("gap_n"))
        out |= {some[r.k]: (r.free_n, r.gap_n) for r in sums.collect()}
        shared.unpersist()
    return out


def mine_topk(seqs: DataFrame, k: int, gaps=None, start: float = 0.5, **options) -> DataFrame:
    """The k most frequent patterns, ties by text: the threshold is halved until k are found or it is one sequence."""
    seqs = settled(seqs, "sequences")
    total = total_weight(seqs)
    count = threshold_of(start, total)
    while True:
        found = written(mine(seqs, count, gaps, **options), "found")
        if count == 1 or found.count() >= k:
            return found.orderBy(F.desc("support_count"), "pattern").limit(k)
        count = max(1, count // 2)
