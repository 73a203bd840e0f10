"""One task per first item: it gets the sequences that hold the item and searches the subtree below it, depth first."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseq.kernel import search
from gapseq.miner.blocks import COUNTS, block, counted
from gapseq.miner.planner import Job


def run(seqs: DataFrame, job: Job) -> DataFrame:
    held = F.array_distinct(F.flatten("seq"))
    roots = F.array_intersect(held, F.array(*[F.lit(i) for i in job.items])) if job.items else F.array().cast("array<string>")
    dealt = seqs.select("weight", "seq", F.explode(roots).alias("root"))

    def subtree(key, rows):
        # Items that are not frequent with the root are left out by the search itself.
        code = job.items.index(key[0].as_py())
        own = block(rows, job)
        found = _below(own, code, job)
        return pa.Table.from_batches([counted(found, job)])

    return dealt.groupBy("root").applyInArrow(subtree, COUNTS)


def _below(own, code: int, job: Job):
    """Frequent patterns that start with the item: other items stay usable below it."""
    for f in search(own, job.threshold, job.gaps, job.automaton, list(job.items), first=code, **job.search_options):
        if job.final(f.states):
            yield f.pattern, f.count
