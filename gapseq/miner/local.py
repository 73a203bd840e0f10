"""All sequences in one task, depth first. For databases that the planner has measured."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame

from gapseq.kernel import search
from gapseq.miner.blocks import COUNTS, block, counted
from gapseq.miner.planner import Job


def run(seqs: DataFrame, job: Job) -> DataFrame:
    def mined(parts):
        batches = list(parts)
        if batches:
            found = search(block(pa.Table.from_batches(batches), job), job.threshold, job.gaps, job.automaton, list(job.items), **job.search_options)
            yield counted(((f.pattern, f.count) for f in found if job.final(f.states)), job)

    return seqs.select("seq", "weight").repartition(1).mapInArrow(mined, COUNTS)
