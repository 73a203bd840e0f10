"""Partition principle: what is frequent overall is frequent in some block at the same share. Two scans, only counts shuffled.

Pass one mines each block at its share of the threshold; the distinct finds are counted exactly in pass two. The share is
rounded up: if every block stayed below its rounded share, the sum would stay below the threshold. A block whose share is one
sequence finds everything, so partitions are united until a block's share is LEAST_SHARE sequences on average.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseq.kernel import search, trie_of
from gapseq.miner.blocks import COUNTS, blocks, counted
from gapseq.miner.planner import Job
from gapseq.pattern import encoded
from gapseq.plans.shared import written

#: Candidates counted per scan, and held by the driver at once; more are counted in several scans.
BATCH = 200_000
#: Sequences that a block's share of the threshold should come to.
LEAST_SHARE = 50


def count_patterns(seqs: DataFrame, job: Job, patterns: Iterable) -> DataFrame:
    """Exact counts of given patterns, each as elements: (elements, support_count), patterns without any occurrence included as 0."""
    known = list(dict.fromkeys(p for e in patterns if (p := encoded(e, job.items)) is not None))
    shared = seqs.sparkSession.sparkContext.broadcast(known)

    def counts(parts):
        trie, wanted = trie_of(shared.value), set(shared.value)
        total = dict.fromkeys(shared.value, 0)
        for own in blocks(parts, job):
            for f in search(own, 0, job.gaps, job.automaton if job.windowed else None, list(job.items), trie=trie):
                if f.pattern in wanted:
                    total[f.pattern] += f.count
        yield counted(total.items(), job)

    return seqs.select("seq", "weight").mapInArrow(counts, COUNTS).groupBy("elements").agg(F.sum("support_count").alias("support_count"))


def weighty(seqs: DataFrame, job: Job) -> DataFrame:
    """seqs in no more partitions than leave each its least share of the threshold; partitions are united, nothing is shuffled."""
    return seqs.coalesce(max(1, job.threshold // LEAST_SHARE))


def candidates(seqs: DataFrame, job: Job) -> DataFrame:
    """(elements): what some block finds frequent at its share."""

    def mined(parts):
        seen = set()
        for own in blocks(parts, job):
            share = max(1, -(-job.threshold * own.weight // max(1, job.total)))
            seen |= {f.pattern for f in search(own, share, job.gaps, job.automaton, list(job.items), **job.search_options) if job.final(f.states)}
        yield counted(((p, 0) for p in sorted(seen)), job)

    return weighty(seqs.select("seq", "weight"), job).mapInArrow(mined, COUNTS).select("elements").distinct()


def run(seqs: DataFrame, job: Job) -> DataFrame:
    found = written(candidates(seqs, job).withColumn("at", F.xxhash64("elements")), "candidates")
    n = -(-found.count() // BATCH) or 1
    out = None
    for k in range(n):
        part = count_patterns(seqs, job, [r.elements for r in found.where(F.pmod("at", F.lit(n)) == k).select("elements").collect()])
        out = part if out is None else out.unionByName(part)
    return out.where(F.col("support_count") >= job.threshold)
