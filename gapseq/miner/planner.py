"""mine(): one call, four ways to run it, one result."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseq.automaton import Automaton, compile_regex
from gapseq.gaps import GapPlan, GapWindow, plan_of
from gapseq.kernel import Prune
from gapseq.model import item_counts, threshold_of
from gapseq.pattern import text_of
from gapseq.plans.shared import settled

RESULT = "pattern string, elements array<array<string>>, n_elements int, n_items int, support_count bigint, support double"
#: Frequent items that a run may have: they become the columns of the bitmaps.
MOST_ITEMS = 100_000
#: Estimated bytes up to which one task mines alone.
ONE_TASK_BYTES = 64 << 20
#: Bitmaps that a search holds at once for each item's: along a path of the tree, without and with windows.
HELD_AT_ONCE = 4


@dataclass(frozen=True)
class Job:
    """All that a strategy needs; small, sent to tasks as it is."""

    items: tuple[str, ...]
    threshold: int
    total: int
    gaps: GapPlan
    automaton: Automaton | None
    prune: Prune
    itemset_mode: str
    max_len: int | None
    max_items: int | None
    allow_istep: bool

    @property
    def search_options(self) -> dict:
        return {"prune": self.prune, "itemset_mode": self.itemset_mode, "max_len": self.max_len, "max_items": self.max_items, "allow_istep": self.allow_istep}

    @property
    def windowed(self) -> bool:
        """Whether the expression sets gap windows of its own, so that patterns cannot be counted without it."""
        return self.automaton is not None and self.automaton.windowed

    def final(self, states: frozenset[int] | None) -> bool:
        """Whether a kept node is an answer: with a regex only a valid one, or any legal one where the final test is off."""
        return self.automaton is None or bool(states & self.automaton.accept if self.prune.final_valid else states)


def job_of(seqs: DataFrame, min_sup, gaps=None, regex: str | Automaton | None = None, *, properties=None, property_items=(), max_len=None, max_items=None, itemset_mode="linear", prune: Prune = Prune(), allow_istep: bool | None = None) -> tuple[Job, dict]:
    """Counts items and sequences once. Positions of items that are not frequent stay, as blanks."""
    held = F.aggregate(F.flatten("seq"), F.lit(0).cast("bigint"), lambda a, i: a + F.octet_length(i) + 8)
    size = seqs.agg(
        F.coalesce(F.sum("weight"), F.lit(0)).alias("w"), F.count("*").alias("n"), F.coalesce(F.avg("n_pos"), F.lit(0.0)).alias("c"), F.coalesce(F.max("n_pos"), F.lit(0)).alias("longest"),
        F.coalesce(F.max(F.array_max(F.transform("seq", lambda e: F.size(e)))), F.lit(0)).alias("widest"), F.coalesce(F.sum(held + 8 * F.col("n_pos") + 16), F.lit(0)).alias("held"),
    ).first()
    threshold = threshold_of(min_sup, int(size.w))
    # Numbered here, after the collect: the list is bounded, the alphabet is not.
    rows = item_counts(seqs).where(F.col("seq_count") >= threshold).limit(MOST_ITEMS + 1).collect()
    if len(rows) > MOST_ITEMS:
        raise ValueError(f"more than {MOST_ITEMS} frequent items; raise min_sup")
    items = tuple(sorted(r.item for r in rows))
    automaton = compile_regex(regex, items, properties, property_items) if isinstance(regex, str) else regex
    istep = size.widest > 1 if allow_istep is None else allow_istep
    job = Job(items, threshold, int(size.w), plan_of(gaps), automaton, prune, itemset_mode, max_len, max_items, istep)
    words = -(-int(size.longest) // 64) or 1
    return job, {"sequences": int(size.n), "mean": float(size.c), "longest": int(size.longest), "bytes": int(size.held) + HELD_AT_ONCE * int(size.n) * words * 8 * max(1, len(items))}


def choose(job: Job, stats: dict) -> str:
    """One task for what surely fits it, strings, bitmaps and search together; else two passes, or prefix tasks where the threshold is too low to be shared
    among blocks."""
    from gapseq.miner.two_pass import LEAST_SHARE

    if stats["bytes"] <= ONE_TASK_BYTES:
        return "local"
    return "two_pass" if job.threshold >= 2 * LEAST_SHARE else "prefix_tasks"


def mine(seqs: DataFrame, min_sup, gaps: GapWindow | GapPlan | tuple | None = None, regex: str | None = None, *, strategy: str = "auto", **options) -> DataFrame:
    """All sequential patterns that reach min_sup, keep the gap windows and, with a regex, are valid.

    Returns pattern, elements, n_elements, n_items, support_count and support. min_sup: a fraction of all sequences, empty
    ones included, or an int count.
    """
    from gapseq.miner import levelwise, local, prefix_tasks, two_pass

    # Sizes, items and the search read the sequences in turn; building them once is cheaper than thrice.
    seqs = settled(seqs, "sequences")
    job, stats = job_of(seqs, min_sup, gaps, regex, **options)
    run = {"local": local.run, "levelwise": levelwise.run, "two_pass": two_pass.run, "prefix_tasks": prefix_tasks.run}[choose(job, stats) if strategy == "auto" else strategy]
    return shaped(run(seqs, job), job)


def shaped(counts: DataFrame, job: Job) -> DataFrame:
    """(elements, support_count) as the result's columns."""
    return counts.select(
        text_of(F.col("elements")).alias("pattern"), "elements", F.size("elements").alias("n_elements"), F.aggregate("elements", F.lit(0), lambda a, e: a + F.size(e)).alias("n_items"),
        F.col("support_count").cast("bigint").alias("support_count"), (F.col("support_count") / F.lit(max(1, job.total))).alias("support"),
    )
