"""The methods that the constrained search is compared with. Results have the columns of mine()."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gapseq.automaton import compile_regex
from gapseq.baselines.idlists import next_level
from gapseq.features.score import pattern_support
from gapseq.features.segment import substitute
from gapseq.gaps import GapWindow
from gapseq.miner.planner import job_of, mine, shaped
from gapseq.model import item_counts, threshold_of, total_weight
from gapseq.pattern import text_of
from gapseq.plans.shared import settled, written


def mine_unconstrained(seqs: DataFrame, min_sup, **options) -> DataFrame:
    """The base bitmap search: no gap windows, no regex."""
    return mine(seqs, min_sup, GapWindow(), **options)


def mine_then_filter(seqs: DataFrame, min_sup, gaps=None, regex: str | None = None, **options) -> DataFrame:
    """Mines without constraints, then recounts the finds under the windows and keeps the valid ones."""
    free = mine_unconstrained(seqs, min_sup, **options)
    rows = free.select("elements").collect()
    if regex is not None:
        items = sorted({i for r in rows for e in r.elements for i in e})
        automaton = compile_regex(regex, items)
        rows = [r for r in rows if automaton.is_valid(r.elements)]
    count = threshold_of(min_sup, total_weight(seqs))
    return pattern_support(seqs, [r.elements for r in rows], gaps).where(F.col("support_count") >= count)


def id_lists(rows: DataFrame, min_count: int, lo: float, hi: float | None, max_len: int) -> DataFrame:
    """(pattern, n_elements, support_count) by joining lists of (sequence, end position) with each other.

    rows: (cid, pos, item), pos a place or a time. The next element stands after pos + lo and, with hi, not after pos + hi.
    """
    rows = written(rows.select("cid", F.col("pos").cast("double").alias("pos"), "item"), "idlist")
    width = max(hi - lo, 1.0) if hi is not None else None
    counted = lambda df: df.groupBy("pattern").agg(F.countDistinct("cid").alias("support_count")).where(F.col("support_count") >= min_count)
    lists = rows.select(text_of(F.array(F.array("item"))).alias("pattern"), "cid", F.col("pos").alias("end"))
    kept = counted(lists)
    out = kept.withColumn("n_elements", F.lit(1))
    usable = rows.join(kept.select("pattern"), text_of(F.array(F.array(rows["item"]))) == F.col("pattern"), "left_semi")
    usable = written(usable.withColumn("bin", F.floor(F.col("pos") / width)) if hi is not None else usable, "idlist")
    for n in range(2, max_len + 1):
        lists = written(lists.join(kept.select("pattern"), "pattern", "left_semi"), "idlist")
        near = F.col("pos") > F.col("end") + lo
        if hi is None:
            # What may follow any end may follow the first.
            met = lists.groupBy("pattern", "cid").agg(F.min("end").alias("end")).join(usable, "cid").where(near)
        else:
            # Bins as wide as the window: an end reaches two or three of them, however long the sequence is.
            bins = F.explode(F.sequence(F.floor((F.col("end") + lo) / width), F.floor((F.col("end") + hi) / width)))
            met = lists.withColumn("bin", bins).join(usable, ["cid", "bin"]).where(near & (F.col("pos") <= F.col("end") + hi))
        lists = met.select(F.concat_ws(" > ", "pattern", text_of(F.array(F.array("item")))).alias("pattern"), "cid", F.col("pos").alias("end")).distinct()
        lists = written(lists, "idlist")
        kept = counted(lists)
        if kept.isEmpty():
            break
        out = out.unionByName(kept.withColumn("n_elements", F.lit(n)))
    return out


def baseline_idlist(seqs: DataFrame, min_sup, gaps: GapWindow = GapWindow(), max_len: int = 5) -> DataFrame:
    """Lists of (sequence, end position) joined with each other, level by level. For single-item sequences; sets are refused, as their patterns would be
    left out. The driver holds the patterns found, which are the output."""
    seqs = settled(seqs, "sequences")
    job, _ = job_of(seqs, min_sup, gaps)
    if job.allow_istep:
        raise ValueError("elements of several items: the patterns of this method have one item per element")
    code = {i: k for k, i in enumerate(job.items)}
    level = {(code[r.item],): r.seq_count for r in item_counts(seqs).where(F.col("seq_count") >= job.threshold).collect()}
    found = dict(level)
    for _ in range(2, max_len + 1):
        if not level:
            break
        level = next_level(seqs, job.items, list(level), gaps, job.threshold)
        found |= level
    rows = [([[job.items[c]] for c in p], int(n)) for p, n in found.items()]
    return shaped(seqs.sparkSession.createDataFrame(rows, "elements array<array<string>>, support_count bigint"), job)


def mine_time_gaps(events: DataFrame, cid: Column, seconds: Column, item: Column, min_sup, min_seconds: float, max_seconds: float | None, max_len: int = 4) -> DataFrame:
    """Gaps in time: the next element is more than min_seconds and at most max_seconds later."""
    rows = events.select(cid.cast("string").alias("cid"), seconds.alias("pos"), item.alias("item"))
    total = rows.select("cid").distinct().count()
    found = id_lists(rows, threshold_of(min_sup, total), min_seconds, max_seconds, max_len)
    return found.select("pattern", "n_elements", "support_count", (F.col("support_count") / total).alias("support"))


def baseline_projection(seqs: DataFrame, min_sup: float, max_len: int = 10) -> DataFrame:
    """Prefix projection of the ML library: neither windows nor regex nor weights."""
    from pyspark.ml.fpm import PrefixSpan

    total = seqs.count()
    count = threshold_of(min_sup, total)
    # The library multiplies and rounds up; half a sequence less is safe from its rounding.
    found = PrefixSpan(minSupport=(count - 0.5) / max(1, total), maxPatternLength=max_len, sequenceCol="seq").findFrequentSequentialPatterns(seqs)
    each = F.transform("sequence", lambda e: F.array_sort(e))
    shapes = found.select(each.alias("elements"), F.col("freq").alias("support_count"))
    return shapes.select(text_of(F.col("elements")).alias("pattern"), F.size("elements").alias("n_elements"), "support_count", (F.col("support_count") / total).alias("support"))


def slid(seqs: DataFrame, slide: int) -> DataFrame:
    """Elements that may be assembled from the transactions of slide further positions."""
    n = F.size("seq")
    whole = F.transform(F.sequence(F.lit(1), n), lambda p: F.array_sort(F.array_distinct(F.flatten(F.slice("seq", p, slide + 1)))))
    return seqs.withColumn("seq", F.when(n > 0, whole).otherwise(F.col("seq")))


def baseline_levelwise(seqs: DataFrame, min_sup, gaps=None, max_len: int = 4, slide: int = 0, taxonomy: dict[str, list[str]] | None = None) -> DataFrame:
    """Generate and test: candidates of length k are two finds of k - 1 that overlap; each level is one counting scan.

    Overlaps drop the first and the last element, the only parts that must be frequent under a maximum gap. Single-item elements.
    taxonomy: item -> ancestors, which count as items of its element.
    """
    if taxonomy:
        seqs = substitute(seqs, taxonomy, "both")
    if slide:
        seqs = slid(seqs, slide)
    seqs = settled(seqs, "sequences")
    job, _ = job_of(seqs, min_sup, gaps)
    if job.allow_istep and not (slide or taxonomy):
        raise ValueError("elements of several items: the patterns of this method have one item per element")
    seen = lambda df: [tuple(i for (i,) in r.elements) for r in df.select("elements").collect()]
    known = written(pattern_support(seqs, [[[i]] for i in job.items], gaps).where(F.col("support_count") >= job.threshold), "level")
    out, level = known, seen(known)
    for _ in range(2, max_len + 1):
        by_head: dict[tuple, list[tuple]] = {}
        for p in level:
            by_head.setdefault(p[:-1], []).append(p)
        candidates = [[[i] for i in (*p, q[-1])] for p in level for q in by_head.get(p[1:], [])]
        if not candidates:
            break
        known = written(pattern_support(seqs, candidates, gaps).where(F.col("support_count") >= job.threshold), "level")
        level = seen(known)
        out = out.unionByName(known)
    return out


@dataclass(frozen=True)
class ItemFilter:
    """include and exclude act on the alphabet before mining; must_contain on the sequences before and the finds after it."""

    include: frozenset[str] | None = None
    exclude: frozenset[str] = frozenset()
    must_contain: frozenset[str] = frozenset()


def mine_item_constraints(seqs: DataFrame, min_sup, only: ItemFilter, gaps=None, **options) -> DataFrame:
    """Items that are ruled out leave blank positions. Only sequences with all required items can support an answer, so the others are left out of the
    search, though not of the total; patterns without the required items are dropped at the end."""
    keep = lambda i: (i.isin(sorted(only.include)) if only.include is not None else F.lit(True)) & ~i.isin(sorted(only.exclude) or [""])
    blanked = seqs.withColumn("seq", F.transform("seq", lambda e: F.filter(e, keep)))
    total = total_weight(seqs)
    able = blanked
    for item in sorted(only.must_contain):
        able = able.where(F.array_contains(F.flatten("seq"), item))
    found = mine(able, threshold_of(min_sup, total), gaps, **options).withColumn("support", F.col("support_count") / F.lit(max(1, total)))
    for item in sorted(only.must_contain):
        found = found.where(F.array_contains(F.flatten("elements"), item))
    return found


