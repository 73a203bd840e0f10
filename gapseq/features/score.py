"""Filtering, scoring and ranking of mined features, and their uniqueness to a region."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gapseq.automaton import compile_regex
from gapseq.gaps import plan_of
from gapseq.kernel import Prune
from gapseq.miner.planner import Job, mine, shaped
from gapseq.miner.two_pass import count_patterns
from gapseq.model import item_dictionary, total_weight
from gapseq.pattern import elements_of
from gapseq.plans.shared import settled, written


def apr(elements: Column, property_items: Iterable[str]) -> Column:
    """Elements made of residues alone per element with a property; without any of the latter, the number of elements."""
    props = F.array(*map(F.lit, sorted(property_items))) if property_items else F.array().cast("array<string>")
    mixed = F.size(F.filter(elements, lambda e: F.arrays_overlap(e, props)))
    return F.when(mixed == 0, F.size(elements).cast("double")).otherwise((F.size(elements) - mixed) / mixed)


def score_features(features: DataFrame, a: float, b: float, c: float, property_items: Iterable[str] = ()) -> DataFrame:
    """features with apr and score = a * length + b * apr + c * support; the weights must not be negative."""
    if min(a, b, c) < 0:
        raise ValueError("weights must not be negative")
    with_apr = features.withColumn("apr", apr(F.col("elements"), property_items))
    return with_apr.withColumn("score", F.lit(float(a)) * F.size("elements") + F.lit(float(b)) * F.col("apr") + F.lit(float(c)) * F.col("support"))


def filter_features(features: DataFrame, min_len: int | None = None, min_sup: float | None = None, regex: str | None = None, alphabet: Iterable[str] = (), top: int | None = None, by: str = "support", **regex_options) -> DataFrame:
    """Keeps long enough, frequent enough, valid and top features, in this order; ties in by go by pattern."""
    if min_len is not None:
        features = features.where(F.size("elements") >= min_len)
    if min_sup is not None:
        features = features.where(F.col("support") >= min_sup)
    if regex is not None:
        automaton = compile_regex(regex, alphabet, **regex_options)
        valid = F.udf(lambda e: automaton.is_valid(e or []), "boolean", useArrow=True)
        features = features.where(valid("elements"))
    return features.orderBy(F.desc(by), "pattern").limit(top) if top is not None else features


def pattern_support(seqs: DataFrame, patterns: Iterable, gaps=None) -> DataFrame:
    """Exact support of given patterns, as text or as elements, those that never occur included: the same columns as mine()."""
    wanted = sorted(set(map(elements_of, patterns)))
    seqs = settled(seqs, "counted")
    items = tuple(sorted({i for p in wanted for e in p for i in e}))
    job = Job(items, 1, total_weight(seqs), plan_of(gaps), None, Prune(), "linear", None, None, True)
    return shaped(count_patterns(seqs, job, wanted), job)


def uniqueness(features: DataFrame, outside: DataFrame, gaps=None, mode: str = "exact", floor: float = 0.01, **mine_options) -> DataFrame:
    """features with support_outside, uniqueness (support / support_outside) and exclusive.

    exact: the features are counted outside. floored: outside is mined at the floor, so that rarer features have no figure.
    Never found outside: uniqueness null and exclusive true.
    """
    features = written(features, "features")
    if mode == "exact":
        other = pattern_support(outside, [r.elements for r in features.select("elements").distinct().collect()], gaps)
    elif mode == "floored":
        other = mine(outside, floor, gaps, **mine_options)
    else:
        raise ValueError(mode)
    other = other.select("elements", F.col("support").alias("support_outside"))
    joined = features.join(other, "elements", "left")
    ratio = F.when(F.col("support_outside") > 0, F.col("support") / F.col("support_outside"))
    return joined.withColumn("uniqueness", ratio).withColumn("exclusive", F.coalesce(F.col("support_outside") == 0, F.lit(mode == "exact")))


def rank_features(features: DataFrame, by: tuple[str, ...] = ("length", "apr", "support", "rarity")) -> DataFrame:
    """Percent ranks by each criterion (1: best) and their mean as promise. Rarity is low support outside."""
    keys = {"length": F.col("n_elements").asc(), "apr": F.col("apr").asc(), "support": F.col("support").asc(), "rarity": F.col("support_outside").desc()}
    out = features
    for name in by:
        out = out.withColumn(f"rank_{name}", F.percent_rank().over(Window.orderBy(keys[name])))
    return out.withColumn("promise", sum((F.col(f"rank_{n}") for n in by), F.lit(0.0)) / len(by))


def implied_precision(u: Column) -> Column:
    """The precision that a uniqueness implies when both sides have equal priors: u / (u + 1)."""
    return u / (u + 1)


def sequence_rules(patterns: DataFrame, min_conf: float) -> DataFrame:
    """Rules prefix => extension with confidence support(extension) / support(prefix)."""
    p = patterns.where("n_elements > 1").withColumn("head", F.slice("elements", 1, F.size("elements") - 1))
    base = patterns.select(F.col("elements").alias("head"), F.col("pattern").alias("prefix"), F.col("support_count").alias("prefix_count"))
    rules = p.join(base, "head").withColumn("confidence", F.col("support_count") / F.col("prefix_count"))
    return rules.where(F.col("confidence") >= min_conf).select("prefix", "pattern", "support_count", "prefix_count", "confidence")


def reduction(curve: DataFrame, by: str, size: str) -> DataFrame:
    """A size curve with the share that each setting removes against the largest."""
    return curve.withColumn("removed", 1 - F.col(size) / F.max(size).over(Window.partitionBy()))


def known_items(seqs: DataFrame) -> list[str]:
    return [r.item for r in item_dictionary(seqs).select("item").collect()]
