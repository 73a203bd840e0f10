"""The three phases in one call: regions and substitution, extraction, filtering with scores and uniqueness."""

from __future__ import annotations

from pyspark.sql import DataFrame

from gapseq.features.score import filter_features, rank_features, score_features, uniqueness
from gapseq.features.segment import as_sequences, segment_regions, split_regions, substitute
from gapseq.miner.planner import mine


def extract_features(region_seqs: DataFrame, min_sup, gaps=None, regex: str | None = None, **options) -> DataFrame:
    return mine(region_seqs, min_sup, gaps, regex, **options)


def feature_pipeline(positions: DataFrame, region, properties: dict[str, list[str]] | None = None, mode: str = "residue", min_sup=0.01, gaps=None, regex: str | None = None, min_len: int = 1, weights: tuple[float, float, float] = (1.0, 1.0, 1.0), uniqueness_mode: str = "exact", **options) -> DataFrame:
    """positions: (seq_id, pos, residue, label). Features of the label's regions, scored and ranked."""
    own, other = split_regions(segment_regions(positions), region)
    properties = properties or {}
    names = sorted({p for v in properties.values() for p in v})
    own, other = (substitute(as_sequences(x), properties, mode) for x in (own, other))
    macros = {"properties": properties, "property_items": names} if regex else {}
    found = extract_features(own, min_sup, gaps, regex, **macros, **options)
    scored = score_features(filter_features(found, min_len=min_len), *weights, property_items=names)
    return rank_features(uniqueness(scored, other, gaps, uniqueness_mode))
