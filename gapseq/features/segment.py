"""Regions: each maximal run of one label in an annotated sequence becomes a sequence of its own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def numbered_runs(positions: DataFrame, label: str = "label") -> DataFrame:
    """positions with run: 0, 1, ... along each sequence; null labels form runs as well."""
    w = Window.partitionBy("seq_id").orderBy("pos")
    starts = (~F.col(label).eqNullSafe(F.lag(label).over(w))) | (F.row_number().over(w) == 1)
    return positions.withColumn("_starts", starts.cast("int")).withColumn("run", F.sum("_starts").over(w.rowsBetween(Window.unboundedPreceding, 0)) - 1).drop("_starts")


def segment_regions(positions: DataFrame, label: str = "label", item: str = "residue") -> DataFrame:
    """(region_id, seq_id, region, start, len, items): one row per run. Windows and aggregation share one exchange by sequence."""
    held = numbered_runs(positions, label)
    rows = F.array_sort(F.collect_list(F.struct("pos", F.col(item).alias("item"))))
    grouped = held.groupBy("seq_id", "run").agg(F.min(label).alias("region"), F.min("pos").alias("start"), F.count("*").alias("len"), rows.alias("rows"))
    return grouped.select(F.concat_ws("#", "seq_id", F.col("run").cast("string")).alias("region_id"), "seq_id", "region", "start", "len", F.transform("rows", lambda r: r["item"]).alias("items"))


def split_regions(regions: DataFrame, region) -> tuple[DataFrame, DataFrame]:
    """The regions of one label, and all others; a null label is another."""
    own = F.col("region").eqNullSafe(F.lit(region))
    return regions.where(own), regions.where(~own)


def as_sequences(regions: DataFrame) -> DataFrame:
    """Regions as single-symbol sequences."""
    return regions.select(F.col("region_id").alias("cid"), F.transform("items", lambda i: F.array(i)).alias("seq"), F.col("len").cast("int").alias("n_pos"), F.lit(1).cast("bigint").alias("weight"))


def substitute(seqs: DataFrame, properties: dict[str, list[str]], mode: str = "both") -> DataFrame:
    """Elements with the properties of their residues added (both), instead of them (property), or as they are (residue).

    A position whose residue has no property becomes an empty set in property mode and keeps its place.
    """
    if mode == "residue":
        return seqs
    if mode not in ("both", "property"):
        raise ValueError(mode)
    if not properties:
        return seqs if mode == "both" else seqs.withColumn("seq", F.transform("seq", lambda e: F.array().cast("array<string>")))
    known = F.create_map(*[x for r, p in properties.items() for x in (F.lit(r), F.array(*map(F.lit, p)) if p else F.array().cast("array<string>"))])

    def replaced(e: Column) -> Column:
        own = F.flatten(F.transform(e, lambda r: F.coalesce(F.try_element_at(known, r), F.array().cast("array<string>"))))
        return F.array_sort(F.array_distinct(F.concat(e, own) if mode == "both" else own))

    return seqs.withColumn("seq", F.transform("seq", replaced))
