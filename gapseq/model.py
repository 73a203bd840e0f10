"""Sequence databases as DataFrames.

Transactions: (cid STRING, tid INT, items ARRAY<STRING>). Sequences: (cid STRING, seq ARRAY<ARRAY<STRING>>, n_pos INT,
weight BIGINT). Items of an element are sorted and distinct; positions count from 1.
"""

from __future__ import annotations

from fractions import Fraction
from math import ceil

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gapseq.functions.bits import USABLE
from gapseq.plans.shared import settled


def as_set(items: Column) -> Column:
    """Sorted, distinct, without nulls; null gives the empty set."""
    return F.array_sort(F.array_distinct(F.array_compact(F.coalesce(items, F.array().cast("array<string>")))))


def from_transactions(df: DataFrame, cid: Column, order_by: list[Column], items: Column, key_dups: str = "rank") -> DataFrame:
    """Transactions numbered per cid. items: a string or an array of strings.

    key_dups: "rank" numbers every row on its own; "merge" unites rows that are equal in order_by into one element.
    """
    as_array = items if dict(df.select(items.alias("x")).dtypes)["x"].startswith("array") else F.array(items)
    keyed = df.select(cid.cast("string").alias("cid"), *[c.alias(f"_k{k}") for k, c in enumerate(order_by)], as_array.alias("items"))
    keys = [f"_k{k}" for k in range(len(order_by))]
    if key_dups == "merge":
        keyed = keyed.groupBy("cid", *keys).agg(F.flatten(F.collect_set("items")).alias("items"))
    elif key_dups != "rank":
        raise ValueError(key_dups)
    tid = F.row_number().over(Window.partitionBy("cid").orderBy(*keys))
    return keyed.select("cid", tid.alias("tid"), as_set(F.col("items")).alias("items"))


def to_sequences(db: DataFrame) -> DataFrame:
    """One row per cid; transactions whose set is empty keep their position."""
    rows = F.array_sort(F.collect_list(F.struct("tid", "items")))
    return db.groupBy("cid").agg(F.transform(rows, lambda r: r["items"]).alias("seq")).select("cid", "seq", F.size("seq").alias("n_pos"), F.lit(1).cast("bigint").alias("weight"))


def to_transactions(seqs: DataFrame) -> DataFrame:
    return seqs.select("cid", F.posexplode("seq").alias("p", "items")).select("cid", (F.col("p") + 1).alias("tid"), "items")


def from_strings(df: DataFrame, seq_id: str, residues: str, labels: str | None = None, on_length_mismatch: str = "error") -> DataFrame:
    """Positions (seq_id, pos, residue, label) of annotated strings. A label string of another length is an error or cuts both."""
    r = F.filter(F.split(F.coalesce(F.col(residues), F.lit("")), ""), lambda c: c != "")
    if labels is None:
        return df.select(F.col(seq_id).cast("string").alias("seq_id"), F.posexplode(r).alias("p", "residue")).select("seq_id", (F.col("p") + 1).alias("pos"), "residue", F.lit(None).cast("string").alias("label"))
    q = F.filter(F.split(F.coalesce(F.col(labels), F.lit("")), ""), lambda c: c != "")
    both = F.zip_with(r, q, lambda a, b: F.struct(a.alias("residue"), b.alias("label")))
    if on_length_mismatch == "error":
        both = F.when(F.size(r) == F.size(q), both).otherwise(F.raise_error(F.lit("labels and residues differ in length")).cast("array<struct<residue:string,label:string>>"))
    elif on_length_mismatch == "truncate":
        both = F.slice(both, F.lit(1), F.least(F.size(r), F.size(q)))
    else:
        raise ValueError(on_length_mismatch)
    return df.select(F.col(seq_id).cast("string").alias("seq_id"), F.posexplode(both).alias("p", "x")).select("seq_id", (F.col("p") + 1).alias("pos"), "x.residue", "x.label")


def item_counts(seqs: DataFrame) -> DataFrame:
    """(item, seq_count): the weight of the sequences that hold each item."""
    held = seqs.select("weight", F.explode(F.array_distinct(F.flatten("seq"))).alias("item"))
    return held.groupBy("item").agg(F.sum("weight").alias("seq_count"))


def item_dictionary(seqs: DataFrame) -> DataFrame:
    """(item, code, seq_count): items by text order; seq_count is the weight of the sequences that hold the item.

    Items are sorted in ranges; a code is the number of items in the ranges before and the place in its own, so that no task takes the whole alphabet.
    """
    ranged = settled(item_counts(seqs).repartitionByRange("item").withColumn("part", F.spark_partition_id()), "alphabet")
    sizes = ranged.groupBy("part").agg(F.count("*").alias("n"))
    # One row per range.
    before = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    place = F.row_number().over(Window.partitionBy("part").orderBy("item")) - 1
    return ranged.withColumn("place", place).join(F.broadcast(before), "part").select("item", (F.col("before") + F.col("place")).cast("int").alias("code"), "seq_count")


def to_bitmaps(seqs: DataFrame) -> DataFrame:
    """(cid, weight, item, bits BIGINT): one word per item of a sequence; sequences longer than a word are an error."""
    placed = seqs.select("cid", "weight", "n_pos", F.posexplode("seq").alias("p", "items")).select("cid", "weight", "n_pos", "p", F.explode("items").alias("item"))
    bit = F.when(F.col("p") < USABLE, F.expr("shiftleft(1L, p)")).otherwise(F.raise_error(F.lit("a sequence is longer than one word")).cast("bigint"))
    return placed.groupBy("cid", "weight", "item").agg(F.bit_or(bit).alias("bits"))


def to_bitmap_map(seqs: DataFrame) -> DataFrame:
    """(cid, weight, bits MAP<STRING, BIGINT>): one row per sequence, the words of its items by item."""
    return to_bitmaps(seqs).groupBy("cid", "weight").agg(F.map_from_entries(F.collect_list(F.struct("item", "bits"))).alias("bits"))


def to_bitmap_words(seqs: DataFrame) -> DataFrame:
    """(cid, weight, item, words ARRAY<BIGINT>): words of 63 positions, for sequences of any length."""
    placed = seqs.select("cid", "weight", "n_pos", F.posexplode("seq").alias("p", "items")).select("cid", "weight", "n_pos", F.floor(F.col("p") / USABLE).cast("int").alias("w"), (F.col("p") % USABLE).alias("q"), F.explode("items").alias("item"))
    words = placed.groupBy("cid", "weight", "n_pos", "item", "w").agg(F.bit_or(F.expr("shiftleft(1L, q)")).alias("bits"))
    held = words.groupBy("cid", "weight", "n_pos", "item").agg(F.map_from_entries(F.collect_list(F.struct("w", "bits"))).alias("m"))
    every = F.sequence(F.lit(0), F.floor((F.col("n_pos") - 1) / USABLE).cast("int"))
    return held.select("cid", "weight", "item", F.transform(every, lambda w: F.coalesce(F.try_element_at("m", w), F.lit(0).cast("bigint"))).alias("words"))


def bitmap_rows(db: DataFrame, items: list[str] | None = None) -> DataFrame:
    """Transactions with one 0/1 column per item."""
    each = db.select("cid", "tid", F.explode_outer("items").alias("item")).withColumn("one", F.lit(1))
    return each.groupBy("cid", "tid").pivot("item", items).agg(F.max("one")).na.fill(0)


def collapse(seqs: DataFrame) -> DataFrame:
    """Identical sequences as one row whose weight is their sum; cid is the lowest."""
    return seqs.groupBy("seq", "n_pos").agg(F.min("cid").alias("cid"), F.sum("weight").alias("weight")).select("cid", "seq", "n_pos", "weight")


def total_weight(seqs: DataFrame) -> int:
    return int(seqs.agg(F.coalesce(F.sum("weight"), F.lit(0))).first()[0])


def threshold_of(min_sup: float | int | str, total: int) -> int:
    """A fraction becomes the least whole count that reaches it, in exact arithmetic; an int is a count."""
    if isinstance(min_sup, int):
        count = min_sup
    else:
        count = ceil(Fraction(str(min_sup)) * total)
    if Fraction(str(min_sup)) <= 0:
        raise ValueError("min_sup must be above 0")
    return max(1, count)
