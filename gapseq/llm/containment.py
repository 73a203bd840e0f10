"""Containment search: which short items lie inside which documents, whole texts, native columns only.

Items are partitioned by size. For each size class documents are read through overlapping windows long enough for any
item of the class and short enough that an item fills a fixed share of its window; each window is reduced to a sketch and
sketch values are looked up among the items' shingles. What is found is verified by exact shingle containment.

A sketch has a size such that an item contained at the threshold is missed with probability at most MISS. Every shingle of
an item that a window's sketch holds is found, so an item with s shingles inside a window is missed with probability
p ** s, p being the share of a window's shingles that its sketch leaves out. Items of so few shingles that a sketch would leave out next
to nothing are not sketched: every shingle of a document is looked up for them, an exact index. The same holds for items of fewer words
than a shingle, from least_words on: documents are shingled at the items' own lengths as well.

Defined results: null texts count as empty and contain nothing; items without words are contained nowhere; a text or item of
one to four words has one shingle, so such an item is only contained in the same short text, or, from least_words on, wherever its words stand in a row; rows with one id count as
one document that contains what any of them contains; a null id is an id like any other. Repeated items count once per id.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gapseq.llm._frames import BROADCAST_ROWS, broadcast_if_small, let, written
from gapseq.llm._shingles import SHINGLE, SIMILARITY, shingles, words

MISS = 1e-6
#: Classes of items by number of shingles: from 8 ** k to 8 ** (k + 1) - 1.
CLASS_FACTOR = 8
#: The share of shingles that a sketch must leave out to be made.
LEAST_LEFT_OUT = 0.1
#: What tells the sketch values of one class from another's.
CLASS_MARK = 0x5DEECE66D


@dataclass(frozen=True)
class SizeClass:
    least: int
    most: int
    threshold: float

    @property
    def window(self) -> int:
        return 2 * self.most

    @property
    def stride(self) -> int:
        return self.window - self.most

    @property
    def left_out(self) -> float:
        """The share of a window's shingles that a sketch may leave out."""
        return MISS ** (1 / math.ceil(self.threshold * self.least - 1e-9))

    @property
    def exact(self) -> bool:
        """Whether a sketch would leave out so little that looking up all shingles is the plainer way."""
        return self.left_out < LEAST_LEFT_OUT

    @property
    def lowest(self) -> int:
        """Values of a bottom-k sketch."""
        return min(self.window, math.ceil(self.window * (1 - self.left_out)))

    @property
    def bands(self) -> int:
        """Bins of a one-permutation sketch: b bins over w shingles keep b / w * (1 - exp(-w / b)) of them."""
        b = 1
        while b / self.window * (1 - math.exp(-self.window / b)) < 1 - self.left_out:
            b *= 2
        return b


Sketch = Callable[[Column, SizeClass], Column]


def lowest_values(window: Column, size: SizeClass) -> Column:
    """MinHash in its bottom-k form: the k lowest distinct hashes of a window; a repeated one must not fill the sketch."""
    return F.slice(F.sort_array(F.array_distinct(window)), 1, size.lowest)


def band_values(window: Column, size: SizeClass) -> Column:
    """MinHash by one permutation: hashes are dealt into bands by their upper bits; each band gives its least."""
    shift = 64 - int(math.log2(size.bands))
    if size.bands == 1:
        return F.array(F.array_min(window))
    band = lambda x: F.shiftright(x, shift)
    return let(F.sort_array(window), lambda s: F.filter(s, lambda x, i: (i == 0) | (band(x) != band(F.get(s, i - 1)))))


def all_shingles(text: Column, lengths: list[int]) -> Column:
    """Shingles of the usual length and of the given shorter ones."""
    return F.concat(shingles(text), *[shingles(text, k) for k in lengths]) if lengths else shingles(text)


def marked_as(values: Column, cls: int) -> Column:
    """Values of a class of items, apart from those of the other classes, so that each class is only looked up through its own sketch."""
    return F.transform(values, lambda v: v.bitwiseXOR(F.lit(CLASS_MARK * cls))) if cls else values


def sketches(text: Column, classes: list[SizeClass], sketch: Sketch, lengths: list[int]) -> Column:
    """The distinct sketch values of all windows, marked by class; those of the shorter lengths bear the mark after the last."""

    def windows(h: Column, size: SizeClass) -> Column:
        if size.exact:
            return h
        more = F.greatest(F.ceil((F.size(h) - size.window) / F.lit(size.stride)), F.lit(0)).cast("int")
        each = F.transform(F.sequence(F.lit(0), more), lambda k: sketch(F.slice(h, k * size.stride + 1, size.window), size))
        return F.when(F.size(h) > 0, F.flatten(each)).otherwise(h)

    short = [marked_as(shingles(text, k), len(classes)) for k in lengths]
    if not classes:
        return F.array_distinct(F.concat(*short))
    return let(shingles(text), lambda h: F.array_distinct(F.concat(*[marked_as(windows(h, c), k) for k, c in enumerate(classes)], *short)))


def item_shingles(items: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(item, length, item_shingles): number of words and distinct shingles, items without words left out."""
    own = items.select(F.col(id_col).alias("item"), F.size(words(F.col(text_col))).alias("length"), F.array_distinct(shingles(F.col(text_col))).alias("item_shingles"))
    return own.where(F.size("item_shingles") > 0).dropDuplicates(["item", "item_shingles"])


def size_classes(own: DataFrame, threshold: float) -> list[SizeClass]:
    """The classes that hold items; at most one row per power of the factor comes to the driver."""
    n = F.size("item_shingles")
    rows = own.groupBy(F.floor(F.log(n.cast("double")) / math.log(CLASS_FACTOR) + 1e-9).alias("k")).agg(F.min(n).alias("least"), F.max(n).alias("most")).collect()
    return [SizeClass(r.least, r.most, threshold) for r in sorted(rows, key=lambda r: r.k)]


def candidates(docs: DataFrame, own: DataFrame, classes: list[SizeClass], sketch: Sketch, lengths: list[int], id_col: str, text_col: str) -> DataFrame:
    """Distinct (candidate_id, items): the items that share a sketch value with the document."""
    n, marks = F.size("item_shingles"), F.lit(len(classes))
    for k, c in reversed(list(enumerate(classes))):
        marks = F.when(n.between(c.least, c.most) & ~F.col("length").isin(lengths), F.lit(k)).otherwise(marks)
    index = own.select("item", marks.alias("mark"), F.explode("item_shingles").alias("value"))
    index = index.select("item", F.col("value").bitwiseXOR(F.col("mark") * F.lit(CLASS_MARK)).alias("value"))
    index = broadcast_if_small(index, index.count())
    values = docs.select(F.col(id_col).alias("candidate_id"), F.explode(sketches(F.col(text_col), classes, sketch, lengths)).alias("value"))
    pairs = values.join(index, "value").groupBy("candidate_id", "item").agg(F.count("*").alias("shared"))
    return pairs.groupBy("candidate_id").agg(F.collect_set("item").alias("items"))


def contained(docs: DataFrame, items: DataFrame, sketch: Sketch, threshold: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", least_words: int = SHINGLE) -> DataFrame:
    """(_row, _id, _text, hits) per row of docs: the row itself as a struct, whatever its columns are called, its id and text, and
    an array of (item, n_shared, n_item, containment) for the items that it contains.

    least_words: items of fewer words are found only in texts that are no longer than they are.
    """
    kind = f"array<struct<item:{dict(items.dtypes)[item_id]},n_shared:int,n_item:int,containment:double>>"
    rows = docs.select(F.struct(*docs.columns).alias("_row"), F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    own = written(item_shingles(items, item_id, item_text), "items")
    lengths = [r.length for r in own.where(F.col("length").between(least_words, SHINGLE - 1)).select("length").distinct().orderBy("length").collect()]
    classes = size_classes(own.where(~F.col("length").isin(lengths)) if lengths else own, threshold)
    if not classes and not lengths:
        return rows.withColumn("hits", F.array().cast(kind))
    found = written(candidates(docs, own, classes, sketch, lengths, id_col, text_col), "candidates")
    # A candidate row holds a list of items, so the bound on what is broadcast counts the listed items.
    listed = found.agg(F.coalesce(F.sum(F.size("items") + 1), F.lit(0))).first()[0]
    marked = rows.join(broadcast_if_small(found, listed), F.col("_id").eqNullSafe(F.col("candidate_id")), "left").drop("candidate_id")
    size = own.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.size("item_shingles")), F.lit(0)).alias("m")).first()
    if size.n * 4 + size.m <= BROADCAST_ROWS:
        return _verified_in_place(marked, own, threshold, lengths, kind)
    return _verified_by_join(marked, own, threshold, lengths, kind)


def _hit(item: Column, own: Column, held: Column) -> Column:
    shared = F.size(F.array_intersect(own, held))
    return F.struct(item.alias("item"), shared.alias("n_shared"), F.size(own).alias("n_item"), (shared / F.size(own)).alias("containment"))


def _verified_in_place(marked: DataFrame, own: DataFrame, threshold: float, lengths: list[int], kind: str) -> DataFrame:
    """The items' shingles within the bound ride along as one small list per candidate row; other rows stay untouched."""
    sets = own.select(F.lit(True).alias("listed"), F.struct("item", "item_shingles").alias("one")).groupBy("listed").agg(F.collect_list("one").alias("known"))
    joined = marked.withColumn("listed", F.col("items").isNotNull()).join(F.broadcast(sets), "listed", "left").drop("listed")

    def verify(held: Column) -> Column:
        asked = F.filter(F.col("known"), lambda o: F.array_contains(F.col("items"), o["item"]))
        return F.filter(F.transform(asked, lambda o: _hit(o["item"], o["item_shingles"], held)), lambda x: x["containment"] >= threshold)

    hits = F.when(F.col("items").isNotNull(), let(all_shingles(F.col("_text"), lengths), verify))
    return joined.withColumn("hits", F.coalesce(hits, F.array()).cast(kind)).drop("items", "known")


def _verified_by_join(marked: DataFrame, own: DataFrame, threshold: float, lengths: list[int], kind: str) -> DataFrame:
    """For item tables beyond the bound: candidate rows meet their items by a shuffled join, then hits go back by id and text hash."""
    asked = marked.where(F.col("items").isNotNull()).select(F.col("_id").alias("hit_id"), F.xxhash64("_text").alias("hit_text"), F.array_distinct(all_shingles(F.col("_text"), lengths)).alias("held"), F.explode("items").alias("item"))
    hit = asked.join(own, "item").select("hit_id", "hit_text", _hit(F.col("item"), F.col("item_shingles"), F.col("held")).alias("hit")).where(F.col("hit.containment") >= threshold)
    hits = hit.groupBy("hit_id", "hit_text").agg(F.collect_set("hit").alias("hits"))
    on = F.col("_id").eqNullSafe(F.col("hit_id")) & (F.xxhash64("_text") == F.col("hit_text"))
    return marked.drop("items").join(hits, on, "left").drop("hit_id", "hit_text").withColumn("hits", F.coalesce("hits", F.array()).cast(kind))
