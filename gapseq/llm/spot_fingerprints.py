"""Document fingerprints by spot signatures.

A spot is an anchor word and the chain of content words that follows it. Anchors are common words of
four languages, and besides one ordinary word in sixteen chosen by its hash, so that word lists and other
text without common words still yield signatures. A text's fingerprint is the sorted set of its hashed
spots. Fingerprints are compared by Jaccard; sets whose lengths alone rule the threshold out are not compared.

Defined results: a null text counts as empty; an empty text has an empty fingerprint and equals only other
empty fingerprints; a text without a full spot is its own single spot (all words, or the raw text when it has no
word). Rows with equal ids are ordered by a hash of their text. Extra columns do not matter.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gapseq.llm._frames import broadcast_if_small, let, table
from gapseq.llm._shingles import words

#: Common words of English, French, German and Spanish.
ANCHORS = (
    "the of and to a in is it that for on with as was be by this are from or an at not he you have has had but they "
    "le la les de du des et en un une que qui pour par sur dans avec est au aux ce pas plus ne se sont "
    "der die das und zu den mit von ist im nicht ein eine als auch auf es dem sich war ich sie wir "
    "el los y las del al lo su con para una por como más o no si pero sus"
).split()
CHAIN = 3
RARE_ANCHOR = 16
#: Ranges of ids that one window task sorts; their number is bounded, so the table of range heads may be broadcast.
RANGE_ROWS, MOST_RANGES = 1024, 16_384


def spots(text: Column, chain: int = CHAIN) -> Column:
    """The sorted set of a text's hashed spots, array<int>."""
    text = F.coalesce(text, F.lit(""))

    def anchor(w: Column) -> Column:
        return w.isin(ANCHORS) | (F.pmod(F.hash(w), F.lit(RARE_ANCHOR)) == 0)

    def by_place(w: Column, content: Column, places: Column) -> Column:
        # The k-th anchor at place p has p - k content words before it, as all anchors before it are known.
        full = F.size(content)
        return F.array_compact(F.transform(places, lambda p, k: F.when(p - k + chain <= full, F.hash(w[p], F.slice(content, p - k + 1, chain)))))

    def of_words(w: Column) -> Column:
        found = let(F.filter(w, lambda x: ~anchor(x)), lambda c: by_place(w, c, F.array_compact(F.transform(w, lambda x, i: F.when(anchor(x), i)))))
        alone = F.when(F.size(w) > 0, F.array(F.hash(w))).when(text != "", F.array(F.hash(text))).otherwise(F.array().cast("array<int>"))
        return let(found, lambda f: F.when(F.size(f) > 0, F.sort_array(F.array_distinct(f))).otherwise(alone))

    return let(words(text), of_words)


def rendered(spot_set: Column) -> Column:
    return F.array_join(F.transform(spot_set, lambda x: F.hex(x.cast("bigint").bitwiseAND(F.lit(0xFFFFFFFF).cast("bigint")))), " ")


def likeness(a: Column, b: Column) -> Column:
    """Jaccard of two spot sets; two empty sets are alike."""
    shared = F.size(F.array_intersect(a, b))
    return F.when((F.size(a) == 0) & (F.size(b) == 0), F.lit(1.0)).otherwise(shared / (F.size(a) + F.size(b) - shared))


def length_class(size: Column, threshold: float) -> Column:
    """Sets of classes that are neither equal nor adjacent cannot reach the threshold."""
    return F.when(size > 0, F.floor(F.log(size.cast("double")) / F.lit(-math.log(threshold)) + F.lit(1e-9))).otherwise(F.lit(-1)).cast("int")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, text, spots) for every row."""
    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumn("spots", spots(F.col("text")))


def near_pairs(prints: DataFrame, threshold: float) -> tuple[DataFrame, DataFrame]:
    """(pairs, members): pairs (a, b, likeness) of different fingerprints at or above the threshold, each named by its lowest id, and
    (doc_id, rep) for every document. Empty fingerprints pair with nothing.

    Sets are partitioned by length class and only meet their own and the next class. There they meet through their rarest
    spots: two sets of the threshold share one among the n - ceil(threshold * n) + 1 rarest of each. Lengths that cannot
    reach the threshold are cut before the members are compared.
    """
    members = prints.select("doc_id", "spots")
    reps = members.groupBy("spots").agg(F.min("doc_id").alias("rep"))
    named = members.join(reps, "spots").select("doc_id", "rep")
    n = F.size("spots")
    each = reps.where(n > 0).select("rep", n.alias("n"), F.explode("spots").alias("spot"))
    rare = each.join(each.groupBy("spot").agg(F.count("*").alias("df")), "spot")
    rare = rare.withColumn("place", F.row_number().over(Window.partitionBy("rep").orderBy("df", "spot")))
    rare = rare.where(F.col("place") <= F.col("n") - F.ceil(F.lit(threshold) * F.col("n") - 1e-9) + 1).withColumn("cls", length_class(F.col("n"), threshold))
    left = rare.select("spot", "cls", F.col("rep").alias("a"), F.col("n").alias("n_a"), F.col("cls").alias("own"))
    right = rare.select("spot", F.explode(F.array("cls", F.col("cls") + 1)).alias("cls"), F.col("rep").alias("b"), F.col("n").alias("n_b"), F.col("cls").alias("other"))
    met = left.join(right, ["spot", "cls"]).where((F.col("own") != F.col("other")) | (F.col("a") < F.col("b")))
    met = met.where(F.least("n_a", "n_b") >= F.lit(threshold) * F.greatest("n_a", "n_b") - 1e-9).select("a", "b").distinct()
    sets = lambda k: reps.select(F.col("rep").alias(k), F.col("spots").alias(f"spots_{k}"))
    alike = met.join(sets("a"), "a").join(sets("b"), "b").withColumn("likeness", likeness(F.col("spots_a"), F.col("spots_b")))
    pairs = alike.where(F.col("likeness") >= threshold - 1e-12).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "likeness")
    return pairs, named


def _cell(low: Column, width: Column, n: Column) -> Column:
    """Which of n stretches of one width an id lies in; as doubles, which keep the order and never overflow."""
    at = F.least(F.floor((F.col("doc_id").cast("double") - low) / width), n - 1).cast("bigint")
    return F.when(F.col("doc_id").isNotNull(), at)


def ranged(rows: DataFrame, ids: DataFrame, n: int) -> DataFrame:
    """rows with at: ranges of doc_id in its order, rows of one id together, null ids in range -1.

    Ids are cut into stretches of equal width, and each stretch again by the number of its rows between its own lowest and highest id, so that a few
    far ids do not leave all others in one range. The table of stretches has at most MOST_RANGES rows and is broadcast.
    """
    count = max(1, min(MOST_RANGES, n // RANGE_ROWS))
    low, high = ids.agg(F.min("doc_id"), F.max("doc_id")).first()
    if low is None:
        return rows.withColumn("at", F.lit(-1).cast("bigint"))
    width = max((float(high) - float(low)) / count, 1.0)
    first = _cell(F.lit(float(low)), F.lit(width), F.lit(count))
    stretches = ids.where("doc_id is not null").groupBy(first.alias("_cell")).agg(F.count("*").alias("n"), F.min("doc_id").cast("double").alias("_low"), F.max("doc_id").cast("double").alias("_high"))
    parts = F.least(F.floor(F.col("n") / RANGE_ROWS) + 1, F.lit(MOST_RANGES))
    stretches = stretches.select("_cell", "_low", F.greatest((F.col("_high") - F.col("_low")) / parts, F.lit(1.0)).alias("_width"), parts.alias("_parts"))
    marked = rows.withColumn("_cell", first).join(F.broadcast(stretches), "_cell", "left")
    at = F.col("_cell") * 2 * MOST_RANGES + _cell(F.col("_low"), F.col("_width"), F.col("_parts"))
    return marked.withColumn("at", F.coalesce(at, F.lit(-1))).drop("_cell", "_low", "_width", "_parts")


def with_next(prints: DataFrame, ids: DataFrame) -> DataFrame:
    """Each row with next_text and next_spots: the row after it by descending id, and after the last the first.

    ids: one column doc_id, read apart so that no text is touched. Ids are cut into ranges; each range's head also goes, as a closing
    row, to the range before it. Texts are shuffled once, whatever the number of ranges.
    """
    n = ids.count()
    if not n:
        return prints.withColumns({"next_text": F.lit(None).cast("string"), "next_spots": F.lit(None).cast("array<int>")})
    heads = ranged(ids, ids, n).groupBy("at").agg(F.max("doc_id").alias("head"))
    order = Window.orderBy(F.col("at"))
    everything = order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    # At most two ranges for each RANGE_ROWS rows, and two for each of MOST_RANGES stretches.
    heads = heads.select("head", F.coalesce(F.lead("at").over(order), F.min("at").over(everything)).alias("closes"))
    marked = ranged(prints, ids, n).join(broadcast_if_small(heads, heads.count()), F.col("doc_id").eqNullSafe(F.col("head")), "left").drop("head")
    own = F.struct("at", F.lit(False).alias("closing"))
    placed = marked.select(*[c for c in marked.columns if c != "at"], F.inline(F.array_compact(F.array(own, F.when(F.col("closes").isNotNull(), F.struct(F.col("closes").alias("at"), F.lit(True).alias("closing")))))))
    w = Window.partitionBy("at").orderBy("closing", F.desc_nulls_last("doc_id"), F.xxhash64("text"))
    paired = placed.withColumns({"next_text": F.lead("text").over(w), "next_spots": F.lead("spots").over(w)})
    return paired.where(~F.col("closing")).drop("closing", "at", "closes")


def op1_fingerprints(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    paired = with_next(fingerprints(docs), docs.select(F.col("doc_id").cast("bigint").alias("doc_id")))
    n = F.length("text")
    moved = F.floor(n / 3).cast("int")
    edited = paired.withColumn("edited", F.concat(F.substring(F.col("text"), F.lit(1), n - moved), F.substring(F.coalesce("next_text", F.lit("")), F.lit(1), moved)))
    edited = edited.withColumn("edited_spots", spots(F.col("edited")))
    return edited.select(
        "doc_id",
        F.length("text").cast("bigint").alias("n_chars"),
        F.sha2("edited", 256).alias("edited_sha256"),
        rendered(F.col("spots")).alias("fingerprint"),
        rendered(F.col("edited_spots")).alias("edited_fingerprint"),
        likeness(F.col("spots"), F.col("edited_spots")).alias("near_edited"),
        likeness(F.col("spots"), F.coalesce("next_spots", F.array().cast("array<int>"))).alias("near_next"),
    )
