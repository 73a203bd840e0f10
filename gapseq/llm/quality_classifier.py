"""Quality classifier: an interpolated modified Kneser-Ney model of trusted text, thresholded per language.

The n-grams are of symbols, the characters of the text, so that they hold for any script; ORDER symbols are packed into 64 bits. Words of trusted
text are too varied to be told from junk by being unknown; symbols are not. Counts are gathered in shards by n-gram, lower orders count distinct
left neighbours, and discounts, shares and back-off weights come from joins of those shards; the tables grow with trusted text.

A document's perplexity comes from the same shards: every n-gram of any document that workers do not hold themselves is joined with the
tables, order after order, and its probability goes back to the documents that asked. Workers hold the probabilities of at most HELD frequent
n-grams, which the joins would answer alike, so that only rare n-grams are shuffled.

A document's score is its mean negative log-probability per symbol, drawn towards its language's mean by PRIOR symbols so
that short texts are not judged on chance. It is kept between two limits, too unlikely and too predictable, and while few of
its word pairs repeat within a stretch of words: one good word over and over is likely under any model of good text. Each
limit is read from the labelled documents of its language: of all that keep the share LEAST of the good ones, toxic or
not, the limit that best parts good from poor, halfway to the next labelled document. There are PARTS models: documents are parted by a hash of
their id, each model is trained on the trusted documents of all parts but its own and scores its own, so that no document is scored by a model
that has seen it and labelled and other documents are judged alike.

Defined results: a null text counts as empty, scores its language's mean and is kept; a null or unseen language takes the
figures of all languages together; with no good documents every row is kept; repeated ids are scored row by
row, and a repeated label counts once. Columns that the labels and the documents share do not clash.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gapseq.llm._frames import bounded_batches, broadcast_if_small, kept_by, least_of_most, table, written

ORDER = 4
#: Bits of a symbol: ORDER of them fill a number. Code points beyond are folded into an area that no script uses.
BITS = 16
SPARE, SPARE_SIZE = 0xE000, 0x1900
BREAK = 0x0A
#: Parts of the documents, and models.
PARTS = 2
#: n-grams of a model whose probabilities every worker holds, and the slots they are held in.
HELD, SLOTS = 1 << 18, 1 << 20
#: The share of documents of good quality that each limit keeps at least.
LEAST = 0.997
PRIOR = 100
#: Words of a stretch in which repeated pairs are counted, and pairs without repeat that are added to every text.
STRETCH = 100
PRIOR_PAIRS = 20
#: Bars of a score's unit that quantiles are read from.
BARS = 1000
#: Code points of a text that are scored at once, and n-grams that a worker counts at once.
PART, COUNTED = 1 << 18, 1 << 20


@lru_cache(1)
def _folded() -> np.ndarray:
    """The symbol of each code point of the two lower planes: digits are one, white space is a blank or a break."""

    def symbol(c: int) -> int:
        if chr(c) in "\n\r":
            return BREAK
        if chr(c).isspace():
            return ord(" ")
        if chr(c).isdigit():
            return ord("0")
        return c if c < 1 << BITS else SPARE + c % SPARE_SIZE

    return np.array([symbol(c) for c in range(0x20000)], np.uint64)


def symbols(text: str) -> np.ndarray:
    codes = np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)
    low = _folded()[np.minimum(codes, 0x1FFFF)]
    return np.where(codes < 0x20000, low, SPARE + codes % SPARE_SIZE).astype(np.uint64)


def grams(text: str) -> Iterator[np.ndarray]:
    """The n-grams that end at each symbol, a part of the text at a time; breaks stand before the first symbol."""
    before = np.full(ORDER - 1, BREAK, np.uint64)
    for at in range(0, len(text), PART):
        own = np.concatenate([before, symbols(text[at : at + PART])])
        before = own[len(own) - ORDER + 1 :]
        n = len(own) - ORDER + 1
        packed = np.zeros(n, np.uint64)
        for k in range(ORDER):
            packed = packed << np.uint64(BITS) | own[k : k + n]
        yield packed.view(np.int64)


def part_of(id_col: Column) -> Column:
    return F.pmod(F.xxhash64(id_col), F.lit(PARTS)).cast("int")


def gram_counts(texts: DataFrame) -> DataFrame:
    """(part, g, n) of (part, text), the counts that the model of a part is made of: those of the texts of all other parts.

    Workers count their own rows a batch at a time, then counts are summed in shards by n-gram.
    """

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def handed(k: int, some: list[np.ndarray]) -> pa.RecordBatch:
            seen, n = np.unique(np.concatenate(some), return_counts=True)
            some.clear()
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(seen), k, np.int32)), pa.array(seen), pa.array(n.astype(np.int64))], ["part", "g", "n"])

        kept_by("quality_classifier")
        held: dict[int, list[np.ndarray]] = {k: [] for k in range(PARTS)}
        for part in parts:
            for text, of in zip(part.column("text"), part.column("part").to_pylist(), strict=True):
                for g in grams(text.as_py() or ""):
                    for k in held:
                        if k != of:
                            held[k].append(g)
                            if sum(map(len, held[k])) > COUNTED:
                                yield handed(k, held[k])
        for k, some in held.items():
            if some:
                yield handed(k, some)

    bounded_batches(texts.sparkSession)
    return texts.select("part", "text").mapInArrow(batches, "part int, g bigint, n bigint").groupBy("part", "g").agg(F.sum("n").alias("n"))


def context_of(gram: Column) -> Column:
    return F.shiftrightunsigned(gram, BITS)


def shorter(gram: Column, order: int) -> Column:
    """An n-gram without its first symbol."""
    return gram.bitwiseAND(F.lit((1 << BITS * (order - 1)) - 1))


@dataclass(frozen=True)
class Discounts:
    """Of one order of one model: the three discounts, all counts together, what is taken off them, and the number of n-grams."""

    taken: tuple[float, float, float]
    total: int
    left: float
    kinds: int


def discounts(orders: DataFrame) -> dict[tuple[int, int], Discounts]:
    """(part, order) -> its discounts, from its numbers of n-grams seen once to four times."""
    seen = [F.sum((F.col("n") == k).cast("bigint")).alias(f"n{k}") for k in (1, 2, 3, 4)]
    out = {}
    for r in orders.groupBy("part", "k").agg(*seen, F.sum("n").alias("total"), F.count("*").alias("kinds")).collect():
        d = (0.5, 0.75, 0.9)
        if r.n1 and r.n2 and r.n3:
            y = r.n1 / (r.n1 + 2 * r.n2)
            d = tuple(min(max(k - (k + 1) * y * b / a, 0.05), k) for k, a, b in ((1, r.n1, r.n2), (2, r.n2, r.n3), (3, r.n3, r.n4)))
        out[r.part, r.k] = Discounts(d, r.total, d[0] * r.n1 + d[1] * r.n2 + d[2] * (r.kinds - r.n1 - r.n2), r.kinds)
    return out


@dataclass(frozen=True)
class Tables:
    """chances: (part, k, g, p) of the n-grams seen, of every order k; weights: (part, k, ctx, w), what each context leaves to the order
    below; least: the chance that the lowest order of each part gives a symbol never seen."""

    chances: DataFrame
    weights: DataFrame
    least: dict[int, float]


def _by_part(values: dict[int, float], default: float) -> Column:
    out = F.lit(default)
    for part, v in values.items():
        out = F.when(F.col("part") == part, F.lit(v)).otherwise(out)
    return out


def model_tables(counts: DataFrame) -> Tables:
    """counts: the written counts of the highest order; each order below counts the distinct left neighbours of its n-grams."""
    orders, now = counts.select("part", F.lit(ORDER).alias("k"), "g", "n"), counts
    for k in range(ORDER - 1, 0, -1):
        now = now.groupBy("part", shorter(F.col("g"), k + 1).alias("g")).agg(F.count("*").alias("n"))
        orders = orders.unionByName(now.select("part", F.lit(k).alias("k"), "g", "n"))
    orders = written(orders, "orders")
    d = discounts(orders)
    taken = F.lit(0.0)
    for (part, k), x in d.items():
        own = F.when(F.col("n") == 1, x.taken[0]).when(F.col("n") == 2, x.taken[1]).otherwise(x.taken[2])
        taken = F.when((F.col("part") == part) & (F.col("k") == k), own).otherwise(taken)
    orders = orders.withColumns({"taken": taken, "ctx": context_of(F.col("g"))})
    sums = orders.where("k > 1").groupBy("part", "k", "ctx").agg(F.sum("n").alias("total"), F.sum("taken").alias("left"))
    weights = written(sums.select("part", "k", "ctx", "total", (F.col("left") / F.col("total")).alias("w")), "weights")
    least = {part: x.left / x.total / (x.kinds + 1) for (part, k), x in d.items() if k == 1}
    share = (F.col("n") - F.col("taken")) / _by_part({part: float(x.total) for (part, k), x in d.items() if k == 1}, 1.0)
    p = orders.where("k = 1").select("part", "g", (share + _by_part(least, 1.0)).alias("p"))
    out = p.withColumn("k", F.lit(1))
    for k in range(2, ORDER + 1):
        own = orders.where(F.col("k") == k).withColumn("low", shorter(F.col("g"), k)).join(weights.where(F.col("k") == k).drop("k"), ["part", "ctx"])
        met = own.join(p.select("part", F.col("g").alias("low"), F.col("p").alias("p_low")), ["part", "low"])
        p = met.select("part", "g", ((F.col("n") - F.col("taken")) / F.col("total") + F.col("w") * F.col("p_low")).alias("p"))
        out = out.unionByName(p.withColumn("k", F.lit(k)))
    return Tables(written(out, "chances"), weights, least)


def chances(asked: DataFrame, tables: Tables) -> DataFrame:
    """(part, g, p) for any n-grams of the highest order: sharded joins with the tables, each unseen n-gram by the order below."""
    now = asked.select("part", "g", F.col("g").alias("at"), F.lit(1.0).alias("weight"), F.lit(None).cast("double").alias("p"))
    for k in range(ORDER, 0, -1):
        seen = tables.chances.where(F.col("k") == k).select("part", F.col("g").alias("at"), F.col("p").alias("own"))
        now = now.join(seen, ["part", "at"], "left").withColumn("p", F.coalesce("p", F.col("weight") * F.col("own"))).drop("own")
        if k > 1:
            left = tables.weights.where(F.col("k") == k).select("part", "ctx", "w")
            now = now.withColumn("ctx", context_of(F.col("at"))).join(left, ["part", "ctx"], "left").drop("ctx")
            now = now.withColumns({"weight": F.col("weight") * F.coalesce("w", F.lit(1.0)), "at": shorter(F.col("at"), k)}).drop("w")
    return now.select("part", "g", F.coalesce("p", F.col("weight") * _by_part(tables.least, 1.0)).alias("p"))


class Held:
    """Negative log-probabilities of some n-grams, in slots by a hash; each has two slots, and what finds both taken is not held."""

    def __init__(self, gram: np.ndarray, cost: np.ndarray) -> None:
        self.keys, self.costs = np.zeros(SLOTS, np.int64), np.full(SLOTS, np.nan, np.float32)
        for turn in range(2):
            slot = self._slot(gram, turn)
            free = np.flatnonzero(np.isnan(self.costs[slot]))
            # Of several in one slot the first stays.
            _, first = np.unique(slot[free], return_index=True)
            put = free[first]
            self.keys[slot[put]], self.costs[slot[put]] = gram[put], cost[put]
            rest = np.setdiff1d(np.arange(len(gram)), put, assume_unique=True)
            gram, cost = gram[rest], cost[rest]

    @staticmethod
    def _slot(gram: np.ndarray, turn: int) -> np.ndarray:
        mixed = gram.view(np.uint64) * np.uint64((0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)[turn])
        return (mixed >> np.uint64(64 - SLOTS.bit_length() + 1)).astype(np.int64)

    def cost(self, gram: np.ndarray) -> tuple[float, np.ndarray]:
        """The summed cost of those held, and those that are not."""
        slot = self._slot(gram, 0)
        found = (self.keys[slot] == gram) & ~np.isnan(self.costs[slot])
        total = float(self.costs[slot[found]].sum(dtype=np.float64))
        rest = gram[~found]
        slot = self._slot(rest, 1)
        found = (self.keys[slot] == rest) & ~np.isnan(self.costs[slot])
        return total + float(self.costs[slot[found]].sum(dtype=np.float64)), rest[~found]


@dataclass(frozen=True)
class Model:
    tables: Tables
    #: of each part
    held: list[Held]


def trusted_ids(labels: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """Ids labelled of good quality and not toxic, once each."""
    good = (F.col("quality") == 1) & (F.coalesce(F.col("toxic"), F.lit(0)) == 0)
    return labels.where(good & F.col(id_col).isNotNull()).select(F.col(id_col).alias("trusted_id")).distinct()


def model_of(counts: DataFrame, held: int = HELD) -> Model:
    counts = written(counts, "grams")
    tables = model_tables(counts)
    least = least_of_most(counts, held * PARTS)
    often = counts.where(F.col("n") >= F.lit(least) if least is not None else F.lit(False)).select("part", "g")
    rows = tables.chances.where(F.col("k") == ORDER).join(often, ["part", "g"], "left_semi").select("part", "g", "p").toArrow().sort_by([("part", "ascending"), ("g", "ascending")])
    part, g, p = (rows.column(c).to_numpy() for c in ("part", "g", "p"))
    return Model(tables, [Held(g[part == k], -np.log(p[part == k]).astype(np.float32)) for k in range(PARTS)])


def fit(docs: DataFrame, labels: DataFrame) -> Model:
    chosen = trusted_ids(labels)
    own = docs.select("doc_id", "text").join(broadcast_if_small(chosen, chosen.count()), F.col("doc_id") == F.col("trusted_id"), "left_semi")
    return model_of(gram_counts(own.select(part_of(F.col("doc_id")).alias("part"), "text")))


def repeated_pairs(text: str) -> float:
    """The share of a text's word pairs that stood before in the same stretch of words."""
    pairs = repeats = 0
    for at in range(0, len(text), PART):
        words = text[at : at + PART].lower().split()
        for k in range(0, len(words) - 1, STRETCH):
            own = words[k : k + STRETCH + 1]
            pairs += len(own) - 1
            repeats += len(own) - 1 - len(set(zip(own, own[1:])))
    return repeats / (pairs + PRIOR_PAIRS)


def costs(docs: DataFrame, model: Model, *keep: Column) -> DataFrame:
    """keep, cost, repeats and symbols per row: the summed negative log-probability, the share of repeated pairs and the length."""
    spark = docs.sparkSession
    bounded_batches(spark)
    shared = spark.sparkContext.broadcast(model.held)
    plain = docs.select(*keep, F.coalesce("text", F.lit("")).alias("_text"), part_of(F.col("doc_id")).alias("_part"), F.monotonically_increasing_id().alias("_row"))
    names = [f.name for f in plain.schema if f.name != "_text"]
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in plain.schema if f.name != "_text")
    pair = pa.list_(pa.struct([("g", pa.int64()), ("n", pa.int64())]))

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept_by("quality_classifier")
        own = shared.value
        for part in parts:
            cost, repeats, n, sizes, asked, times = [], [], [], [0], [], []
            for text, k in zip(part.column("_text"), part.column("_part").to_pylist(), strict=True):
                text = text.as_py()
                total, missing = 0.0, []
                for g in grams(text):
                    more, rest = own[k].cost(g)
                    total += more
                    missing.append(rest)
                seen, times_seen = np.unique(np.concatenate([*missing, np.empty(0, np.int64)]), return_counts=True)
                asked.append(seen)
                times.append(times_seen)
                sizes.append(sizes[-1] + len(seen))
                cost.append(total)
                repeats.append(repeated_pairs(text))
                n.append(len(text))
            flat = [np.concatenate([*x, np.empty(0, np.int64)]) for x in (asked, times)]
            lists = pa.ListArray.from_arrays(pa.array(sizes, pa.int32()), pa.StructArray.from_arrays([pa.array(x.astype(np.int64)) for x in flat], ["g", "n"]))
            yield pa.RecordBatch.from_arrays([*(part.column(k) for k in names), pa.array(cost), pa.array(repeats, pa.float64()), pa.array(n, pa.int64()), lists.cast(pair)], [*names, "cost", "repeats", "symbols", "asked"])

    rows = written(plain.mapInArrow(batches, f"{fields}, cost double, repeats double, symbols bigint, asked array<struct<g:bigint,n:bigint>>"), "costs")
    asked = rows.select("_row", F.col("_part").alias("part"), F.inline("asked"))
    known = written(chances(asked.select("part", "g").distinct(), model.tables), "known")
    more = asked.join(known, ["part", "g"]).groupBy("_row").agg(F.sum(-F.log("p") * F.col("n")).alias("_more"))
    joined = rows.drop("asked").join(more, "_row", "left")
    return joined.withColumn("cost", F.col("cost") + F.coalesce("_more", F.lit(0.0))).drop("_row", "_part", "_more")


def labelled_ids(labels: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(labelled_id, good): ids of good quality, toxic or not, as only quality is judged; and ids of poor quality alone. Once each."""
    own = labels.where(F.col("quality").isin(0, 1) & F.col(id_col).isNotNull())
    return own.groupBy(F.col(id_col).alias("labelled_id")).agg(F.max("quality").cast("int").alias("good"))


LIMITS = ("threshold", "lower", "most_repeats")


def _language_figures(scored: DataFrame, labels: DataFrame, least: float) -> DataFrame:
    """(lang, mean and the three limits) from all labelled documents; lang null holds the figures of all languages together."""
    labelled = scored.join(labelled_ids(labels), F.col("doc_id") == F.col("labelled_id")).where("symbols > 0")
    labelled = written(labelled.select("lang", "cost", "symbols", "repeats", "good"), "labelled")
    known = labelled.where(F.col("lang").isNotNull())
    means = written(known.where("good = 1").rollup("lang").agg((F.sum("cost") / F.sum("symbols")).alias("mean")), "means")
    own = means.where(F.col("lang").isNotNull()).withColumnRenamed("lang", "l")
    joined = known.join(broadcast_if_small(own, own.count()), F.col("lang") == F.col("l"))
    drawn = joined.withColumn("score", (F.col("cost") + PRIOR * F.col("mean")) / (F.col("symbols") + PRIOR))
    # Limits from bars of the scores: few rows per language, and the same whatever order rows come in. All three limit from above.
    sides = zip(LIMITS, (F.col("score"), -F.col("score"), F.col("repeats")), strict=True)
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), F.floor(v * BARS).alias("bar")) for k, v in sides]))
    bars = drawn.select("lang", "good", each.alias("one")).groupBy("lang", "one.kind", "one.bar").agg(F.sum("good").alias("n"), F.sum(1 - F.col("good")).alias("poor"))
    bars = bars.unionByName(bars.groupBy("kind", "bar").agg(F.sum("n").alias("n"), F.sum("poor").alias("poor")).select(F.lit(None).cast("string").alias("lang"), "kind", "bar", "n", "poor"))
    whole = Window.partitionBy("lang", "kind")
    share = lambda c: F.coalesce(F.sum(c).over(whole.orderBy("bar")) / F.nullif(F.sum(c).over(whole), F.lit(0)), F.lit(0.0))
    # Halfway to the next bar that holds a document; beyond the last one nothing is known, so nothing is limited.
    following = F.coalesce(F.lead("bar").over(whole.orderBy("bar")).cast("double"), F.lit(math.inf))
    parted = bars.withColumns({"held": share("n"), "missed": share("poor"), "limit": (F.col("bar") + 1 + following) / F.lit(2 * BARS)}).where(F.col("held") >= least)
    best = parted.groupBy("lang", "kind").agg(F.min(F.struct((F.col("missed") - F.col("held")).alias("loss"), "bar", "limit"))["limit"].alias("limit"))
    limits = best.groupBy("lang").agg(*[F.max(F.when(F.col("kind") == k, F.col("limit") * (-1 if k == "lower" else 1))).alias(k) for k in LIMITS])
    return means.join(limits, means["lang"].eqNullSafe(limits["lang"])).select(means["lang"], "mean", *LIMITS)


def figures(docs: DataFrame, labels: DataFrame, model: Model, *keep: Column, least: float = LEAST) -> tuple[DataFrame, DataFrame]:
    """All rows' costs as a table, and the figures per language and overall."""
    scored = written(costs(docs, model, F.col("doc_id"), F.col("lang"), *keep), "scored")
    return scored, written(_language_figures(scored, labels, least), "languages")


def judged(costs: DataFrame, by_language: DataFrame) -> DataFrame:
    """costs with score, perplexity, the three limits and keep; by_language has one row per language."""
    names = ("mean", *LIMITS)
    own = by_language.select(F.col("lang").alias("of_lang"), F.struct(*names).alias("own")).where("of_lang is not null")
    whole = by_language.where("lang is null").first()
    of_all = F.struct(*[F.lit(whole[k] if whole else None).cast("double").alias(k) for k in names])
    used = F.coalesce("own", of_all)
    joined = costs.join(broadcast_if_small(own, own.count()), F.col("lang") == F.col("of_lang"), "left")
    score = (F.col("cost") + PRIOR * used["mean"]) / (F.col("symbols") + PRIOR)
    out = joined.withColumns({"score": score, **{k: used[k] for k in LIMITS}}).drop("of_lang", "own")
    # A text without symbols scores the mean, which no limit is meant for.
    passes = (F.col("symbols") == 0) | (F.col("score").between(F.col("lower"), F.col("threshold")) & (F.col("repeats") <= F.col("most_repeats")))
    return out.withColumns({"perplexity": F.exp("score"), "keep": F.coalesce(passes, F.lit(True))})


def kept(docs: DataFrame, labels: DataFrame, least: float = LEAST) -> DataFrame:
    """The rows of docs that pass, columns as they were. Rows are told by id, language and text, which alone decide; while
    those that go are few their keys are broadcast, so that no text is shuffled."""
    key = F.xxhash64(F.col("doc_id"), F.col("lang"), F.col("text"), F.col("text").isNull())
    scored, by_language = figures(docs, labels, fit(docs, labels), key.alias("_key"), least=least)
    gone = judged(scored, by_language).where("not keep").select(F.col("_key").alias("_gone")).distinct()
    gone = written(gone, "gone")
    return docs.join(broadcast_if_small(gone, gone.count()), key == gone["_gone"], "left_anti")


def op8_quality(spark, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    return judged(*figures(docs, labels, fit(docs, labels))).select(F.col("doc_id").cast("bigint").alias("doc_id"), "lang", "symbols", "perplexity", F.exp("threshold").alias("limit"), F.exp("lower").alias("lower_limit"), "repeats", "most_repeats", "keep")
