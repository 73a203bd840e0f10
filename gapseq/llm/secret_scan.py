"""Secret scans in native columns: fixed patterns, and character Markov models for secrets that no pattern names.

Two first-order character models, one of random strings and one of ordinary identifiers, are counted from labelled samples.
A run of token characters is a secret when its log-likelihood ratio per character and in total passes the thresholds.
Spans found by patterns stay; the model adds spans that overlap none of them.

Places are code points, ends exclusive. A pattern's matches are laid between the pieces that splitting by it leaves, and a
running sum of lengths gives their places; running sums go in two levels so that texts with many matches stay cheap.
Defined results: null texts count as empty and have no spans; every row is scanned on its own, so repeated rows, null ids and
ties need no rule; extra columns are kept by scanned() and redacted(), and columns of the names they add are replaced.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gapseq.llm._frames import let, table

#: The base patterns, in order of rank at one place; group of the part whose length counts, least length.
BASE = (
    ("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8),
    ("access", r"AKIA[A-Z0-9]+", 0, 16),
    ("hex", r"[0-9a-f]+", 0, 32),
)
RANK = {"assign": 0, "access": 1, "hex": 2, "markov": 3}
#: What a fast look at the text needs to show before matches are laid out.
GATES = {"assign": BASE[0][1], "access": r"AKIA[A-Z0-9]{12}", "hex": r"[0-9a-f]{32}"}
CANDIDATE, CANDIDATE_LEAST = r"[A-Za-z0-9+/_-]+", 20
MASK = "[SECRET]"

#: Symbols of the models; any other character is symbol 0.
SYMBOLS = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"
SIDE = len(SYMBOLS) + 1
PART = 256
SPAN = "array<struct<start:int,rank:int,kind:string,end:int>>"


def running(lengths: Column) -> Column:
    """The sum of all lengths before each place: [a, b, c] gives [0, a, a + b]."""

    def sums(values: Column) -> Column:
        zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("seen"))
        return F.aggregate(values, zero, lambda acc, x: F.struct((acc["at"] + x).alias("at"), F.concat(acc["seen"], F.array(acc["at"])).alias("seen")))["seen"]

    def laid(v: Column) -> Column:
        parts = F.transform(F.sequence(F.lit(0), F.floor((F.size(v) - 1) / PART).cast("int")), lambda k: F.slice(v, k * PART + 1, PART))
        return let(parts, lambda p: let(sums(F.transform(p, lambda x: F.aggregate(x, F.lit(0), lambda a, b: a + b))), lambda before: F.flatten(F.transform(p, lambda x, k: F.transform(sums(x), lambda s: s + before[k])))))

    return let(lengths, lambda v: F.when(F.size(v) > 0, laid(v)).otherwise(F.array().cast("array<int>")))


def matches(text: Column, pattern: str, group: int = 0) -> Column:
    """array<struct<start, end, found, counted>> of a pattern's leftmost non-overlapping matches; counted: length of the group."""

    def laid(found: Column) -> Column:
        gaps = F.transform(F.split(text, pattern, -1), F.length)
        counted = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else found

        def placed(g: Column, before: Column, counted: Column) -> Column:
            # Before match i stand gaps 0 to i and matches 0 to i - 1; before[i] has gaps and matches 0 to i - 1.
            start = lambda i: before[i] + g[i]
            return F.transform(found, lambda m, i: F.struct(start(i).alias("start"), (start(i) + F.length(m)).alias("end"), m.alias("found"), F.length(counted[i]).alias("counted")))

        steps = lambda g: running(F.transform(found, lambda m, i: F.length(m) + g[i]))
        return let(gaps, lambda g: let(steps(g), lambda b: let(counted, lambda c: placed(g, b, c))))

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), laid)


def _spans(found: Column, kind: str) -> Column:
    return F.transform(found, lambda m: F.struct(m["start"].alias("start"), F.lit(RANK[kind]).alias("rank"), F.lit(kind).alias("kind"), m["end"].alias("end")))


def base_spans(text: Column) -> Column:
    none = F.array().cast(SPAN)

    def of(kind: str, pattern: str, group: int, least: int) -> Column:
        long_enough = F.filter(matches(text, pattern, group), lambda m: m["counted"] >= least)
        return F.when(text.rlike(GATES[kind]), _spans(long_enough, kind)).otherwise(none)

    return F.sort_array(F.concat(*[of(*row) for row in BASE]))


@dataclass(frozen=True)
class MarkovRatio:
    """Log-likelihood ratios of symbol pairs, random against ordinary; per_char and total: what a secret must reach."""

    ratios: tuple[float, ...]
    per_char: float = 0.5
    total: float = 12.0

    def score(self, run: Column) -> Column:
        """The summed ratio of a run's neighbouring symbols."""
        known = F.split(F.lit(",".join(f"{x:.6f}" for x in self.ratios)), ",").cast("array<double>")
        codes = F.transform(F.split(run, ""), lambda c: F.when(c == "", 0).otherwise(F.position(c, F.lit(SYMBOLS))).cast("int"))
        pair = lambda c, i: known[c[i - 1] * SIDE + c[i]]
        return let(codes, lambda c: F.aggregate(F.sequence(F.lit(1), F.size(c) - 1), F.lit(0.0), lambda a, i: a + pair(c, i)))

    def is_secret(self, run: Column) -> Column:
        return let(self.score(run), lambda s: (s >= self.total) & (s >= self.per_char * (F.length(run) - 1)))


def train(samples: DataFrame, text_col: str = "text", random_col: str = "random", add: float = 0.5, **thresholds: float) -> MarkovRatio:
    """Count symbol pairs of labelled samples; at most 2 * SIDE ** 2 counts come to the driver."""
    n = F.length(text_col)
    pairs = samples.where(n > 1).select(F.col(random_col).alias("random"), F.explode(F.transform(F.sequence(F.lit(1), n - 1), lambda i: F.substring(F.col(text_col), i, F.lit(2)))).alias("pair"))
    at = lambda k: F.position(F.substring("pair", k, 1), F.lit(SYMBOLS)).cast("int")
    counts = [[0.0] * SIDE**2, [0.0] * SIDE**2]
    for r in pairs.groupBy("random", at(1).alias("a"), at(2).alias("b")).count().collect():
        counts[bool(r.random)][r.a * SIDE + r.b] = float(r["count"])

    def logs(table: list[float]) -> list[float]:
        rows = [sum(table[a * SIDE : (a + 1) * SIDE]) + add * SIDE for a in range(SIDE)]
        return [math.log((x + add) / rows[k // SIDE]) for k, x in enumerate(table)]

    ordinary, random = map(logs, counts)
    return MarkovRatio(tuple(r - o for r, o in zip(random, ordinary, strict=True)), **thresholds)


def labelled_samples(spark: SparkSession, ordinary: DataFrame, text_col: str = "text", n_random: int = 4096) -> DataFrame:
    """(text, random): seeded random strings in the usual alphabets, and identifiers made of ordinary words.

    ordinary: a small table of ordinary texts; its neighbouring words are joined in the styles identifiers use.
    """
    raw = F.sha2(F.col("id").cast("string"), 256)
    code = F.expr("transform(sequence(1, 20), k -> conv(substr(raw, k * 3, 2), 16, 10))")
    spelled = F.array_join(F.transform(code, lambda c: F.substring(F.lit("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"), F.pmod(c.cast("int"), F.lit(32)) + 1, F.lit(1))), "")
    drawn = spark.range(n_random).select("id", raw.alias("raw"))
    random = drawn.select(F.when(F.col("id") % 3 == 0, F.base64(F.unhex(F.substring("raw", 1, 48)))).when(F.col("id") % 3 == 1, F.substring("raw", 1, 40)).otherwise(spelled).alias("text"), F.lit(True).alias("random"))
    w = F.array_remove(F.split(F.lower(text_col), "[^a-z]+"), "")
    runs = ordinary.select(w.alias("w")).where(F.size("w") > 3).select(F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - 3), lambda i: F.slice("w", i, 4))).alias("w"))
    styles = F.array(
        F.array_join("w", ""), F.array_join("w", "_"), F.array_join("w", "-"), F.array_join(F.transform("w", F.initcap), ""), F.upper(F.array_join("w", "_")), F.upper(F.array_join("w", "")), F.array_join("w", "/"),
        F.concat(F.array_join("w", "_"), F.lit("_2024")), F.concat(F.array_join("w", "-"), F.lit("-01")),
    )
    return random.unionByName(runs.select(F.explode(styles).alias("text"), F.lit(False).alias("random")))


def scanned(docs: DataFrame, model: MarkovRatio | None, text_col: str = "text") -> DataFrame:
    """docs with base and spans: array<struct<start, rank, kind, end>> by start, then rank."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    based = docs.withColumn("base", base_spans(text))
    if model is None:
        return based.withColumn("spans", F.col("base"))
    runs = F.filter(matches(text, CANDIDATE), lambda m: m["counted"] >= CANDIDATE_LEAST)
    apart = lambda m: ~F.exists(F.col("base"), lambda b: (b["start"] < m["end"]) & (m["start"] < b["end"]))
    added = _spans(F.filter(runs, lambda m: apart(m) & model.is_secret(m["found"])), "markov")
    gate = text.rlike(r"[A-Za-z0-9+/_-]{%d}" % CANDIDATE_LEAST)
    return based.withColumn("spans", F.when(gate, F.sort_array(F.concat("base", added))).otherwise(F.col("base")))


def redacted(docs: DataFrame, model: MarkovRatio | None, text_col: str = "text", mask: str = MASK) -> DataFrame:
    """docs with every span's text replaced by the mask, spans that overlap as one; all other rows and columns unchanged."""
    rows = docs.select(F.struct(*docs.columns).alias("_row"), F.col(text_col).alias("_text"))
    text = F.col("_text")
    state = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("kept"))

    def step(acc: Column, s: Column) -> Column:
        apart = s["start"] >= acc["at"]
        piece = F.concat(F.substring(text, acc["at"] + 1, s["start"] - acc["at"]), F.lit(mask))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(apart, F.concat(acc["kept"], F.array(piece))).otherwise(acc["kept"]).alias("kept"))

    masked = F.aggregate(F.col("spans"), state, step, lambda acc: F.concat(F.array_join(acc["kept"], ""), F.substring(text, acc["at"] + 1, F.length(text))))
    changed = scanned(rows, model, "_text").withColumn("_new", F.when(F.size("spans") > 0, masked))
    new = {text_col: F.coalesce("_new", text)}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.coalesce(F.length("_new").cast("bigint"), F.col("_row.n_chars"))
    return changed.select(*[new[c].alias(c) if c in new else F.col("_row").getField(c).alias(c) for c in docs.columns])


def rendered(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def default_model(spark: SparkSession, sf_dir: str) -> MarkovRatio:
    """Trained on seeded random strings and on identifiers made of the words of the benchmark table, which is small."""
    return train(labelled_samples(spark, table(spark, sf_dir, "benchmark")))


def op7_secrets(spark, sf_dir: str) -> DataFrame:
    found = scanned(table(spark, sf_dir, "documents").select("doc_id", "text"), default_model(spark, sf_dir))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("bigint")
    return found.select(
        F.col("doc_id").cast("bigint").alias("doc_id"),
        *[count(kind).alias(f"n_{kind}") for kind in ("assign", "access", "hex")],
        F.sha2(rendered(F.col("base")), 256).alias("base_sha256"),
        rendered(F.col("spans")).alias("spans"),
    )
