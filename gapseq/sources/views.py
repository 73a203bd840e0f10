"""Sequence views of the given tables: one function per view, each (spark, sf_dir) -> sequences."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapseq.model import from_transactions, to_sequences
from gapseq.sources.tables import load


def week_key():
    """Whole weeks since the epoch's, Monday first, from integers only."""
    return F.floor((F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")) + 3) / 7)


def event_transactions(spark: SparkSession, sf_dir: str, by: str = "user") -> DataFrame:
    events = load(spark, sf_dir, "events", ["user_id", "event_id", "ts", "event_type"])
    cid = F.col("user_id").cast("string") if by == "user" else F.concat_ws("-", F.col("user_id").cast("string"), week_key().cast("string"))
    return from_transactions(events, cid, [F.col("ts"), F.col("event_id")], F.col("event_type"))


def user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return to_sequences(event_transactions(spark, sf_dir, "user"))


def user_weeks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return to_sequences(event_transactions(spark, sf_dir, "week"))


def week_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users' weeks by day: a day's event types are one set, days without events take no position."""
    events = load(spark, sf_dir, "events", ["user_id", "ts", "event_type"])
    cid = F.concat_ws("-", F.col("user_id").cast("string"), week_key().cast("string"))
    return to_sequences(from_transactions(events, cid, [F.to_date("ts")], F.col("event_type"), key_dups="merge"))


def baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers' orders by date as sets of part types; orders of one day are one basket."""
    o = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate"])
    li = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey"])
    p = load(spark, sf_dir, "part", ["p_partkey", "p_type"])
    lines = li.join(p, li.l_partkey == p.p_partkey).groupBy("l_orderkey").agg(F.collect_set("p_type").alias("types"))
    rows = o.join(lines, o.o_orderkey == lines.l_orderkey)
    return to_sequences(from_transactions(rows, F.col("o_custkey"), [F.col("o_orderdate")], F.col("types"), key_dups="merge"))


def order_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "o_orderstatus"])
    return to_sequences(from_transactions(o, F.col("o_custkey"), [F.col("o_orderdate"), F.col("o_orderkey")], F.array("o_orderpriority", "o_orderstatus")))


def letter_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lower-case words of documents as (lang, word, weight)."""
    d = load(spark, sf_dir, "documents", ["text", "lang"])
    w = F.explode(F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0)))
    return d.select("lang", w.alias("word")).groupBy("lang", "word").agg(F.count("*").alias("weight"))


def word_sequences(words: DataFrame) -> DataFrame:
    """(lang, word, weight) as letter sequences."""
    letters = F.filter(F.split("word", ""), lambda c: c != "")
    seq = F.transform(letters, lambda c: F.array(c))
    return words.select(F.concat_ws(":", "lang", "word").alias("cid"), seq.alias("seq"), F.size(letters).alias("n_pos"), F.col("weight").cast("bigint").alias("weight"))


def roles(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "conversations", ["conv_id", "turn", "role"])
    return to_sequences(from_transactions(c, F.col("conv_id"), [F.col("turn")], F.col("role")))


def page_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Names of a page's opening tags in order."""
    p = load(spark, sf_dir, "pages", ["page_id", "html"])
    tags = F.regexp_extract_all(F.lower("html"), F.lit(r"<([a-z][a-z0-9]*)"), F.lit(1))
    return p.select(F.col("page_id").cast("string").alias("cid"), F.transform(tags, lambda t: F.array(t)).alias("seq"), F.size(tags).alias("n_pos"), F.lit(1).cast("bigint").alias("weight"))


def embedding_signs(spark: SparkSession, sf_dir: str, parts: int = 8) -> DataFrame:
    """A numeric array as a short symbol sequence: the arg-max place within each of equal parts."""
    e = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    width = F.floor(F.size("embedding") / parts).cast("int")
    piece = F.transform(F.sequence(F.lit(0), F.lit(parts - 1)), lambda k: F.slice("embedding", k * width + 1, width))
    seq = F.transform(piece, lambda s: F.array(F.concat(F.lit("m"), F.array_position(s, F.array_max(s)).cast("string"))))
    return e.select(F.col("vec_id").cast("string").alias("cid"), seq.alias("seq"), F.lit(parts).alias("n_pos"), F.lit(1).cast("bigint").alias("weight"))


def labelled_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Positions (seq_id, pos, residue, label): event initials, and the value's band h, e or l."""
    e = load(spark, sf_dir, "events", ["user_id", "event_id", "ts", "event_type", "value"])
    band = F.when(F.col("value") >= 69, "h").when(F.col("value") >= 15, "e").otherwise("l")
    initial = F.upper(F.substring("event_type", 1, 1))
    tx = from_transactions(e, F.col("user_id"), [F.col("ts"), F.col("event_id")], F.array(initial, band))
    # A set of an initial and a band: capitals sort before small letters.
    return tx.select(F.col("cid").alias("seq_id"), F.col("tid").alias("pos"), F.col("items")[0].alias("residue"), F.col("items")[1].alias("label"))
