"""Patterns over event streams: windowed completions, session regions, stateful matching, joins and de-duplication.

Event times without a zone are cast to TIMESTAMP (UTC session), as watermarks need it. Each function takes a streaming or a batch
DataFrame of (user_id, event_id, ts, event_type); run_available() drives one to its end over the files that are there.
"""

from __future__ import annotations

import pickle
import tempfile
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from gapseq.automaton import Automaton, compile_regex
from gapseq.gaps import GapWindow
from gapseq.plans.shared import session_folder


def event_stream(spark: SparkSession, sf_dir: str, watermark: str = "1 day") -> DataFrame:
    """Files of events as a stream with a watermark."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    # A file source watches a folder; a table that is one file is picked out of its folder by name.
    folder, pattern = path.rsplit("/", 1)
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet" if _is_folder(spark, path) else pattern).parquet(path if _is_folder(spark, path) else folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def _is_folder(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def run_available(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs over what is there, once, and returns all emitted rows as a table. A closing no-data batch moves windows past the watermark."""
    spark = stream.sparkSession
    folder = f"{session_folder(spark)}/stream-{name}-{next(tempfile._get_candidate_names())}"
    # Several state variables need the RocksDB store; the provider is read when a query starts.
    key, before = "spark.sql.streaming.stateStore.providerClass", spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        writer = stream.writeStream.outputMode(mode).option("checkpointLocation", folder).trigger(availableNow=True)
        # Appended rows go to files; only tables that are written anew each time, as small as their groups, are kept by the driver.
        q = writer.format("parquet").option("path", f"{folder}-out").start() if mode == "append" else writer.format("memory").queryName(f"{name}_{folder[-8:]}").start()
        q.awaitTermination()
    finally:
        spark.conf.set(key, before)
    if q.exception():
        raise q.exception()
    return spark.read.schema(stream.schema).parquet(f"{folder}-out") if mode == "append" else spark.table(f"{name}_{folder[-8:]}")


def windowed_counts(events: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """Events of each type per tumbling or sliding window."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_regions(events: DataFrame, gap: str = "8 hours") -> DataFrame:
    """Sessions as regions: (user_id, start, len)."""
    w = F.session_window("ts", gap)
    return events.groupBy("user_id", w.alias("w")).agg(F.count("*").alias("len")).select("user_id", F.col("w.start").alias("start"), "len")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def interval_join(events: DataFrame, first: str, second: str, within: str = "1 hour") -> DataFrame:
    """Pairs of events of one user, the second after the first and within the interval."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("u"), F.col("ts").alias("t1"), F.col("event_id").alias("first_id"))
    b = events.where(F.col("event_type") == second).select("user_id", F.col("ts").alias("t2"), F.col("event_id").alias("second_id"))
    return a.join(b, F.expr(f"u = user_id AND t2 > t1 AND t2 <= t1 + interval {within}")).select("user_id", "first_id", "second_id")


class AutomatonMatcher(StatefulProcessor):
    """Counts, per user and automaton, the events at which it accepts; events are taken in order of time.

    State: the pending events not yet passed by the watermark, the live states of each automaton with the last places they were
    reached at, the place and the counts. Each time the watermark passes, the pending events before it are put in order and
    fed; late events have been dropped before.
    """

    def __init__(self, automata: dict[str, Automaton], gap: GapWindow) -> None:
        self.automata, self.gap = automata, gap

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.kept = handle.getValueState("kept", "pending binary, live binary, place bigint, counts binary")

    def _load(self):
        if not self.kept.exists():
            return [], {name: {} for name in self.automata}, 0, dict.fromkeys(self.automata, 0)
        pending, live, place, counts = self.kept.get()
        return pickle.loads(bytes(pending)), pickle.loads(bytes(live)), place, pickle.loads(bytes(counts))

    def _save(self, pending, live, place, counts) -> None:
        self.kept.update((pickle.dumps(pending), pickle.dumps(live), place, pickle.dumps(counts)))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        pending, live, place, counts = self._load()
        for pdf in rows:
            pending += list(zip((pdf["ts"].astype("int64") // 1000).tolist(), pdf["event_id"].tolist(), pdf["event_type"].tolist(), strict=True))
        self._save(pending, live, place, counts)
        if pending:
            self.handle.registerTimer(max(p[0] for p in pending) // 1000 + 1)
        yield pd.DataFrame({"user_id": pd.Series([], dtype="int64"), "pattern": pd.Series([], dtype="str"), "matches": pd.Series([], dtype="int64")})

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        pending, live, place, counts = self._load()
        until = expiredTimerInfo.getExpiryTimeInMs() * 1000
        ready, pending = sorted(p for p in pending if p[0] <= until), [p for p in pending if p[0] > until]
        for k, (_, _, item) in enumerate(ready, 1):
            for name, automaton in self.automata.items():
                counts[name] += feed(automaton, self.gap, live[name], place + k, item)
        place += len(ready)
        self._save(pending, live, place, counts)
        yield pd.DataFrame({"user_id": [key[0]] * len(counts), "pattern": list(counts), "matches": list(counts.values())})

    def close(self) -> None:
        pass


def feed(automaton: Automaton, gap: GapWindow, live: dict[int, list[int]], place: int, item: str) -> bool:
    """Takes one event: live holds, per state, the last places at which it was reached; those out of any window go. True on acceptance."""
    new: dict[int, int] = {}
    if (s := automaton.delta[automaton.start].get(item)) is not None:
        new[s] = place
    for state, ends in live.items():
        fits = any(gap.min <= place - e - 1 and (gap.max is None or place - e - 1 <= gap.max) for e in ends)
        if fits and (s := automaton.delta[state].get(item)) is not None:
            new[s] = place
    for state, at in new.items():
        # Without an upper bound the first place is enough: all later ones reach no further.
        live[state] = live.get(state, [])[:1] if gap.max is None and live.get(state) else [*live.get(state, []), at]
    if gap.max is not None:
        for state in list(live):
            live[state] = [e for e in live[state] if place - e - 1 < gap.max + 1]
            if not live[state]:
                del live[state]
    return any(s in automaton.accept for s in new)


def stateful_matches(events: DataFrame, regexes: dict[str, str], alphabet: list[str], gap: GapWindow = GapWindow(0, 0)) -> DataFrame:
    """(user_id, pattern, matches): running counts of the places where each regex is completed within the gap window."""
    processor = AutomatonMatcher({name: compile_regex(text, alphabet) for name, text in regexes.items()}, gap)
    return events.select("user_id", "event_id", "ts", "event_type").groupBy("user_id").transformWithStateInPandas(processor, "user_id bigint, pattern string, matches bigint", "append", "eventTime")


def incremental_support(matches: DataFrame) -> DataFrame:
    """(pattern, support_count): users for whom a given pattern has been completed so far, from emitted running counts."""
    return matches.where("matches > 0").groupBy("pattern").agg(F.countDistinct("user_id").alias("support_count"))


def batch_matches(events: DataFrame, regex: str, alphabet: list[str], gap: GapWindow = GapWindow(0, 0)) -> DataFrame:
    """What stateful_matches() comes to in the end, as a batch."""
    automaton = compile_regex(regex, alphabet)

    def counted(pdf: pd.DataFrame) -> pd.DataFrame:
        live: dict = {}
        inorder = pdf.sort_values(["ts", "event_id"])
        n = sum(feed(automaton, gap, live, k, item) for k, item in enumerate(inorder["event_type"], 1))
        return pd.DataFrame({"user_id": [pdf["user_id"].iloc[0]], "matches": [n]})

    return events.groupBy("user_id").applyInPandas(counted, "user_id bigint, matches bigint")
