import datetime as dt
import random

from pyspark.sql import functions as F

from gapseq.gaps import GapWindow
from gapseq.streaming import patterns

ALPHABET = ["a", "b"]


def test_stateful_equals_batch(spark, tmp_path):
    """A far event at the end moves the watermark past all others."""
    rng = random.Random(2)
    start = dt.datetime(2024, 1, 1)
    rows = [(k, u, start + dt.timedelta(minutes=k), rng.choice("ab")) for u in (1, 2) for k in range(u * 100, u * 100 + 30)]
    schema = "event_id bigint, user_id bigint, ts timestamp, event_type string"
    spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / "events"))
    spark.createDataFrame([(9999, 3, start + dt.timedelta(days=30), "a")], schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "events")).withWatermark("ts", "1 hour")
    for gap in (GapWindow(0, 0), GapWindow(1, 2)):
        out = patterns.run_available(patterns.stateful_matches(stream, {"ab": "a b", "aa": "a a"}, ALPHABET, gap), f"t{gap.min}")
        got = {r.user_id: r.m for r in out.where("pattern = 'ab'").groupBy("user_id").agg(F.max("matches").alias("m")).collect()}
        want = {r.user_id: r.matches for r in patterns.batch_matches(spark.createDataFrame(rows, schema), "a b", ALPHABET, gap).collect()}
        assert {k: got.get(k) for k in want} == want
        assert {r.pattern: r.support_count for r in patterns.incremental_support(out).collect()}["ab"] == sum(n > 0 for n in want.values())
