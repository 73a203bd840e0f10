"""Sharding by a two-pass external shuffle.

Pass one scatters records uniformly into buckets that fit a task's memory, by a seeded hash. Pass two loads each bucket, puts
it in hash order, runs a seeded Fisher-Yates shuffle over it and numbers it. Buckets stand one after another in one
long order, which is cut into shards whose row counts differ by one at most (law "rows").

The result depends on the seed, the bucket size and the rows only, not on files, partitions, settings or retries. Defined results: a null text has
size 1 and the CRC of the empty string; rows equal in id and text are interchangeable; an empty table gives no rows.
Columns named bucket, rank, shard or slot are replaced. Rows are hashed by id and text, so a bucket outgrows its size only
where the same row is repeated so often.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from gapseq.llm._frames import broadcast_if_small, table, written

#: Bytes of text that one bucket should hold.
BUCKET_BYTES = 8 << 20
#: Buckets whose numbers of rows are added up in one place; the sums of such stretches are added up in another.
STRETCH = 4096
SEED = 20_251
ADDED = ("bucket", "rank", "shard", "slot", "_order")


def text_size(text: Column) -> Column:
    return (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("bigint")


def text_crc(text: Column) -> Column:
    return F.crc32(F.coalesce(text, F.lit("")).cast("binary"))


def shuffled(docs: DataFrame, n_shards: int, seed: int = SEED, bucket_bytes: int = BUCKET_BYTES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every row with bucket, its rank in it, shard and slot."""
    docs = docs.drop(*ADDED)
    total = docs.agg(F.coalesce(F.sum(text_size(F.col(text_col))), F.lit(0))).first()[0]
    n_buckets = total // bucket_bytes + 1
    order = F.xxhash64(F.lit(seed), F.col(id_col), text_crc(F.col(text_col)))
    scattered = docs.withColumns({"_order": order, "bucket": F.pmod(F.xxhash64(F.lit(seed + 1), order), F.lit(n_buckets)).cast("int")})

    def fisher_yates(key, rows):
        import numpy as np
        import pyarrow as pa

        rows = rows.take(np.argsort(rows.column("_order").to_numpy(), kind="stable"))
        dealt = np.random.Generator(np.random.PCG64([seed, key[0].as_py()])).permutation(rows.num_rows)
        return rows.take(dealt).append_column("rank", pa.array(np.arange(rows.num_rows), pa.int64()))

    schema = T.StructType([*scattered.schema.fields, T.StructField("rank", T.LongType())])
    mixed = written(scattered.groupBy("bucket").applyInArrow(fisher_yates, schema), "mixed")
    placed = mixed.join(broadcast_if_small(offsets(mixed), n_buckets), "bucket").withColumn("_at", F.col("offset") + F.col("rank"))
    placed = placed.withColumn("shard", F.expr(f"cast((_at * {n_shards}) div total as int)"))
    first = F.expr(f"(shard * total + {n_shards - 1}) div {n_shards}")
    return placed.withColumn("slot", F.col("_at") - first).drop("_at", "offset", "total", "_order")


def offsets(mixed: DataFrame) -> DataFrame:
    """(bucket, offset, total): the rows of all buckets before, and of all. Sums go by stretches of buckets, then over the sums of stretches,
    so that no task sees more than a stretch or the list of stretches."""
    counts = written(mixed.groupBy("bucket").agg(F.count("*").alias("n")).withColumn("stretch", F.floor(F.col("bucket") / STRETCH)), "buckets")
    everything = Window.orderBy("stretch").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    sums = counts.groupBy("stretch").agg(F.sum("n").alias("own")).select("stretch", (F.sum("own").over(Window.orderBy("stretch")) - F.col("own")).alias("lead"), F.sum("own").over(everything).alias("total"))
    within = F.sum("n").over(Window.partitionBy("stretch").orderBy("bucket")) - F.col("n")
    return counts.withColumn("within", within).join(sums, "stretch").select("bucket", (F.col("lead") + F.col("within")).alias("offset"), "total")


def write_shards(docs: DataFrame, path: str, n_shards: int, **options) -> None:
    """The shuffled rows as one folder of files per shard; slot gives the order to read them in."""
    shuffled(docs, n_shards, **options).write.mode("overwrite").partitionBy("shard").parquet(path)


def op5_sharding(spark, sf_dir: str) -> DataFrame:
    placed = shuffled(table(spark, sf_dir, "documents"), 8)
    return placed.select(
        F.col("doc_id").cast("bigint").alias("doc_id"),
        text_size(F.col("text")).alias("size"),
        text_crc(F.col("text")).alias("text_crc32"),
        F.lit("rows").alias("law"),
        "shard",
        "slot",
        F.lit(None).cast("int").alias("grown_shard"),
        "bucket",
        "rank",
    )
