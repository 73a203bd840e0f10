"""Reading and writing tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession

FORMATS = ("parquet", "csv", "json", "orc", "text")


def load(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None, where: Column | str | None = None, fmt: str = "parquet", **options) -> DataFrame:
    """A table of a folder; columns and where reach the scan of formats that can prune."""
    reader = spark.read.options(**options)
    df = reader.load(f"{folder}/{name}.{fmt}", format=fmt)
    df = df.where(where) if where is not None else df
    return df.select(*columns) if columns else df


def save(df: DataFrame, path: str, partition_by: list[str] | None = None, fmt: str = "parquet", mode: str = "overwrite", bucket_by: tuple[int, str] | None = None, table: str | None = None) -> None:
    """Writes files, or a bucketed table when table and bucket_by are given; fmt noop runs the plan and writes nothing."""
    writer = df.write.mode(mode).format(fmt)
    writer = writer.partitionBy(*partition_by) if partition_by else writer
    if table:
        writer = writer.bucketBy(bucket_by[0], bucket_by[1]).sortBy(bucket_by[1]) if bucket_by else writer
        writer.option("path", path).saveAsTable(table)
    elif fmt == "noop":
        writer.save()
    else:
        writer.save(path)


def read_annotated(spark: SparkSession, path: str) -> DataFrame:
    """Entries of three lines: ">id", residues, labels, as (seq_id, residues, labels). Each entry is read whole by its own separator."""
    raw = spark.read.option("lineSep", ">").text(path).where("trim(value) <> ''")
    lines = "split(value, '\\n')"
    return raw.selectExpr(f"trim({lines}[0]) AS seq_id", f"trim({lines}[1]) AS residues", f"trim({lines}[2]) AS labels")
