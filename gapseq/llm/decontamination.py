"""Benchmark decontamination: size-partitioned MinHash containment search, verified by exact shingle containment.

Edge cases are those of the containment module. decontaminated() keeps every row that contains no item, with its columns as they were.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapseq.llm._frames import table
from gapseq.llm._shingles import SIMILARITY
from gapseq.llm.containment import contained, lowest_values


def leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = SIMILARITY) -> DataFrame:
    """(doc_id, item_id, n_shared, n_item, containment), one row for each item that a document contains."""
    found = contained(docs.select("doc_id", "text"), benchmark, lowest_values, threshold)
    each = found.where(F.size("hits") > 0).select(F.col("_id").alias("doc_id"), F.explode("hits").alias("hit"))
    best = each.groupBy("doc_id", F.col("hit.item").alias("item_id")).agg(F.max("hit").alias("hit"))
    return best.select("doc_id", "item_id", *[F.col(f"hit.{c}").cast(t).alias(c) for c, t in (("n_shared", "bigint"), ("n_item", "bigint"), ("containment", "double"))])


def decontaminated(docs: DataFrame, benchmark: DataFrame, threshold: float = SIMILARITY) -> DataFrame:
    return contained(docs, benchmark, lowest_values, threshold).where(F.size("hits") == 0).select("_row.*")


def op2_decontamination(spark, sf_dir: str) -> DataFrame:
    return leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def containment_sql(items: str, item: str, least_words: int = 5) -> str:
    """DuckDB: exact containment of each item's five-word shingles in each document, without any sketch; of items of fewer words, from
    least_words on, all their words in a row."""
    w = "list_filter(string_split_regex(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+'), lambda x: x <> '')"
    short = "".join(
        f" UNION SELECT DISTINCT doc_id, unnest(list_transform(range(1, len(w) - {k} + 2), lambda i: array_to_string(w[i:i + {k - 1}], ' '))) AS s FROM (SELECT doc_id, {w} AS w FROM documents) WHERE len(w) > {k}"
        for k in range(least_words, 5)
    )
    if short:
        # Only what some short item says.
        short = f" UNION SELECT doc_id, s FROM (SELECT NULL AS doc_id, NULL AS s WHERE false{short}) SEMI JOIN b USING (s)"

    def shingled(rel: str, key: str) -> str:
        return f"(SELECT DISTINCT {key}, unnest(list_transform(range(1, greatest(len(w) - 4, 1) + 1), lambda i: array_to_string(w[i:i + 4], ' '))) AS s FROM (SELECT {key}, {w} AS w FROM {rel}) WHERE len(w) > 0)"

    return f"""
        WITH b AS {shingled(items, item)}, d AS (SELECT doc_id, s FROM {shingled('documents', 'doc_id')}{short}),
        n AS (SELECT {item}, count(*) AS n_item FROM b GROUP BY 1),
        h AS (SELECT doc_id, {item}, count(*) AS n_shared FROM d JOIN b USING (s) GROUP BY ALL)
        SELECT doc_id, {item}, n_shared, n_item, n_shared / n_item AS containment FROM h JOIN n USING ({item}) WHERE n_shared / n_item >= 0.8
    """


OP2_SQL = containment_sql("benchmark", "item_id")
