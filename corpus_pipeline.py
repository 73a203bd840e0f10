"""The corpus pipeline: documents through five training-data operators, stage after stage.

Each stage works on all its predecessor kept. The first four return the columns of documents; the last returns, per document
that is left, the digests of its token ids and of what they decode to.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gapseq.llm import byte_bpe, decontamination, jaccard_join, quality_classifier, secret_scan
from gapseq.llm._frames import table, written


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose perplexity under trusted text is above their language's limit go."""
    return quality_classifier.kept(docs, table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of linked documents the one of the lowest id stays."""
    return jaccard_join.one_per_class(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that contain a benchmark item go."""
    return decontamination.decontaminated(docs, table(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked in the text; no document goes."""
    return secret_scan.redacted(docs, secret_scan.default_model(spark, sf_dir))


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts become token ids and are decoded again."""
    return byte_bpe.round_trips(docs, *byte_bpe.default_vocabulary())


STAGES = [
    ("quality_classifier", quality),
    ("jaccard_join", near_duplicates),
    ("decontamination", decontaminate),
    ("secret_scan", mask_secrets),
    ("byte_bpe", tokenize),
]
#: No SQL: the classifier's model and the tokenizer cannot be said in it; tests compare each stage with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = written(docs, name)
    return docs
