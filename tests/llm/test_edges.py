"""Nulls in any column, empty and very long texts, ties, repeated rows, empty tables and clashing columns, stage by stage and operator by operator."""

import hashlib

import corpus_pipeline
import pytest
from pyspark.sql import functions as F

from gapseq.llm import chat_format, jaccard_join, secret_scan, spot_fingerprints

D = "/root/testdata/sf0.001"
CLASHING = ("keep", "score", "cost", "class_id", "hits", "items", "spans", "base", "ids", "centre", "rep", "words", "part", "mean", "_gone", "threshold", "labelled_id")


@pytest.fixture(scope="module")
def odd(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    rows = docs.orderBy("doc_id").limit(40).collect()
    given = [tuple(r) for r in rows] + [tuple(rows[0]), tuple(rows[1]), (None, None, None, None, None), (10**9, "", "en", "x", 0), (10**9 + 1, None, None, None, None), (10**9 + 2, "wörd " * 30_000, "en", "x", 150_000)]
    return spark.createDataFrame(given, docs.schema).withColumns({c: F.lit(k) for k, c in enumerate(CLASHING)})


def test_stages_on_odd_rows(spark, odd):
    docs = odd
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = corpus_pipeline.written(stage(spark, docs, D), name)
        assert out.columns == odd.columns, name
        assert {tuple(r) for r in out.drop("text", "n_chars").collect()} <= {tuple(r) for r in docs.drop("text", "n_chars").collect()}, name
        # Empty and missing texts say nothing against a document.
        assert out.where("doc_id is null").count() == 1, name
        docs = out
    tokens = {r.doc_id: r.n_tokens for r in corpus_pipeline.STAGES[-1][1](spark, docs, D).collect()}
    assert tokens[None] == 0 and len(tokens) == docs.select("doc_id").distinct().count()


def test_stages_on_an_empty_table(spark, odd):
    none = odd.limit(0)
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, none, D)
        assert out.count() == 0 and (name == "byte_bpe" or out.columns == odd.columns)


def test_whole_run_is_what_the_stages_give(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        docs = corpus_pipeline.written(stage(spark, docs, D), name)
    assert sorted(map(tuple, corpus_pipeline.run(spark, D).collect())) == sorted(map(tuple, docs.collect()))


def test_secrets_beside_clashing_columns(spark, odd):
    model = secret_scan.default_model(spark, D)
    found = secret_scan.scanned(odd, model)
    assert found.count() == odd.count() and set(odd.columns) == set(found.columns)


def test_fingerprints_without_ids(spark):
    none = spark.createDataFrame([(None, "a"), (None, None)], "doc_id bigint, text string")
    prints = spot_fingerprints.fingerprints(none)
    assert spot_fingerprints.with_next(prints, none.select("doc_id")).count() == 2
    pairs, named = spot_fingerprints.near_pairs(prints, 0.8)
    assert pairs.count() == 0 and named.count() == 2
    pairs, named = spot_fingerprints.near_pairs(prints.limit(0), 0.8)
    assert pairs.count() == named.count() == 0


def test_two_texts_of_one_id_keep_their_links(spark):
    say = lambda k, n=60: " ".join(f"{k}{j * 31 % 97}" for j in range(n))
    rows = [(1, say("a")), (1, say("b")), (2, say("a", 58)), (3, say("b", 58)), (4, say("c"))]
    got = {r.doc_id: r.class_id for r in jaccard_join.linked_classes(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 4}


def test_a_conversation_longer_than_a_batch(spark):
    turns = [(7, k, "user" if k % 2 == 0 else "assistant", f"turn {k} </s> " * 30) for k in range(12_000)]
    row = chat_format.read_back_digests(chat_format.formatted(spark.createDataFrame(turns, "conv_id bigint, turn bigint, role string, text string"))).collect()
    assert len(row) == 1 and row[0].n_turns == 12_000 and row[0].complete
    assert row[0].turns_sha256 == hashlib.sha256("".join(f"{r}\n{t}\n" for _, _, r, t in turns).encode()).hexdigest()
    assert row[0].loss_sha256 == hashlib.sha256("".join(t for _, _, r, t in turns if r == "assistant").encode()).hexdigest()
