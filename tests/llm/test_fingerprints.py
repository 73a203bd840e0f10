import hashlib

import pytest
from pyspark.sql import functions as F

from gapseq.llm import spot_fingerprints as sf_
from gapseq.llm.registry import QUERIES


def plain_spots(text):
    """The method in plain words, without the hashes: (anchor, chain) pairs under the engine's choice of anchors."""
    import re

    return [w for w in re.split(r"[^\w]+|_", text.lower()) if w]


def test_query_on_the_whole_table(spark, sf):
    docs = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = {r.doc_id: r for r in QUERIES["op1_fingerprints"](spark, sf).collect()}
    assert set(rows) == set(docs)
    order = sorted(docs, reverse=True)
    prints = {}
    for k, i in enumerate(order):
        text, follower = docs[i], docs[order[(k + 1) % len(order)]]
        n = len(text)
        edited = text[: n - n // 3] + follower[: n // 3]
        r = rows[i]
        assert r.n_chars == n and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        assert prints.setdefault(text, r.fingerprint) == r.fingerprint
        a, b = set(r.fingerprint.split()), set(r.edited_fingerprint.split())
        assert r.near_edited == pytest.approx(len(a & b) / len(a | b) if a | b else 1.0)
        c = set(rows[order[(k + 1) % len(order)]].fingerprint.split())
        assert r.near_next == pytest.approx(len(a & c) / len(a | c) if a | c else 1.0)


def test_chains_follow_anchors(spark):
    df = spark.createDataFrame([("The quick brown fox jumps over the lazy dog and cat runs far away",)], "t string")
    got = set(df.select(sf_.spots(F.col("t")).alias("s")).first().s)
    w = plain_spots(df.first().t)
    anchors = [x in sf_.ANCHORS for x in w]
    odd = {r.w for r in spark.createDataFrame([(x,) for x in set(w)], "w string").where(F.pmod(F.hash("w"), F.lit(sf_.RARE_ANCHOR)) == 0).collect()}
    content = [k for k, x in enumerate(w) if not anchors[k] and x not in odd]
    pairs = [(w[p], [w[k] for k in content if k > p][:3]) for p in range(len(w)) if p not in content and len([k for k in content if k > p]) >= 3]
    want = {r.h for r in spark.createDataFrame(pairs, "a string, c array<string>").select(F.hash("a", "c").alias("h")).collect()}
    assert got == want and len(want) >= 2


def test_edge_texts(spark):
    texts = [None, "", "!!!", "???", "word", "two words", "日本", "the " * 5000, "x" * 100_000]
    df = spark.createDataFrame(list(enumerate(texts)), "i int, t string").select("i", sf_.rendered(sf_.spots(F.col("t"))).alias("f"))
    f = {r.i: r.f for r in df.collect()}
    assert f[0] == f[1] == "" and f[2] != f[3] and all(f[k] for k in range(2, 9))


def test_next_rows_with_gaps_repeats_and_nulls(spark):
    rows = [(5, "a"), (5, "a"), (90_000_000, "b"), (None, "c"), (-7, "d")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = sf_.with_next(sf_.fingerprints(docs), docs.select("doc_id")).select("text", "next_text").collect()
    assert sorted((r.text, r.next_text) for r in got) == [("a", "a"), ("a", "d"), ("b", "a"), ("c", "b"), ("d", "c")]
    none = spark.createDataFrame([], docs.schema)
    assert sf_.with_next(sf_.fingerprints(none), none.select("doc_id")).count() == 0


def test_ranges_hold_about_as_many_rows_wherever_ids_lie(spark):
    ids = spark.range(20_000).select("id").unionByName(spark.createDataFrame([(2**62,), (-(2**62),), (None,), (2**63 - 1,), (-(2**63),)], "id bigint")).withColumnRenamed("id", "doc_id")
    prints = sf_.fingerprints(ids.withColumn("text", F.coalesce(F.col("doc_id").cast("string"), F.lit("none"))))
    n = ids.count()
    sizes = [r["count"] for r in sf_.ranged(ids, ids, n).groupBy("at").count().collect()]
    assert max(sizes) <= 2 * sf_.RANGE_ROWS and len(sizes) > 10
    after = {r.text: r.next_text for r in sf_.with_next(prints, ids).select("text", "next_text").collect()}
    order = sorted((r.doc_id for r in ids.collect() if r.doc_id is not None), reverse=True)
    line = [*map(str, order), "none"]
    assert after == dict(zip(line, line[1:] + line[:1], strict=True))


def test_native_only(spark, sf):
    from gapseq.llm.secret_scan import op7_secrets

    for run in (sf_.op1_fingerprints, op7_secrets):
        plan = run(spark, sf)._jdf.queryExecution().toString()
        assert "Python" not in plan and "Arrow" not in plan


def test_length_classes_prune_soundly(spark):
    import itertools

    sizes = list(range(1, 60))
    cls = {r.n: r.c for r in spark.createDataFrame([(n,) for n in sizes], "n int").select("n", sf_.length_class(F.col("n"), 0.8).alias("c")).collect()}
    assert all(abs(cls[a] - cls[b]) <= 1 for a, b in itertools.product(sizes, sizes) if min(a, b) >= 0.8 * max(a, b))


def test_near_pairs_equal_brute_force(spark):
    import random

    rng = random.Random(6)
    words = [f"w{k}" for k in range(60)] + list(sf_.ANCHORS[:20]) * 3
    rows = []
    for g in range(15):
        text = [rng.choice(words) for _ in range(rng.choice([0, 6, 40, 150]))]
        for _ in range(rng.choice([1, 2, 6])):
            own = list(text)
            if own and rng.random() < 0.7:
                own[rng.randrange(len(own))] = rng.choice(words)
            rows.append((len(rows), " ".join(own)))
    prints = sf_.fingerprints(spark.createDataFrame(rows, "doc_id bigint, text string")).cache()
    sets = {r.doc_id: frozenset(r.spots) for r in prints.collect()}
    rep = {}
    for i in sorted(sets):
        rep.setdefault(sets[i], i)
    want = {(a, b) for x, a in rep.items() for y, b in rep.items() if a < b and x and y and len(x & y) / len(x | y) >= 0.8}
    pairs, members = sf_.near_pairs(prints, 0.8)
    assert {(r.a, r.b) for r in pairs.collect()} == want and len(want) > 5
    assert {r.doc_id: r.rep for r in members.collect()} == {i: rep[s] for i, s in sets.items()}
