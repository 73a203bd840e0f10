import corpus_pipeline
from gapseq.llm import byte_bpe, quality_classifier
from gapseq.llm._shingles import SIMILARITY


def test_stages_against_brute_force(spark):
    """Each stage on its own input, at the smallest scale with whole tables."""
    from test_containment import shingled
    from test_jaccard_join import brute_force as classes
    from test_records import base

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    columns = docs.columns
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_classifier", "jaccard_join", "decontamination", "secret_scan", "byte_bpe"]
    for name, stage in corpus_pipeline.STAGES:
        out = corpus_pipeline.written(stage(spark, docs, d), name)
        before, after = {r.doc_id: r.text or "" for r in docs.collect()}, {r.doc_id: r for r in out.collect()}
        if name != "byte_bpe":
            assert out.columns == columns
        if name == "quality_classifier":
            good = {r.trusted_id for r in quality_classifier.trusted_ids(spark.read.parquet(f"{d}/labels.parquet")).collect()}
            assert len(good & set(after)) >= 0.98 * len(good) and len(after) < len(before)
        elif name == "jaccard_join":
            assert set(after) == {i for i, (c, _) in classes(before, SIMILARITY).items() if i == c}
        elif name == "decontamination":
            items = [shingled(r.text) for r in spark.read.parquet(f"{d}/benchmark.parquet").collect()]
            assert set(after) == {i for i, t in before.items() if not any(x and len(x & shingled(t)) >= 0.8 * len(x) for x in items)}
        elif name == "secret_scan":
            assert set(after) == set(before)
            for i, t in before.items():
                assert not base(after[i].text) and (bool(base(t)) <= ("[SECRET]" in after[i].text)) and (base(t) or "[SECRET]" in after[i].text or after[i].text == t)
        else:
            path, pattern = byte_bpe.default_vocabulary()
            codec = byte_bpe.Codec(byte_bpe.read_ranks(path), pattern)
            assert {i: r.n_tokens for i, r in after.items()} == {i: len(codec.encode(t)) for i, t in before.items()}
        docs = out
