from pyspark.sql import functions as F

from gapseq.llm import quality_classifier as qc

D = "/root/testdata/sf0.01"


def test_poor_documents_go_and_good_ones_stay(spark):
    labels = spark.read.parquet(f"{D}/labels.parquet")
    shares = {r.quality: r.share for r in qc.op8_quality(spark, D).join(labels, "doc_id").groupBy("quality").agg(F.avg(F.col("keep").cast("int")).alias("share")).collect()}
    assert shares[1] > 0.99 and shares[0] < 0.02


def test_repeated_words_and_lists_go(spark):
    docs, labels = spark.read.parquet(f"{D}/documents.parquet"), spark.read.parquet(f"{D}/labels.parquet")
    good = labels.where("quality = 1 and toxic = 0").select("doc_id").join(docs, "doc_id").where("lang = 'en' and n_chars > 600").orderBy("doc_id").first().text[:400]
    junk = {-1: "The " * 500, -2: good + " " + "The " * 500, -3: "Thanea enea " * 300, -4: "e" * 3000}
    fine = {-5: good}
    more = spark.createDataFrame([(k, v, "en") for k, v in (junk | fine).items()], "doc_id bigint, text string, lang string")
    out = {r.doc_id for r in qc.kept(docs.select("doc_id", "text", "lang").unionByName(more), labels).where("doc_id < 0").collect()}
    assert out == {-5}


def test_repeats_of_a_text():
    assert qc.repeated_pairs("") == qc.repeated_pairs("one") == qc.repeated_pairs("one two three") == 0
    assert qc.repeated_pairs("a " * 101) == 99 / 120
