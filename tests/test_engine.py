import pytest
from example import EXAMPLE
from pyspark.sql import functions as F

from gapseq import cost, model
from gapseq.baselines import methods
from gapseq.features import score, segment
from gapseq.features.loglinear import feature_matrix
from gapseq.functions import bits
from gapseq.gaps import GapWindow
from gapseq.kernel import advance
from gapseq.miner.planner import mine
from gapseq.miner.trace import mine_trace


@pytest.fixture(scope="module")
def example(spark):
    rows = [(str(k), p, list(e)) for k, v in EXAMPLE.items() for p, e in enumerate(v.split(), 1)]
    return model.to_sequences(spark.createDataFrame(rows, "cid string, tid int, items array<string>")).cache()


@pytest.mark.parametrize("strategy", ["local", "levelwise", "two_pass", "prefix_tasks"])
@pytest.mark.parametrize("gaps,min_sup,n", [((0, None), 0.5, 17), ((0, 0), 0.25, 90), ((1, 1), 0.25, 29)])
def test_strategies_agree(example, strategy, gaps, min_sup, n):
    got = {r.pattern: r.support_count for r in mine(example, min_sup, gaps, strategy=strategy).collect()}
    assert len(got) == n
    assert got == {r.pattern: r.support_count for r in mine(example, min_sup, gaps, strategy="local").collect()}


def test_regex_answer(example):
    for strategy in ("local", "levelwise", "two_pass"):
        rows = mine(example, 0.5, None, "a+ [b c]2 d", strategy=strategy).collect()
        assert [(r.pattern, r.support) for r in rows] == [("a > c > b > d", 0.5)]


def test_support_of_the_text(example):
    assert score.pattern_support(example, ["a > c > c", "z"]).orderBy("pattern").collect()[0].support == 0.5
    assert mine_trace(example, 0.5, (0, 0)).where("pattern = 'c > d'").first().verdict == "gap"


def test_baselines(example):
    want = {(r.pattern, r.support_count) for r in mine(example, 0.5).collect()}
    assert {(r.pattern, r.support_count) for r in methods.baseline_projection(example, 0.5).collect()} == want
    got = methods.mine_then_filter(example, 0.5, (0, 1), "a . d")
    assert {(r.pattern, r.support_count) for r in got.collect()} == {(r.pattern, r.support_count) for r in mine(example, 0.5, (0, 1), "a . d").collect()}


def test_empty_and_degenerate(spark):
    none = spark.createDataFrame([], "cid string, seq array<array<string>>, n_pos int, weight bigint")
    for strategy in ("local", "two_pass", "prefix_tasks", "levelwise"):
        assert mine(none, 0.5, strategy=strategy).count() == 0
    rows = spark.createDataFrame([("1", [], 0, 1), ("2", [["a"]], 1, 1), ("3", [[], ["a"]], 2, 2)], none.schema)
    assert [(r.pattern, r.support) for r in mine(rows, 0.75).collect()] == [("a", 0.75)]
    with pytest.raises(ValueError):
        mine(rows, 0)


def test_thresholds_are_exact():
    assert model.threshold_of(0.2, 749) == 150 and model.threshold_of(0.2, 750) == 150 and model.threshold_of(3, 10) == 3


def test_transactions(spark):
    df = spark.createDataFrame([("u", 1, "b"), ("u", 1, "a"), ("u", 2, None), ("v", 1, "a")], "c string, k int, i string")
    merged = model.to_sequences(model.from_transactions(df, F.col("c"), [F.col("k")], F.col("i"), "merge"))
    assert {r.cid: r.seq for r in merged.collect()} == {"u": [["a", "b"], []], "v": [["a"]]}
    assert model.to_transactions(merged).count() == 3


def test_label_strings(spark):
    df = spark.createDataFrame([("1", "ABC", "01")], "i string, r string, l string")
    assert model.from_strings(df, "i", "r", "l", "truncate").count() == 2
    with pytest.raises(Exception, match="differ in length"):
        model.from_strings(df, "i", "r", "l").collect()


def test_regions(spark):
    df = model.from_strings(spark.createDataFrame([("1", "FFIKLLV", "0011100")], "i string, r string, l string"), "i", "r", "l")
    runs = segment.segment_regions(df).orderBy("start").collect()
    assert [(r.region, r.start, r.len, "".join(r["items"])) for r in runs] == [("0", 1, 2, "FF"), ("1", 3, 3, "IKL"), ("0", 6, 2, "LV")]
    own, other = segment.split_regions(segment.segment_regions(df), "1")
    assert (own.count(), other.count()) == (1, 2)
    v = segment.substitute(segment.as_sequences(other), {"V": ["small", "aliphatic", "hydrophobic"]}, "both")
    assert ["V", "aliphatic", "hydrophobic", "small"] in [e for r in v.collect() for e in r.seq]


def test_apr_and_uniqueness(spark):
    df = spark.createDataFrame([([["A", "L"], ["I"], ["V"], ["hydrophobic", "I", "L"]],), ([["A"], ["L"]],)], "elements array<array<string>>")
    assert [r.a for r in df.select(score.apr(F.col("elements"), ["hydrophobic"]).alias("a")).collect()] == [3.0, 2.0]
    u = spark.createDataFrame([(5.0,)], "u double").select(score.implied_precision(F.col("u")).alias("p")).first().p
    assert round(u, 3) == 0.833


def test_costs():
    assert cost.memory_estimate(1e5, 30, 30, 1000)["total"] == 386_250_000
    assert cost.memory_estimate(2e5, 400, 23, 100)["total"] == 1_230_000_000


@pytest.mark.parametrize("window", [(0, None), (0, 0), (0, 3), (2, 5), (3, None), (60, 62), (0, 62)])
def test_native_bits_equal_the_kernel(spark, window):
    import numpy as np

    rng = np.random.default_rng(3)
    values = [0, 1, 4, 12, 1 << 62, *map(int, rng.integers(0, 1 << 62, 40))]
    w = GapWindow(*window)
    got = [r.x for r in spark.createDataFrame([(v,) for v in values], "b bigint").select(bits.advance(F.col("b"), w).alias("x")).collect()]
    want = [int(advance(np.array([[v]], np.uint64), w)[0, 0]) & bits.FULL for v in values]
    assert got == want


def test_one_word_path_has_no_python(spark, example):
    plan = model.to_bitmaps(example).select(bits.advance(F.col("bits"), GapWindow(0, 2)))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_covered_positions(example):
    got = {(r.cid, r.pos) for r in feature_matrix(example, ["a > b"], (1, 1), level="position").collect()}
    assert got == {("1", 2), ("1", 4), ("3", 1), ("3", 3), ("4", 1), ("4", 3)}


@pytest.mark.parametrize("gaps,n", [((0, None), 17), ((0, 0), 10), ((0, 1), 16), ((1, 1), 7), ((1, None), 9)])
def test_worked_example_counts(example, gaps, n):
    assert mine(example, 0.5, gaps).count() == n


def test_worked_example_regex(example):
    found = {r.pattern: r.support_count for r in mine(example, 0.25, None, "a+ [b c]2 d", allow_istep=False).collect()}
    assert found == {"a > b > b > d": 1, "a > b > c > d": 1, "a > c > b > d": 2, "a > c > c > d": 1}
