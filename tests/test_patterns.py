"""Items may hold the characters that stand between items in a pattern's text."""

import pytest

from gapseq.baselines import methods
from gapseq.features import loglinear, score
from gapseq.miner import two_pass
from gapseq.miner.planner import job_of, mine
from gapseq.pattern import to_elements, to_text

ODD = [[["x,y"], ["a > b"]], [["x,y", "z"], ["c\\"], ["a > b"]], [["z"], ["c\\"]], [["x,y"], [">"], ["a > b"]]]
STRATEGIES = ["local", "levelwise", "two_pass", "prefix_tasks"]


def frame(spark, seqs, parts=2):
    rows = [(str(k), [sorted(e) for e in s], len(s), 1) for k, s in enumerate(seqs)]
    return spark.createDataFrame(rows, "cid string, seq array<array<string>>, n_pos int, weight bigint").repartition(parts)


def test_text_round_trip():
    for elements in ([["x,y", "z"], ["a > b"]], [["\\", ">"]], [["a"]], [["a\\,b"], [" > "], [","]]):
        assert to_elements(to_text(elements)) == elements
    assert to_text([["a", "b"], ["c"]]) == "a,b > c"


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_every_strategy_keeps_odd_items(spark, strategy):
    got = {(tuple(map(tuple, r.elements)), r.pattern): r.support_count for r in mine(frame(spark, ODD), 2, strategy=strategy).collect()}
    want = {(("x,y",),): 3, (("a > b",),): 3, (("z",),): 2, (("c\\",),): 2, (("x,y",), ("a > b",)): 3, (("z",), ("c\\",)): 2}
    assert got == {(k, to_text(k)): n for k, n in want.items()}


def test_measures_keep_odd_items(spark):
    seqs = frame(spark, ODD)
    found = mine(seqs, 2)
    texts = {r.pattern: r.support_count for r in found.collect()}
    assert {r.pattern: r.support_count for r in score.pattern_support(seqs, list(texts)).collect()} == texts
    assert {r.pattern: r.support_count for r in score.pattern_support(seqs, [r.elements for r in found.collect()]).collect()} == texts
    assert {r.pattern: r.uniqueness for r in score.uniqueness(found, seqs).collect()} == dict.fromkeys(texts, 1.0)
    assert {r.pattern: r.support_count for r in methods.mine_then_filter(seqs, 2).collect()} == texts
    rules = score.sequence_rules(found, 0.1).collect()
    assert {(r.prefix, r.pattern) for r in rules} == {("x\\,y", "x\\,y > a \\> b"), ("z", "z > c\\\\")}
    matrix = loglinear.feature_matrix(seqs, list(texts)).collect()
    assert sum(r.value for r in matrix) == sum(texts.values())


def test_level_wise_refuses_sets_and_keeps_odd_items(spark):
    with pytest.raises(ValueError):
        methods.baseline_levelwise(frame(spark, ODD), 2)
    single = [[[e[0]] for e in s] for s in ODD]
    got = {r.pattern: r.support_count for r in methods.baseline_levelwise(frame(spark, single), 2).collect()}
    assert got == {r.pattern: r.support_count for r in mine(frame(spark, single), 2).collect()}


def test_candidates_do_not_grow_with_partitions(spark):
    import random

    rng = random.Random(3)
    seqs = [[[rng.choice("abcdef")] for _ in range(6)] for _ in range(400)]
    sizes = []
    for parts in (1, 8, 64):
        df = frame(spark, seqs, parts)
        job, _ = job_of(df, 100, max_len=4)
        sizes.append(two_pass.candidates(df, job).count())
    assert max(sizes) <= 1.5 * sizes[0], sizes
