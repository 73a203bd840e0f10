"""Regular expressions over item sets: every prune level against brute force that filters afterwards."""

import random

import numpy as np
import pyarrow as pa
import pytest
from example import brute_force

from gapseq.automaton import compile_regex
from gapseq.gaps import plan_of
from gapseq.kernel import Prune, block_of, search
from gapseq.miner.planner import mine

KIND = pa.list_(pa.list_(pa.string()))
REGEXES = ["a b c", "a? [b c]+ d", "(a | b c) .* d", "a{2,3} b?", "c", "[a b]* d"]
PRUNES = [Prune(regex=r, lists=l, count=c) for r in ("none", "items", "legal", "live", "live_bounded") for l in (True, False) for c in ("double", "single")]


def database(seed):
    rng = random.Random(seed)
    return [[set(rng.sample("abcd", rng.choice([1, 1, 2, 3]))) for _ in range(rng.randrange(1, 5))] for _ in range(9)]


def filtered(seqs, regex, mode, window, max_len, max_items):
    valid = compile_regex(regex, sorted({i for s in seqs for e in s for i in e})).is_valid
    every = {k: ([e.split(",") for e in k.split(" > ")], n) for k, n in brute_force(seqs, 2, *window, max_len).items()}
    return {k: n for k, (e, n) in every.items() if valid(e, mode) and (max_items is None or sum(map(len, e)) <= max_items)}


@pytest.mark.parametrize("mode", ["linear", "element"])
@pytest.mark.parametrize("regex", REGEXES)
@pytest.mark.parametrize("seed", range(4))
def test_prunes_change_no_result(seed, regex, mode):
    seqs = database(seed)
    items = sorted({i for s in seqs for e in s for i in e})
    block = block_of(pa.array([[sorted(e) for e in s] for s in seqs], KIND), np.ones(len(seqs), np.int64), items)
    automaton = compile_regex(regex, items)
    for window, max_len, max_items in (((0, None), 3, None), ((0, 0), 3, 4), ((0, 1), 2, None)):
        want = filtered(seqs, regex, mode, window, max_len, max_items)
        for prune in PRUNES:
            found = search(block, 2, plan_of(window), automaton, items, prune=prune, itemset_mode=mode, max_len=max_len, max_items=max_items)
            got = {" > ".join(",".join(items[c] for c in e) for e in f.pattern): f.count for f in found if f.states & automaton.accept}
            assert got == want, (window, prune)


def frame(spark, seqs):
    rows = [(str(k), [sorted(e) for e in s], len(s), 1) for k, s in enumerate(seqs)]
    return spark.createDataFrame(rows, "cid string, seq array<array<string>>, n_pos int, weight bigint")


@pytest.mark.parametrize("strategy", ["local", "levelwise", "two_pass", "prefix_tasks"])
@pytest.mark.parametrize("regex,mode", [("a? [b c]+ d", "linear"), ("a b c", "linear"), ("a [b c]", "element"), ("c", "element")])
def test_strategies_agree(spark, strategy, regex, mode):
    seqs = database(1)
    got = {r.pattern: r.support_count for r in mine(frame(spark, seqs), 2, (0, 1), regex, strategy=strategy, itemset_mode=mode, max_len=3).collect()}
    assert got == filtered(seqs, regex, mode, (0, 1), 3, None)


@pytest.mark.parametrize("strategy", ["auto", "local", "levelwise", "two_pass", "prefix_tasks"])
def test_lists_outlive_children_that_the_regex_cuts(spark, strategy):
    """No child of <a> by a further element is legal; <a,b> must still inherit that c may follow."""
    found = mine(frame(spark, [[{"a", "b"}, {"c"}]] * 3), 1.0, None, "a b c", strategy=strategy).collect()
    assert [(r.pattern, r.support_count) for r in found] == [("a,b > c", 3)]


@pytest.mark.parametrize("strategy", ["auto", "local", "levelwise", "two_pass", "prefix_tasks"])
def test_sets_stay_open_for_the_item_that_matches(spark, strategy):
    found = mine(frame(spark, [[{"a", "f"}, {"o"}]] * 3), 1.0, None, "f o", strategy=strategy, itemset_mode="element").collect()
    assert {r.pattern for r in found} == {"f > o", "a,f > o"}
