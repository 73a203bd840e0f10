"""Expressions with gap windows of their own, against a plain search for every reading."""

import random

import numpy as np
import pyarrow as pa
import pytest

from gapseq.automaton import compile_regex
from gapseq.gaps import plan_of
from gapseq.kernel import Prune, block_of, search, trie_of
from gapseq.miner.planner import mine
from gapseq.query import structure

KIND = pa.list_(pa.list_(pa.string()))
#: expression and its readings: items and the windows between them (None: the caller's), positions before and after
READINGS = {
    "a <1,2> b": [("ab", [(1, 2)], 0, 0)],
    "a{1,3} <0,2> b{1,2}": [("a" * i + "b" * j, [None] * (i - 1) + [(0, 2)] + [None] * (j - 1), 0, 0) for i in (1, 2, 3) for j in (1, 2)],
    "a{1,2} <0,2> a{1,2}": [("a" * (i + j), [None] * (i - 1) + [(0, 2)] + [None] * (j - 1), 0, 0) for i in (1, 2) for j in (1, 2)],
    "<2,*> [a b] <1> c? <0,1> b <1,*>": [(x + "b", [(1, 2)], 2, 1) for x in "ab"] + [(x + "cb", [(1, 1), (0, 1)], 2, 1) for x in "ab"],
    "(a <3,*> b | b a) c": [("abc", [(3, None), None], 0, 0), ("bac", [None, None], 0, 0)],
}


def holds(seq, items, windows, lead, tail, default):
    ends = [p for p in range(len(seq)) if items[0] in seq[p] and p >= lead]
    for x, w in zip(items[1:], windows, strict=True):
        lo, hi = w or default
        ends = sorted({p for p in range(len(seq)) if x in seq[p] and any(lo <= p - e - 1 and (hi is None or p - e - 1 <= hi) for e in ends)})
    return any(p + tail < len(seq) for p in ends)


def plain(seqs, readings, default, count):
    out = {}
    for items in {r[0] for r in readings}:
        n = sum(any(holds(s, *r, default) for r in readings if r[0] == items) for s in seqs)
        if n >= count:
            out[" > ".join(items)] = n
    return out


def database(seed, n=30):
    rng = random.Random(seed)
    return [[set(rng.sample("abc", rng.choice([1, 1, 2]))) for _ in range(rng.randrange(0, 9))] for _ in range(n)]


@pytest.mark.parametrize("regex", READINGS)
@pytest.mark.parametrize("default", [(0, 0), (0, 1), (0, None)])
def test_windows_against_every_reading(regex, default):
    for seed in range(4):
        seqs = database(seed)
        block = block_of(pa.array([[sorted(e) for e in s] for s in seqs], KIND), np.ones(len(seqs), np.int64), list("abc"))
        automaton = compile_regex(regex, "abc")
        assert automaton.windowed
        for count in (1, 3):
            want = plain(seqs, READINGS[regex], default, count)
            for prune in (Prune(), Prune(regex="none"), Prune(regex="live"), Prune(lists=False), Prune(count="single")):
                found = [f for f in search(block, count, plan_of(default), automaton, list("abc"), allow_istep=False, prune=prune, max_len=6)]
                assert {" > ".join("abc"[c] for (c,) in f.pattern): f.count for f in found if f.states & automaton.accept} == want
            given = [tuple(("abc".index(x),) for x in p.split(" > ")) for p in want]
            counts = {f.pattern: f.count for f in search(block, 0, plan_of(default), automaton, list("abc"), trie=trie_of(given))}
            assert {p: counts[p] for p in given} == dict(zip(given, want.values(), strict=True))


@pytest.mark.parametrize("strategy", ["local", "two_pass", "prefix_tasks"])
def test_strategies_count_readings(spark, strategy):
    seqs = database(9, 60)
    rows = [(str(k), [sorted(e) for e in s], len(s), 1) for k, s in enumerate(seqs)]
    df = spark.createDataFrame(rows, "cid string, seq array<array<string>>, n_pos int, weight bigint").repartition(3)
    regex = "a{1,3} <0,2> b{1,2}"
    got = {r.pattern: r.support_count for r in mine(df, 4, (0, 0), regex, strategy=strategy, allow_istep=False).collect()}
    assert got == plain(seqs, READINGS[regex], (0, 0), 4) and len(got) > 1
    with pytest.raises(ValueError):
        mine(df, 4, (0, 0), regex, strategy="levelwise").collect()


def test_items_of_a_set_follow_each_other_without_a_window():
    seqs = [[{"a", "b"}, {"c"}], [{"a"}, {"b"}, {"c"}]]
    block = block_of(pa.array([[sorted(e) for e in s] for s in seqs], KIND), np.ones(2, np.int64), list("abc"))
    automaton = compile_regex("a b <0,0> c", "abc")
    found = {f.pattern: f.count for f in search(block, 1, plan_of((0, 0)), automaton, list("abc")) if f.states & automaton.accept}
    assert found == {((0, 1), (2,)): 1, ((0,), (1,), (2,)): 1}


def test_a_gap_needs_an_item_to_repeat():
    with pytest.raises(ValueError):
        compile_regex("(<1,2>)* a", "ab")
    assert not compile_regex("a b", "ab").windowed


def test_query_as_expression():
    text = lambda q: structure.mining_regex(structure.of(q))
    assert text("<h 2 3><? 0 *><P 5 5>") == "h{2,3} <0,*> P{5,5}"
    assert text("<? 3 *><h 2 *><? 1 2><P 2 3><? 5 *>") == "<3,*> h{2,} <1,2> P{2,3} <5,*>"
    with pytest.raises(ValueError):
        text("<h+ 1 2>")
