import random

import numpy as np
import pyarrow as pa
import pytest
from example import brute_force, sequences

from gapseq.automaton import compile_regex
from gapseq.gaps import GapPlan, GapWindow, plan_of
from gapseq.kernel import Prune, advance, after_first, block_of, search, trie_of

KIND = pa.list_(pa.list_(pa.string()))


def block(seqs, items):
    return block_of(pa.array([[sorted(e) for e in s] for s in seqs], KIND), np.ones(len(seqs), np.int64), items)


def found(seqs, count, gaps=None, regex=None, **options):
    items = sorted({i for s in seqs for e in s for i in e})
    automaton = compile_regex(regex, items) if regex else None
    return {" > ".join(",".join(items[c] for c in e) for e in f.pattern): (f.count, automaton is None or bool(f.states & automaton.accept)) for f in search(block(seqs, items), count, plan_of(gaps), automaton, items, **options)}


@pytest.mark.parametrize("window,sizes", [((0, None), (126, 17, 13, 9)), ((0, 0), (90, 10, 5, 5)), ((0, 1), (120, 16, 10, 5)), ((1, 1), (29, 7, 5, 4)), ((1, None), (34, 9, 7, 6)), ((0, 2), (None, 17, 13, 7)), ((2, None), (None, 7, 5, 5))])
def test_numbers_of_patterns(window, sizes):
    for count, n in enumerate(sizes, 1):
        if n is not None:
            assert len(found(list(sequences().values()), count, window)) == n


def test_frequent_patterns_without_gaps():
    want = "a:4 a-b:4 a-b-d:4 a-c:3 a-c-b:2 a-c-b-d:2 a-c-c:2 a-c-d:3 a-d:4 b:4 b-d:4 c:4 c-b:3 c-b-d:3 c-c:2 c-d:4 d:4"
    got = found(list(sequences().values()), 2)
    assert {k.replace(" > ", "-"): n for k, (n, _) in got.items()} == {x.split(":")[0]: int(x.split(":")[1]) for x in want.split()}


def test_contiguous_keeps_what_only_its_part_lacks():
    got = found(list(sequences().values()), 2, (0, 0))
    assert got["c > b > d"][0] == 2 and "c > d" not in got


def test_regex_tree():
    got = found(list(sequences().values()), 2, None, "a+ [b c]2 d")
    assert {k for k in got} == {"a", "a > b", "a > c", "a > c > b", "a > c > c", "a > c > b > d"}
    assert [k for k, (_, valid) in got.items() if valid] == ["a > c > b > d"]
    assert not [1 for _, valid in found(list(sequences().values()), 2, (0, 0), "a+ [b c]2 d").values() if valid]
    quarter = {k: n for k, (n, valid) in found(list(sequences().values()), 1, None, "a+ [b c]2 d", allow_istep=False).items() if valid}
    assert quarter == {"a > b > b > d": 1, "a > b > c > d": 1, "a > c > b > d": 2, "a > c > c > d": 1}


def test_end_positions():
    items = list("abcd")
    b = block(list(sequences().values()), items)
    ends = lambda w: [[p + 1 for p in range(5) if int(x[0]) >> p & 1] for x in advance(b.bits[0], w) & b.bits[1]]
    assert ends(GapWindow()) == [[4], [4], [3], [2, 3]]
    assert ends(GapWindow(1, 1)) == [[4], [], [3], [3]]


@pytest.mark.parametrize("seed", range(6))
@pytest.mark.parametrize("window", [(0, None), (0, 0), (0, 2), (1, 2), (1, None)])
def test_random_databases_against_brute_force(seed, window):
    rng = random.Random(seed)
    seqs = [[set(rng.sample("abc", rng.choice([1, 1, 2]))) for _ in range(rng.randrange(0, 6))] for _ in range(8)]
    want = brute_force(seqs, 2, *window, max_len=4)
    for prune in (Prune(), Prune(lists=False), Prune(count="single"), Prune(pairs=True)):
        assert {k: n for k, (n, _) in found(seqs, 2, window, max_len=4, prune=prune).items()} == want


@pytest.mark.parametrize("seed", range(4))
@pytest.mark.parametrize("level", ["none", "items", "legal", "live", "live_bounded"])
def test_regex_levels_agree_with_filtering_after(seed, level):
    rng = random.Random(seed)
    seqs = [[{rng.choice("abcd")} for _ in range(rng.randrange(1, 8))] for _ in range(10)]
    items = sorted({i for s in seqs for e in s for i in e})
    regex = "a [b c]* d?"
    valid = compile_regex(regex, items).is_valid
    want = {k: n for k, n in brute_force(seqs, 2, 0, 1, 4).items() if valid([e.split(",") for e in k.split(" > ")])}
    b, automaton = block(seqs, items), compile_regex(regex, items)
    got = {" > ".join(items[c] for (c,) in f.pattern): f.count for f in search(b, 2, plan_of((0, 1)), automaton, items, prune=Prune(regex=level), max_len=4) if automaton.is_valid([[items[c] for c in e] for e in f.pattern])}
    assert got == want


@pytest.mark.parametrize("length", [1, 62, 63, 64, 65, 126, 127, 128, 200])
def test_long_sequences(length):
    rng = random.Random(length)
    seqs = [[{rng.choice("abc")} for _ in range(length)]]
    for lo, hi in ((0, 0), (0, 3), (2, None), (60, 70), (0, None)):
        want = brute_force(seqs, 1, lo, hi, 2)
        assert {k: n for k, (n, _) in found(seqs, 1, (lo, hi), max_len=2).items()} == want


def test_transform_of_finite_gap_as_long_as_the_sequence_is_the_open_one():
    rng = np.random.default_rng(1)
    b = rng.integers(0, 1 << 62, (50, 2)).astype(np.uint64)
    assert (advance(b, GapWindow(0, 127)) == advance(b, GapWindow())).all()
    assert not after_first(np.zeros((1, 2), np.uint64)).any()


def test_trie_counts_exactly_the_given_patterns():
    items = list("abcd")
    b = block(list(sequences().values()), items)
    given = [((0,), (2,), (2,)), ((0, 1),), ((3,), (0,))]
    counts = {f.pattern: f.count for f in search(b, 0, plan_of(None), None, items, trie=trie_of(given))}
    assert [counts[p] for p in given] == [2, 1, 0]


def test_windows():
    with pytest.raises(ValueError):
        GapWindow(2, 1)
    plan = GapPlan((GapWindow(0, 0), GapWindow(1, 2)))
    assert (plan.at(1), plan.at(2), plan.at(9)) == (GapWindow(0, 0), GapWindow(1, 2), GapWindow(1, 2))


def test_monotone_in_the_window():
    seqs = list(sequences().values())
    sets = [set(found(seqs, 2, (0, g))) for g in (0, 1, 2, 3, None)]
    assert all(a <= b for a, b in zip(sets, sets[1:], strict=False))
    sets = [set(found(seqs, 2, (g, None))) for g in (0, 1, 2)]
    assert all(a >= b for a, b in zip(sets, sets[1:], strict=False))


def test_empty_block():
    assert not found([[]], 1) and not found([], 1)
