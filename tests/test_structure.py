import random

import pytest

from gapseq.query import structure


def positions(spark, strings):
    rows = [(k, p, r[0], r[1]) for k, s in strings.items() for p, r in enumerate(s, 1)]
    return spark.createDataFrame(rows, "seq_id string, pos int, residue string, label string")


def test_parsing():
    q = structure.of("<h 2 3><? 0 *><G 5 5><e 3 4>")
    assert [(s.symbol, s.lo, s.hi) for s in q.segments] == [("h", 2, 3), ("G", 5, 5), ("e", 3, 4)]
    assert [(g.min, g.max) for g in q.gaps] == [(0, None), (0, 0)]
    for bad in ("<h 3 2>", "<? 0 1>", "h 1 2", "<h 0 1>"):
        with pytest.raises(ValueError):
            structure.of(bad)


@pytest.mark.parametrize("text", ["<h 1 2><? 1 2><P 2 2>", "<h 2 *><e 1 1>", "<? 2 *><P 1 1><? 0 *><h 1 1><? 1 *>", "<l 3 3>"])
def test_engines_agree_on_random_strings(spark, text):
    rng = random.Random(5)
    pos = positions(spark, {str(k): [(rng.choice("PCV"), rng.choice("hel")) for _ in range(rng.choice([1, 3, 8, 63, 64, 70]))] for k in range(40)})
    seqs = structure.labelled_db(pos)
    got = [sorted(r.cid for r in f.collect()) for f in (structure.by_automaton(seqs, text), structure.by_regex(pos, text), structure.by_segments(pos, text), structure.by_mining(seqs, text))]
    assert got[0] == got[1] == got[2] == got[3]
