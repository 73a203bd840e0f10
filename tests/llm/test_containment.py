import random
import re

import pytest

from gapseq.llm import containment, decontamination, license_scan

SCHEMA = "doc_id bigint, text string"


def shingled(text, n=5):
    w = [x for x in re.split(r"[\W_]+", (text or "").lower()) if x]
    return {tuple(w[k : k + n]) for k in range(max(1, len(w) - n + 1))} if w else set()


def brute_force(docs, items, least_words=5):
    out = set()
    for i, t in docs:
        for k, x in items:
            own = shingled(x)
            n = len(next(iter(own), ()))
            held = shingled(t) | (shingled(t, n) if least_words <= n < 5 else set())
            if own and len(own & held) / len(own) >= 0.8:
                out.add((i, k))
    return out


def corpus(seed, n=60):
    rng = random.Random(seed)
    vocabulary = [f"w{k}" for k in range(400)]
    say = lambda k: [rng.choice(vocabulary) for _ in range(k)]
    items = [(k, " ".join(say(rng.choice([3, 5, 6, 9, 20, 40, 70, 150])))) for k in range(25)]
    docs = []
    for i in range(n):
        w = say(rng.choice([0, 1, 4, 30, 300, 3000]))
        for _ in range(rng.randrange(3)):
            piece = rng.choice(items)[1].split()
            if rng.random() < 0.5:
                piece = piece[: max(1, int(len(piece) * 0.9))]
            at = rng.randrange(len(w) + 1)
            w = w[:at] + piece + w[at:]
        docs.append((i, " ".join(w).upper() if i % 7 == 0 else ", ".join(w)))
    return docs, items


@pytest.mark.parametrize("sketch", [containment.lowest_values, containment.band_values])
@pytest.mark.parametrize("bound", [200_000, 10])
@pytest.mark.parametrize("least_words", [5, 3])
def test_equals_brute_force(spark, sketch, bound, least_words, monkeypatch):
    monkeypatch.setattr(containment, "BROADCAST_ROWS", bound)
    docs, items = corpus(3)
    found = containment.contained(spark.createDataFrame(docs, SCHEMA), spark.createDataFrame(items, "item_id bigint, text string"), sketch, least_words=least_words)
    got = {(r._id, h.item) for r in found.select("_id", "hits").collect() for h in r.hits}
    assert got == brute_force(docs, items, least_words) and len(got) > 15


def test_guarantees():
    for least, most in ((1, 7), (8, 63), (20, 40), (64, 511)):
        c = containment.SizeClass(least, most, 0.8)
        assert c.window - c.stride >= most
        s = -(-least * 8 // 10)
        assert (1 - c.lowest / c.window) ** s <= containment.MISS * 1.01
        kept = c.bands / c.window * (1 - 2.718281828 ** (-c.window / c.bands))
        assert (1 - kept) ** s <= containment.MISS * 1.01


def test_decontamination_edge_cases(spark):
    docs = spark.createDataFrame([(1, None, "x"), (2, "", "x"), (3, "one two three", "x"), (None, "alpha beta gamma delta epsilon zeta", "x"), (4, "alpha beta gamma delta epsilon zeta", "x"), (4, "clean text here", "x"), (5, "clean words only in this one", "x")], "doc_id bigint, text string, items string")
    bench = spark.createDataFrame([(1, "alpha beta gamma delta epsilon zeta"), (2, "one two three"), (3, None), (4, ""), (1, "alpha beta gamma delta epsilon zeta")], "item_id bigint, text string")
    kept = decontamination.decontaminated(docs, bench)
    assert kept.columns == docs.columns
    assert sorted((r.doc_id, r.text) for r in kept.collect() if r.text is not None) == [(2, ""), (4, "clean text here"), (5, "clean words only in this one")]
    assert sorted((r.doc_id or 0, r.item_id) for r in decontamination.leaks(docs, bench).collect()) == [(0, 1), (3, 2), (4, 1)]
    assert decontamination.leaks(docs.limit(0), bench).count() == 0
    assert decontamination.decontaminated(docs, bench.limit(0)).count() == docs.count()


def test_licenses(spark):
    text = "word " * 500 + license_scan.TEMPLATES["mit-grant"] + " more " * 30 + "Released under the MIT License."
    docs = spark.createDataFrame([(1, text), (2, "nothing under the sun"), (3, "This work is licensed under the GNU General Public License, version 3.")], SCHEMA)
    got = {(r.doc_id, r.license) for r in license_scan.licenses(docs, license_scan.template_table(spark)).collect()}
    assert got == {(1, "mit-grant"), (1, "mit"), (3, "gpl-3.0")}


def test_full_length_licenses_and_short_notices(spark):
    say = lambda n: " ".join(f"w{k * 7919 % 1000}" for k in range(n))
    full = license_scan.FULL_TEXTS
    docs = [(k, f"{say(700)} {t} {say(90)}") for k, t in enumerate(full.values())]
    cut = {name: t.split() for name, t in full.items()}
    docs += [(10 + k, " ".join([*w[: len(w) // 2], "changed", *w[len(w) // 2 + 1 :]])) for k, w in enumerate(cut.values())]
    docs += [(20 + k, " ".join(w[: len(w) // 2])) for k, w in enumerate(cut.values())]
    docs += [(30, say(40) + ". All rights reserved. " + say(30)), (31, "all rights"), (32, "All rights, reserved!"), (33, "rights all reserved")]
    got = {(r.doc_id, r.license) for r in license_scan.licenses(spark.createDataFrame(docs, SCHEMA), license_scan.template_table(spark)).collect()}
    names = list(full)
    assert {x for x in got if x[1] in full} == {(base + k, name) for base in (0, 10) for k, name in enumerate(names)}
    assert {i for i, name in got if name == "reserved"} == {30, 32}
    sizes = containment.size_classes(containment.item_shingles(license_scan.template_table(spark), "license", "text").where("length >= 5"), 0.8)
    assert sizes[0].exact and not any(c.exact for c in sizes[1:]) and sizes[-1].bands < sizes[-1].window / 2


def test_native_only(spark, sf):
    for run in (decontamination.op2_decontamination, license_scan.op3_licenses):
        plan = run(spark, sf)._jdf.queryExecution().toString()
        assert "Python" not in plan and "Arrow" not in plan
