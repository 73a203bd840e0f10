import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from gapseq.llm import class_lm, quality_classifier as qc
from gapseq.llm.registry import QUERIES


def tok(text):
    return [*(text or "").encode().lower().split(), b"\n"]


def learnt(spark, sf, held):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    counts = class_lm.written(class_lm.word_counts(docs.where(~class_lm.is_held_out(F.col("doc_id"))).select("text")), "counts")
    return docs, class_lm.fit(docs, counts, held)


@pytest.mark.parametrize("held", [1 << 18, 900])
def test_class_lm_scores(spark, sf, held):
    """All columns by plain code, from the words' classes alone; held words and words aside."""
    table, (model, rows_, aside) = learnt(spark, sf, held)
    docs = {r.doc_id: r.text for r in table.collect()}
    train = {k: v for k, v in docs.items() if zlib.crc32(str(k).encode()) % 5 != 1}
    count = Counter(w for v in train.values() for w in tok(v))
    n, v = sum(count.values()), len(count)
    assert (model.n_tokens, model.n_words) == (n, v) and (len(model.held) < v) == (held < v)
    cls = plain_classes(train.values(), count, model)
    of = lambda w: cls.get(w, model.form_class[class_lm.form_of(w)])
    step = Counter(x for t in train.values() for c in [[0, *map(of, tok(t))]] for x in zip(c, c[1:]))
    size, words = Counter(), Counter(map(of, count))
    for (_, c), k in step.items():
        size[c] += k
    left = Counter()
    for (c, _), k in step.items():
        left[c] += k
    share = lambda c: (size[c] + 0.5) / (n + 0.5 * class_lm.CLASSES)

    def chance(before, w):
        c = of(w)
        return math.log10((step[before, c] + class_lm.BACKOFF * share(c)) / (left[before] + class_lm.BACKOFF) * (count[w] + 0.5) / (size[c] + 0.5 * (words[c] + 1)))

    got = class_lm.scored(model, rows_, aside).collect()
    assert len(got) == len(docs)
    for r in got:
        own = tok(docs[r.doc_id])
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 1)
        assert (r.n_tokens, r.n_known) == (len(own), sum(count[w] > 0 for w in own))
        assert r.base_score == pytest.approx(sum(math.log10((count[w] + 0.5) / (n + 0.5 * (v + 1))) for w in own), rel=1e-9)
        line = [0, *map(of, own)]
        assert r.score == pytest.approx(sum(chance(b, w) for b, w in zip(line, own, strict=False)), rel=1e-9)
    held_out = [r for r in got if r.held_out]
    assert sum(r.score for r in held_out) > sum(r.base_score for r in held_out)


def plain_classes(texts, count, model):
    """Every word's class after its exchange, one word at a time from the classes of units."""
    ranked = sorted((w for w in count if w != b"\n"), key=lambda w: (-count[w], w))
    unit = {b"\n": 0} | {w: k + 1 for k, w in enumerate(ranked[: class_lm.UNITS])}
    unit |= {w: 1 + class_lm.UNITS + class_lm.form_of(w) for w in ranked[class_lm.UNITS :]}
    lines = [[0, *(unit[w] for w in tok(t))] for t in texts]
    pairs = np.zeros((class_lm.N_UNITS, class_lm.N_UNITS), np.int64)
    for x in lines:
        np.add.at(pairs, (x[:-1], x[1:]), 1)
    of_unit = class_lm.exchange_clusters(pairs)
    assert of_unit[1 + class_lm.UNITS :].tolist() == model.form_class.tolist()
    k = class_lm.CLASSES
    n = np.zeros((k, k))
    before, after = {w: Counter() for w in unit}, {w: Counter() for w in unit}
    for t in texts:
        own = [b"\n", *tok(t)]
        c = [int(of_unit[unit[w]]) for w in own]
        np.add.at(n, (c[:-1], c[1:]), 1)
        for a, b, x, y in zip(own, own[1:], c, c[1:], strict=False):
            before[b][x] += 1
            after[a][y] += 1
    f = lambda x: x * math.log(x) if x > 0 else 0.0
    rows, cols = n.sum(1), n.sum(0)
    out = {b"\n": 0}
    for w in ranked:
        own = int(of_unit[unit[w]])

        def gain(g):
            less = g == own
            each = sum(f(n[c, g] - less * m + m) - f(n[c, g] - less * m) for c, m in before[w].items()) + sum(f(n[g, c] - less * m + m) - f(n[g, c] - less * m) for c, m in after[w].items())
            return each - sum(f(x - less * count[w] + count[w]) - f(x - less * count[w]) for x in (rows[g], cols[g]))

        values = [gain(g) for g in range(1, k)]
        out[w] = 1 + int(np.argmax(values))
        known = model.held_class[model.held.index(w)] if w in model.held[:50] else out[w]
        # Two classes may be as good but for the last digits.
        assert out[w] == known or values[known - 1] == pytest.approx(max(values), abs=1e-2)
        out[w] = int(known)
    for w, c in zip(model.held, model.held_class.tolist(), strict=True):
        if w in out and out[w] != c:
            assert gain_close(w, c, out[w], n, rows, cols, before, after, count, int(of_unit[unit[w]]), f)
            out[w] = c
    return out


def gain_close(w, a, b, n, rows, cols, before, after, count, own, f):
    def gain(g):
        less = g == own
        each = sum(f(n[c, g] - less * m + m) - f(n[c, g] - less * m) for c, m in before[w].items()) + sum(f(n[g, c] - less * m + m) - f(n[g, c] - less * m) for c, m in after[w].items())
        return each - sum(f(x - less * count[w] + count[w]) - f(x - less * count[w]) for x in (rows[g], cols[g]))

    return gain(a) == pytest.approx(gain(b), abs=1e-2)


def test_classes_share_out_one(spark):
    """Over all known words and one unknown one the chances after any class sum to one."""
    docs = spark.createDataFrame([(0, "a b a c"), (2, "b a d"), (3, None)], "doc_id bigint, text string")
    counts = class_lm.written(class_lm.word_counts(docs.select("text")), "c")
    m, _, _ = class_lm.fit(docs.withColumn("doc_id", F.lit(4)), counts)
    assert (10**m.transition).sum(1) == pytest.approx(np.ones(class_lm.CLASSES))
    mass = np.bincount(m.held_class, 10**m.held_log, class_lm.CLASSES) + 0.5
    assert mass == pytest.approx(10**m.divisor)


def likelihood(pairs, cls, n):
    member = np.zeros((len(pairs), n))
    member[np.arange(len(pairs)), cls] = 1
    own = member.T @ pairs @ member
    return class_lm._xlogx(own).sum() - class_lm._xlogx(own.sum(1)).sum() - class_lm._xlogx(own.sum(0)).sum()


def test_exchange_ends_where_no_single_move_helps():
    rng = np.random.default_rng(0)
    side = rng.integers(0, 4, 30)
    pairs = np.zeros((31, 31), np.int64)
    for _ in range(4000):
        a, b = rng.integers(1, 31, 2)
        if rng.random() < 0.2 or (side[a - 1] + 1) % 4 == side[b - 1]:
            pairs[a, b] += 1
    pairs[0], pairs[:, 0] = rng.integers(0, 9, 31), rng.integers(0, 9, 31)
    steps = [likelihood(pairs, class_lm.exchange_clusters(pairs, 6, k), 6) for k in range(6)]
    assert all(b >= a - 1e-6 for a, b in zip(steps, steps[1:])) and steps[-1] > steps[0]
    cls = class_lm.exchange_clusters(pairs, 6, 50)
    assert cls[0] == 0 and 0 not in cls[1:]
    best = likelihood(pairs, cls, 6)
    for w in range(1, 31):
        for c in range(1, 6):
            other = cls.copy()
            other[w] = c
            assert likelihood(pairs, other, 6) <= best + 1e-6


def test_class_lm_without_training_text(spark):
    docs = spark.createDataFrame([(1, None), (1, "some words")], "doc_id bigint, text string").withColumn("doc_id", F.lit(next(k for k in range(99) if zlib.crc32(str(k).encode()) % 5 == 1)))
    counts = class_lm.written(class_lm.word_counts(docs.select("text").limit(0)), "c")
    rows = class_lm.scored(*class_lm.fit(docs, counts)).collect()
    assert sorted(r.n_tokens for r in rows) == [1, 3] and all(r.n_known == 0 and math.isfinite(r.score) for r in rows)
    empty = docs.limit(0)
    assert class_lm.scored(*class_lm.fit(empty, counts)).count() == 0


def test_class_lm_nulls_repeats_and_long_texts(spark):
    docs = spark.createDataFrame([(None, None, 1), (5, "a b", 2), (5, "a b", 3), (6, "word " * 50_000, 4), (7, "", 5)], "doc_id bigint, text string, row int")
    counts = class_lm.written(class_lm.word_counts(docs.select("text")), "c")
    rows = class_lm.scored(*class_lm.fit(docs, counts, 1)).collect()
    assert sorted((r.doc_id or 0, r.n_tokens) for r in rows) == [(0, 1), (5, 3), (5, 3), (6, 50_001), (7, 1)]
    assert len({r.score for r in rows if r.doc_id == 5}) == 1


TEXTS = ["abracadabra, said the cat.", "The cat sat on a mat;\nabracadabra!", None, "", "Кот сел на мат, 猫が座った 12", "abc abc abd"]


def plain_grams(text):
    s = ["\n"] * (qc.ORDER - 1) + ["\n" if c in "\n\r" else " " if c.isspace() else "0" if c.isdigit() else c for c in text or ""]
    return [tuple(s[k : k + qc.ORDER]) for k in range(len(s) - qc.ORDER + 1)]


def packed(gram):
    g = 0
    for c in gram:
        g = g << qc.BITS | (ord(c) if ord(c) < 1 << qc.BITS else qc.SPARE + ord(c) % qc.SPARE_SIZE)
    return g - (1 << 64) if g >> 63 else g


def brute_kneser_ney(grams):
    """The interpolated chance of a gram by the definition, one at a time."""
    counts = {qc.ORDER: Counter(grams)}
    for k in range(qc.ORDER - 1, 0, -1):
        counts[k] = Counter(g[1:] for g in counts[k + 1])
    taken = {}
    for k, own in counts.items():
        n1, n2, n3, n4 = (sum(n == j for n in own.values()) for j in (1, 2, 3, 4))
        taken[k] = (0.5, 0.75, 0.9)
        if n1 and n2 and n3:
            y = n1 / (n1 + 2 * n2)
            taken[k] = tuple(min(max(j - (j + 1) * y * b / a, 0.05), j) for j, a, b in ((1, n1, n2), (2, n2, n3), (3, n3, n4)))

    def chance(g):
        if not g:
            return 1 / (len(counts[1]) + 1)
        own = {x: n for x, n in counts[len(g)].items() if x[:-1] == g[:-1]}
        if not own:
            return chance(g[1:])
        d = lambda n: taken[len(g)][min(n, 3) - 1] if n else 0.0
        total = sum(own.values())
        return (own.get(g, 0) - d(own.get(g, 0))) / total + sum(map(d, own.values())) / total * chance(g[1:])

    return chance


def by_parts(texts):
    """part -> grams that its model is made of; texts by part."""
    return {k: [g for part, t in texts if part != k for g in plain_grams(t)] for k in range(qc.PARTS)}


def test_kneser_ney_by_definition(spark):
    texts = [(k % 2, t) for k, t in enumerate(TEXTS)]
    counts = class_lm.written(qc.gram_counts(spark.createDataFrame(texts, "part int, text string")), "g")
    own = by_parts(texts)
    assert {(r.part, r.g): r.n for r in counts.collect()} == {(k, packed(g)): n for k, v in own.items() for g, n in Counter(v).items()}
    rng = random.Random(1)
    letters = sorted({c for _, t in texts for c in (t or "").replace("1", "0").replace("2", "0")} | {"\n", "ж"})
    asked = {(k, g) for k in own for g in [*own[k], *own[1 - k], *(tuple(rng.choice(letters) for _ in range(4)) for _ in range(60)), *(("a", "b", "c", x) for x in letters)]}
    frame = spark.createDataFrame([(k, packed(g)) for k, g in asked], "part int, g bigint")
    got = {(r.part, r.g): r.p for r in qc.chances(frame, qc.model_tables(counts)).collect()}
    chance = {k: brute_kneser_ney(v) for k, v in own.items()}
    for k, g in asked:
        assert got[k, packed(g)] == pytest.approx(chance[k](g), rel=1e-9)
    for k in own:
        seen = {g[-1] for g in own[k]}
        # All symbols seen and one for those never seen.
        assert sum(chance[k](("a", "b", "c", x)) for x in [*seen, "\u2603"]) == pytest.approx(1)


@pytest.mark.parametrize("held", [0, 5, 1 << 18])
def test_costs_whatever_workers_hold(spark, held):
    docs = spark.createDataFrame([*enumerate(TEXTS), (7, "new words, нет ☃ 𝔘"), (7, "new words, нет ☃ 𝔘"), (None, "xy")], "doc_id bigint, text string")
    part = {r.doc_id: r.p for r in docs.select("doc_id", qc.part_of(F.col("doc_id")).alias("p")).collect()}
    texts = [(part[k], t) for k, t in enumerate(TEXTS)]
    model = qc.model_of(qc.gram_counts(spark.createDataFrame(texts, "part int, text string")), held)
    chance = {k: brute_kneser_ney(v) for k, v in by_parts(texts).items()}
    rows = qc.costs(docs, model, F.col("doc_id"), F.col("text")).collect()
    assert len(rows) == 9
    for r in rows:
        assert r.cost == pytest.approx(sum(-math.log(chance[part[r.doc_id]](g)) for g in plain_grams(r.text)), rel=1e-5) and r.symbols == len(r.text or "")


def test_limits_by_plain_code(spark):
    rng = random.Random(4)
    rows = [(k, rng.choice(["en", "de", None]), rng.choice([0.0, 40.0, 900.0]) * rng.uniform(1.2, 2.6), rng.choice([0.0, rng.random()]), rng.choice([0, 50, 700])) for k in range(300)]
    labels = [(k, rng.choice([0, 1, 1]), 0) for k in range(0, 300, 2)]
    scored = spark.createDataFrame(rows, "doc_id bigint, lang string, cost double, repeats double, symbols bigint")
    found = qc._language_figures(scored, spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int"), 0.9)
    got = {r.lang: r for r in found.collect()}
    good = dict((k, q) for k, q, _ in labels)
    known = [r for r in rows if r[0] in good and r[1] and r[4]]
    mean = lambda some: sum(r[2] for r in some if good[r[0]]) / sum(r[4] for r in some if good[r[0]])
    drawn = {r[0]: (r[2] + qc.PRIOR * mean([x for x in known if x[1] == r[1]])) / (r[4] + qc.PRIOR) for r in known}
    assert set(got) == {"en", "de", None}
    for lang, r in got.items():
        own = [x for x in known if lang in (None, x[1])]
        assert r["mean"] == pytest.approx(mean(own))
        for name, sign, value in (("threshold", 1, lambda x: drawn[x[0]]), ("lower", -1, lambda x: -drawn[x[0]]), ("most_repeats", 1, lambda x: x[3])):
            bars = sorted((math.floor(value(x) * qc.BARS), good[x[0]]) for x in own)
            n, poor = sum(g for _, g in bars), sum(1 - g for _, g in bars)
            best = None
            for bar in sorted({b for b, _ in bars}):
                held = sum(g for b, g in bars if b <= bar) / n
                loss = sum(1 - g for b, g in bars if b <= bar) / poor - held
                after = min((b for b, _ in bars if b > bar), default=math.inf)
                if held >= 0.9 and (best is None or loss < best[0] - 1e-12):
                    best = loss, (bar + 1 + after) / 2 / qc.BARS
            assert r[name] == pytest.approx(sign * best[1])


def test_quality_against_labels(spark):
    d = "/root/testdata/sf0.01"
    kept = {r.doc_id: r.keep for r in QUERIES["op8_quality"](spark, d).collect()}
    labels = spark.read.parquet(f"{d}/labels.parquet").collect()
    good = [kept[r.doc_id] for r in labels if r.quality == 1]
    poor = [kept[r.doc_id] for r in labels if r.quality == 0]
    assert sum(good) / len(good) > 0.99 and sum(poor) / len(poor) < 0.15


def test_quality_edge_cases(spark):
    docs = spark.createDataFrame([(1, None, None, 1), (2, "", "en", 1), (3, "fine text", "xx", 1), (3, "fine text", "xx", 1), (None, "fine text", None, 1)], "doc_id bigint, text string, lang string, score int")
    labels = spark.createDataFrame([(3, 1, 0), (3, 1, 0), (None, 1, None)], "doc_id bigint, quality int, toxic int")
    for some in (labels, labels.limit(0)):
        kept = qc.kept(docs, some)
        assert kept.columns == docs.columns and kept.count() == 5
    assert qc.kept(docs.limit(0), labels).count() == 0


def test_quality_of_very_long_texts(spark):
    """A text is scored in parts, as if it were in one."""
    text = "some words, and more. " * 120_000
    docs = spark.createDataFrame([(1, text), (2, "some words, and more. " * 40)], "doc_id bigint, text string")
    model = qc.model_of(qc.gram_counts(spark.createDataFrame([(k, "some other words. and less, ") for k in range(qc.PARTS)], "part int, text string")))
    rows = {r.doc_id: r for r in qc.costs(docs, model, F.col("doc_id")).collect()}
    assert rows[1].symbols == len(text) > 2 * qc.PART and rows[1].cost / rows[1].symbols == pytest.approx(rows[2].cost / rows[2].symbols, rel=0.02)
