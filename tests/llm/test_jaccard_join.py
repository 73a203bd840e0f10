import random

import pytest

from gapseq.llm import jaccard_join as jj


def brute_force(docs, threshold=0.8):
    sets = {i: set(jj.shingle_hashes(jj.text_words(t)).tolist()) or {("raw", t or "")} for i, t in docs.items()}
    root = {i: i for i in docs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    links = dict.fromkeys(docs, 0)
    ids = sorted(docs)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if both >= threshold * (len(sets[a]) + len(sets[b]) - both) - 1e-9:
                links[a] += 1
                links[b] += 1
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (find(i), links[i]) for i in docs}


def corpus(seed):
    rng = random.Random(seed)
    words = [f"w{k}" for k in range(300)]
    docs = {}
    for g in range(12):
        text = [rng.choice(words) for _ in range(rng.choice([1, 4, 5, 30, 200, 600]))]
        for _ in range(rng.choice([1, 1, 2, 3, 40])):
            own = list(text)
            for _ in range(rng.choice([0, 0, 1, 2, 8])):
                own[rng.randrange(len(own))] = rng.choice(words)
            docs[len(docs) * 3 + 1] = (" " if rng.random() < 0.5 else ", ").join(own)
    docs[1000], docs[1001], docs[1002], docs[1003] = None, "", "!!", "!!"
    return docs


@pytest.mark.parametrize("seed", range(4))
@pytest.mark.parametrize("block", [512, 7])
def test_equals_brute_force(spark, seed, block, monkeypatch):
    monkeypatch.setattr(jj, "BLOCK", block)
    docs = corpus(seed)
    got = {r.doc_id: (r.class_id, r.n_links) for r in jj.linked_classes(spark.createDataFrame(list(docs.items()), "doc_id bigint, text string")).collect()}
    assert got == brute_force(docs)


def test_few_and_many_pairs_agree(monkeypatch):
    rng = random.Random(1)
    text = [f"w{rng.randrange(99)}" for _ in range(120)]
    rows = []
    for k in range(20):
        own = list(text)
        own[rng.randrange(len(own))] = "x"
        s = jj.shingle_hashes(own)
        rows.append({"rep": k, "copies": 1, "centres": (0,), "shingles": s, "values": jj.minhashes(s), "own": 0})
    one = jj._compare(rows, len(rows), 0, 0.8)
    monkeypatch.setattr(jj, "FEW_PAIRS", 10**9)
    assert sorted(one) == sorted(jj._compare(rows, len(rows), 0, 0.8))


def test_posterior_limits():
    limits = jj.fewest_agreeing(0.8, 240, 20, 1e-6)
    assert list(limits) == sorted(limits) and limits[0] < 20 * 0.5 and 240 * 0.6 < limits[-1] < 240 * 0.8


def test_edge_cases(spark):
    schema = "doc_id bigint, text string, class_id int"
    docs = spark.createDataFrame([(1, "a b c d e f", 0), (1, "a b c d e f", 0), (2, "A b, c d e f!", 0), (None, "a b c d e f", 0), (3, None, 0)], schema)
    got = sorted(tuple(r) for r in jj.linked_classes(docs).collect())
    assert got == [(1, 1, 1), (2, 1, 1), (3, 3, 0)]
    kept = jj.one_per_class(docs)
    assert kept.columns == docs.columns and sorted((r.doc_id or 0) for r in kept.collect()) == [0, 1, 1, 3]
    assert jj.linked_classes(docs.limit(0)).count() == 0


def test_components_of_chains(spark):
    edges = [(k, k + 1) for k in range(0, 60)] + [(100, 105), (105, 103)]
    rng = random.Random(0)
    rng.shuffle(edges)
    got = {r.node: r.root for r in jj.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert all(got[k] == 0 for k in range(1, 61)) and got[105] == got[103] == 100
