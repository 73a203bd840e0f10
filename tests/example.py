"""The worked example: four sequences; and containment by brute force, which shares nothing with the library."""

import itertools

EXAMPLE = {1: "ac a a b d", 2: "a c c b d", 3: "a c b d", 4: "ab b bc cd"}


def sequences():
    return {k: [set(e) for e in v.split()] for k, v in EXAMPLE.items()}


def occurs(seq, pattern, lo=0, hi=None):
    def ends(k, at):
        if k == len(pattern):
            return True
        top = len(seq) if hi is None or at < 0 else min(len(seq), at + hi + 2)
        return any(pattern[k] <= seq[p] and ends(k + 1, p) for p in range(0 if at < 0 else at + lo + 1, top))

    return ends(0, -1)


def brute_force(seqs, count, lo=0, hi=None, max_len=5):
    """pattern text -> number of sequences."""
    items = sorted({i for s in seqs for e in s for i in e})
    sets = [frozenset(c) for n in range(1, len(items) + 1) for c in itertools.combinations(items, n)]
    sets = [x for x in sets if any(x <= e for s in seqs for e in s)]
    out = {}
    level = [()]
    for _ in range(max_len):
        nxt = []
        for p in level:
            for x in sets:
                q = (*p, x)
                n = sum(occurs(s, q, lo, hi) for s in seqs)
                if n >= count:
                    out[" > ".join(",".join(sorted(e)) for e in q)] = n
                if n:
                    nxt.append(q)
        level = nxt
    return out
