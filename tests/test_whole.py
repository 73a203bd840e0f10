"""Mining queries without a bound on the length, against brute force that extends every frequent prefix."""

import math

from gapseq import surface, workloads
from gapseq.functions import udfs
from gapseq.sources import views


def prefixes(seqs, count, sets):
    """pattern -> number of sequences, without gap windows; the first place that fits is taken."""
    out, level = {}, {(): [(s, 0) for s in seqs]}
    while level:
        following = {}
        for pattern, places in level.items():
            for x in sets:
                left = [(s, next((k + 1 for k in range(at, len(s)) if x <= s[k]), 0)) for s, at in places]
                left = [p for p in left if p[1]]
                if len(left) >= count:
                    following[(*pattern, x)] = left
        out |= {" > ".join(",".join(sorted(x)) for x in p): len(left) for p, left in following.items()}
        level = following
    return out


def singles(seqs):
    return [frozenset([i]) for i in sorted({i for s in seqs for e in s for i in e})]


def test_roles_of_every_length(spark):
    d = "/root/testdata/sf0.01"
    seqs = [[set(e) for e in r.seq] for r in views.roles(spark, d).collect()]
    want = prefixes(seqs, math.ceil(len(seqs) * 3 / 10), singles(seqs))
    found = {r.pattern: r.support_count for r in workloads.QUERIES["mine_roles_all"](spark, d).collect()}
    assert found == want and max(p.count(" > ") + 1 for p in want) > 5


def test_output_sizes_of_every_length(spark):
    d = "/root/testdata/sf0.01"
    seqs = [[set(e) for e in r.seq] for r in views.user_weeks(spark, d).collect()]
    sizes = {r.setting: r.patterns for r in workloads.QUERIES["curve_minsup_output_all"](spark, d).collect()}
    for s in (1, 2):
        assert sizes[f"minsup 0.{s} maxgap None"] == len(prefixes(seqs, math.ceil(len(seqs) * s / 10), singles(seqs)))


def test_table_function_of_every_length(spark):
    udfs.register(spark)
    spark.createDataFrame([([["a"], ["b"], ["c"], ["d"], ["e"]],)] * 2, "seq array<array<string>>").createOrReplaceTempView("gapseq_whole")
    found = {r.pattern for r in spark.sql("SELECT * FROM mine_table(TABLE(gapseq_whole) WITH SINGLE PARTITION, 2, 0)").collect()}
    assert len(found) == 15 and "a > b > c > d > e" in found


def test_queries_keep_to_their_sql_names():
    assert not set(workloads.WHOLE) & (set(workloads.ORACLES) | set(surface.ORACLES))
