"""Choices that keep runs large: sizes, numbering, traces by levels, tables that go again."""

import pytest
from example import EXAMPLE
from pyspark.sql import functions as F

from gapseq import model, surface, workloads
from gapseq.baselines import methods
from gapseq.miner import planner, trace
from gapseq.miner.planner import choose, job_of, mine
from gapseq.operators import relational
from gapseq.plans import shared


def frame(spark, seqs):
    rows = [(str(k), [sorted(e) for e in s], len(s), 1) for k, s in enumerate(seqs)]
    return spark.createDataFrame(rows, "cid string, seq array<array<string>>, n_pos int, weight bigint")


def test_size_counts_strings_as_well_as_bitmaps(spark):
    few = frame(spark, [[{"x" * 5000}] * 10] * 40)
    job, stats = job_of(few, 10)
    assert stats["bytes"] > 40 * 10 * 5000 and choose(job, stats) == "local"
    assert choose(job, stats | {"bytes": planner.ONE_TASK_BYTES + 1}) == "prefix_tasks"
    job, stats = job_of(frame(spark, [[{"a"}]] * 300), 200)
    assert choose(job, stats | {"bytes": planner.ONE_TASK_BYTES + 1}) == "two_pass"


def test_items_are_numbered_in_text_order(spark):
    items = sorted({f"i{k * 7919 % 1009}" for k in range(1009)})
    found = model.item_dictionary(frame(spark, [[{i}] for i in items]).repartition(5)).collect()
    assert {r.item: r.code for r in found} == {i: k for k, i in enumerate(items)}
    assert not model.item_dictionary(frame(spark, [[]]).limit(0)).collect()


@pytest.mark.parametrize("regex,options", [(None, {}), ("a+ [b c]2 d", {}), ("a b", {"itemset_mode": "element"})])
def test_traces_by_levels_are_the_same(spark, monkeypatch, regex, options):
    seqs = frame(spark, [s.split() for s in EXAMPLE.values()])
    key = lambda df: sorted((r.pattern, r.sup_free, r.sup_gap, r.verdict) for r in df.collect())
    one = key(trace.mine_trace(seqs, 2, (0, 1), regex, **options))
    monkeypatch.setattr(trace, "ONE_TASK_BYTES", 0)
    levels = key(trace.mine_trace(seqs, 2, (0, 1), regex, **options))
    # Levels see no candidate that no sequence holds.
    assert [r for r in one if r[1]] == levels and len(levels) > 10


@pytest.mark.parametrize("regex,options", [(None, {}), ("a+ [b c]2 d", {"max_len": 3}), ("a b", {"itemset_mode": "element", "max_items": 4}), ("[a b] c", {"max_items": 3})])
def test_prunes_are_counted_together(spark, monkeypatch, regex, options):
    """Eight searches share the scans of their levels and count the nodes that each alone would look at."""
    seqs = shared.written(frame(spark, [s.split() for s in EXAMPLE.values()]).repartition(3), "sequences")
    alone = {(name, r.verdict): r.nodes for name, p in workloads.PRUNES.items() for r in trace.search_counters(trace.mine_trace(seqs, 2, (0, 1), regex, prune=p, **options)).collect()}
    scans, counted = [], trace.both_counts
    monkeypatch.setattr(trace, "both_counts", lambda *a: scans.append(a) or counted(*a))
    together = {(r.prune, r.verdict): r.nodes for r in trace.prune_counts(seqs, 2, (0, 1), regex, workloads.PRUNES, **options).collect()}
    assert together == alone and len(alone) > 10
    # A scan of the items and one of each level, the last one without a candidate.
    assert len(scans) <= 7


def test_prunes_search_less_and_find_the_same(spark, sf):
    nodes = {}
    for r in workloads.QUERIES["prune_counters"](spark, sf).collect():
        nodes.setdefault((r["view"], r.prune), {})[r.verdict] = r.nodes
    for view in ("user_weeks", "order_states"):
        n = {p: sum(v.values()) for (w, p), v in nodes.items() if w == view}
        assert n["live_bounded"] <= n["live"] <= n["legal"] <= n["none"] and n["legal"] < n["none"] and n["legal"] <= n["no_lists"]
        assert len({v.get("valid", 0) for (w, p), v in nodes.items() if w == view}) == 1


def test_required_items_leave_the_total_alone(spark):
    seqs = frame(spark, [[{"a"}, {"b"}], [{"a"}, {"b"}], [{"b"}], [{"c"}]])
    found = methods.mine_item_constraints(seqs, 0.5, methods.ItemFilter(must_contain=frozenset({"a"}))).collect()
    assert {r.pattern: r.support for r in found} == {"a": 0.5, "a > b": 0.5}


def test_single_item_methods_refuse_sets(spark):
    seqs = frame(spark, [[{"a", "b"}]])
    with pytest.raises(ValueError):
        methods.baseline_idlist(seqs, 1)


def test_id_lists_of_one_long_sequence(spark):
    seqs = frame(spark, [[{"ab"[k % 3 == 0]} for k in range(4000)]] * 2)
    found = {r.pattern for r in methods.baseline_idlist(seqs, 2, max_len=3, gaps=methods.GapWindow(0, 1)).collect()}
    assert found == {r.pattern for r in mine(seqs, 2, (0, 1), max_len=3).collect()}


@pytest.mark.parametrize("gaps", [(0, None), (2, None), (0, 0), (0, 1), (1, 1), (1, 3)])
def test_id_lists_are_joined_in_tasks(spark, monkeypatch, gaps):
    """Neither lists nor sequences travel: no table of lists is written and none is joined with another."""

    def refused(*args, **options):
        raise AssertionError("lists left their task")

    seqs = frame(spark, [[{"abc"[(k * k + p * (k + 3)) % 3]} if (k + p) % 7 else set() for p in range(k % 9)] for k in range(40)]).withColumn("weight", F.col("n_pos").cast("bigint") % 3 + 1).repartition(5)
    want = {r.pattern: r.support_count for r in mine(seqs, 15, gaps, max_len=4).collect()}
    monkeypatch.setattr(methods, "written", refused)
    monkeypatch.setattr(type(seqs), "join", refused)
    found = {r.pattern: r.support_count for r in methods.baseline_idlist(seqs, 15, methods.GapWindow(*gaps), 4).collect()}
    assert found == want and len(want) > 5
    assert not methods.baseline_idlist(seqs, 15000).collect()


def test_pieces_of_id_lists_hold_every_sequence(monkeypatch):
    import numpy as np
    import pyarrow as pa

    from gapseq.baselines import idlists

    seqs = [[["a"]] * n for n in (0, 2, 9, 1, 1, 0, 4)]
    batch = pa.RecordBatch.from_arrays([pa.array(seqs, pa.list_(pa.list_(pa.string()))), pa.array(np.arange(7))], ["seq", "weight"])
    monkeypatch.setattr(idlists, "MOST_PLACES", 4)
    parts = list(idlists.pieces(batch))
    assert [x for own, _ in parts for x in own.to_pylist()] == seqs and [w for _, ws in parts for w in ws.tolist()] == list(range(7)) and len(parts) > 3
    assert not list(idlists.pieces(batch.slice(0, 0)))


def test_recursive_sql_has_no_limit_of_rows(spark, sf):
    key, want = "spark.sql.cteRecursionRowLimit", surface.QUERIES["sql_recursive"](spark, sf).collect()
    before = spark.conf.get(key)
    spark.conf.set(key, 500)
    try:
        assert sorted(surface.QUERIES["sql_recursive"](spark, sf).collect()) == sorted(want) and want
        assert spark.conf.get(key) == "500"
    finally:
        spark.conf.set(key, before)


def test_recursive_sql_gathers_no_rows_on_the_driver(spark, sf):
    """Whatever the session holds to be small, the one row of the total is all that is broadcast."""
    want = surface.QUERIES["sql_recursive"](spark, sf).collect()
    held = {"spark.sql.autoBroadcastJoinThreshold": "1g", "spark.sql.maxBroadcastTableSize": "4k"}
    before = {key: spark.conf.get(key) for key in held}
    try:
        for key, value in held.items():
            spark.conf.set(key, value)
        assert sorted(surface.QUERIES["sql_recursive"](spark, sf).collect()) == sorted(want) and want
    finally:
        for key, value in before.items():
            spark.conf.set(key, value)


def test_joins_without_equality_count_their_side(spark, monkeypatch):
    a, b = spark.range(5).toDF("x"), spark.range(20).toDF("y")
    assert relational.theta_join(a, b, F.col("x") < F.col("y")).count() == 85
    monkeypatch.setattr(relational, "MOST_THETA_ROWS", 10)
    with pytest.raises(ValueError):
        relational.theta_join(a, b, F.col("x") < F.col("y"))


def test_tables_go_when_cleared(spark):
    from pathlib import Path

    df = shared.written(spark.range(3), "some")
    assert df.count() == 3 and shared.settled(df, "again") is df
    folder = Path(shared.session_folder(spark).removeprefix("file:"))
    assert list(folder.glob("some-*"))
    shared.clear(spark)
    assert not folder.exists()


def test_no_temporary_folder_off_a_local_master():
    class Nothing:
        def __getattr__(self, name):
            return lambda *a: self

        def isEmpty(self):
            return True

    class Session:
        conf = type("C", (), {"get": lambda self, k, d=None: None})()
        sparkContext = type("S", (), {"master": "spark://somewhere:7077", "_jsc": Nothing()})()

    with pytest.raises(ValueError):
        shared.shared_folder(Session())
