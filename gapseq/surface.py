"""Driver queries of the relational, scalar, streaming and function surface, with the SQL they are held against."""

from __future__ import annotations

import tempfile
from collections.abc import Callable
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gapseq.functions import udfs
from gapseq.gaps import GapWindow
from gapseq.operators import relational as rel
from gapseq.plans.shared import written
from gapseq.sources import views
from gapseq.sources.tables import load, read_annotated, save
from gapseq.streaming import patterns as streams
from gapseq.workloads import EU, EW, mine_sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def kept(fn):
        QUERIES[fn.__name__] = fn
        if sql is not None:
            ORACLES[fn.__name__] = sql
        return fn

    return kept


# --- scans, sources, sinks -----------------------------------------------------------------------------------------------


@query("SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01' AND o_orderstatus = 'F'")
def scan_pushdown(spark, d):
    return load(spark, d, "orders", ["o_orderkey", "o_totalprice"], (F.col("o_orderdate") >= F.lit("1995-01-01").cast("timestamp_ntz")) & (F.col("o_orderstatus") == "F"))


def _folder(spark) -> str:
    from gapseq.plans.shared import session_folder

    return f"{session_folder(spark)}/surface-{next(tempfile._get_candidate_names())}"


@query("SELECT 'csv' AS fmt, count(*) AS n, CAST(sum(n_nationkey) AS BIGINT) AS keys FROM nation UNION ALL SELECT 'json', count(*), CAST(sum(n_nationkey) AS BIGINT) FROM nation UNION ALL SELECT 'orc', count(*), CAST(sum(n_nationkey) AS BIGINT) FROM nation UNION ALL SELECT 'parquet', count(*), CAST(sum(n_nationkey) AS BIGINT) FROM nation")
def source_formats(spark, d):
    """A table written to and read from each format."""
    nation, folder = load(spark, d, "nation"), _folder(spark)
    out = None
    for fmt in ("csv", "json", "orc", "parquet"):
        save(nation, f"{folder}/nation.{fmt}", fmt=fmt)
        back = spark.read.schema(nation.schema).load(f"{folder}/nation.{fmt}", format=fmt)
        row = back.agg(F.count("*").alias("n"), F.sum("n_nationkey").alias("keys")).select(F.lit(fmt).alias("fmt"), "n", "keys")
        out = row if out is None else out.unionByName(row)
    return out


@query("SELECT CAST(user_id AS VARCHAR) AS seq_id, upper(string_agg(event_type[1], '' ORDER BY ts, event_id)) AS residues, count(*) AS labels FROM events GROUP BY user_id")
def source_annotated(spark, d):
    """Entries of residue and label lines, written as text and read back."""
    folder = _folder(spark)
    rows = F.array_sort(F.collect_list(F.struct("pos", "residue", "label")))
    whole = views.labelled_events(spark, d).groupBy("seq_id").agg(rows.alias("r")).select(F.concat(F.lit(">"), "seq_id", F.lit("\n"), F.array_join(F.transform("r", lambda x: x["residue"]), ""), F.lit("\n"), F.array_join(F.transform("r", lambda x: x["label"]), "")).alias("value"))
    whole.write.text(folder)
    return read_annotated(spark, folder).select("seq_id", "residues", F.length("labels").cast("bigint").alias("labels"))


@query(f"SELECT n_elements, count(*) AS patterns FROM ({mine_sql(EW, 0.2, 0, 1, 3)}) GROUP BY 1")
def sink_partitioned(spark, d):
    """Mined patterns written by length and read back."""
    from gapseq.miner.planner import mine

    folder = _folder(spark)
    save(mine(views.user_weeks(spark, d), 0.2, (0, 1), max_len=3), folder, partition_by=["n_elements"])
    return spark.read.parquet(folder).groupBy("n_elements").agg(F.count("*").alias("patterns"))


@query("SELECT o_orderpriority, count(*) AS n FROM orders JOIN customer ON c_custkey = o_custkey WHERE c_acctbal > 0 GROUP BY 1")
def sink_bucketed(spark, d):
    """Orders and customers written in buckets of one key and joined bucket by bucket."""
    import uuid

    names = [f"gapseq_{t}_{uuid.uuid4().hex}" for t in ("orders", "customer")]
    for name, t, key in zip(names, ("orders", "customer"), ("o_custkey", "c_custkey"), strict=True):
        save(load(spark, d, t), _folder(spark), bucket_by=(8, key), table=name)
    o, c = map(spark.table, names)
    return o.join(c.hint("merge"), o.o_custkey == c.c_custkey).where("c_acctbal > 0").groupBy("o_orderpriority").agg(F.count("*").alias("n"))


# --- projection, filters, joins ------------------------------------------------------------------------------------------


@query("SELECT o_orderkey, o_totalprice / 100 AS hundreds, o_orderstatus || '-' || o_orderpriority AS state, year(o_orderdate) AS y FROM orders")
def project_orders(spark, d):
    return rel.project(load(spark, d, "orders"), {"o_orderkey": "o_orderkey", "hundreds": "o_totalprice / 100", "state": F.concat_ws("-", "o_orderstatus", "o_orderpriority"), "y": F.year("o_orderdate").cast("bigint")})


@query("SELECT event_id FROM events WHERE (event_type IN ('view', 'click') AND value BETWEEN 10 AND 50) OR (event_type LIKE 'p%' AND value > 60) OR regexp_matches(event_type, '^e')")
def filter_mixed(spark, d):
    t, v = F.col("event_type"), F.col("value")
    return rel.keep(load(spark, d, "events"), (t.isin("view", "click") & v.between(10, 50)) | (t.like("p%") & (v > 60)) | t.rlike("^e")).select("event_id")


@query("SELECT p_type, count(*) AS lines, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN part ON p_partkey = l_partkey JOIN orders ON o_orderkey = l_orderkey WHERE o_orderstatus = 'F' GROUP BY 1")
def join_star(spark, d):
    li, p, o = load(spark, d, "lineitem"), load(spark, d, "part"), load(spark, d, "orders")
    joined = rel.equi_join(rel.equi_join(li, p, li.l_partkey == p.p_partkey), o.where("o_orderstatus = 'F'"), li.l_orderkey == o.o_orderkey, hint="merge")
    return joined.groupBy("p_type").agg(F.count("*").alias("lines"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


OUTER_SQL = f"SELECT coalesce(a.pattern, b.pattern) AS pattern, a.support_count AS c0, b.support_count AS c2 FROM ({mine_sql(EW, 0.3, 0, 0, 2)}) a FULL JOIN ({mine_sql(EW, 0.3, 1, 1, 2)}) b ON a.pattern = b.pattern"


@query(OUTER_SQL)
def join_full_outer(spark, d):
    """Supports under two windows side by side."""
    from gapseq.miner.planner import mine

    weeks = views.user_weeks(spark, d)
    a, b = (mine(weeks, 0.3, w, max_len=2).select("pattern", F.col("support_count").alias(c)) for w, c in (((0, 0), "c0"), ((1, 1), "c2")))
    return rel.equi_join(a, b, ["pattern"], "full")


@query("SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def join_left_outer(spark, d):
    c, o = load(spark, d, "customer", ["c_custkey"]), load(spark, d, "orders", ["o_custkey", "o_orderkey"])
    return rel.equi_join(c, o, c.c_custkey == o.o_custkey, "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 100000)")
def join_semi(spark, d):
    c, o = load(spark, d, "customer", ["c_custkey"]), load(spark, d, "orders", ["o_custkey"], "o_totalprice > 100000")
    return rel.equi_join(c, o, c.c_custkey == o.o_custkey, "left_semi")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000)")
def join_anti(spark, d):
    c, o = load(spark, d, "customer", ["c_custkey"]), load(spark, d, "orders", ["o_custkey"], "o_totalprice > 100000")
    return rel.equi_join(c, o, c.c_custkey == o.o_custkey, "left_anti")


@query("SELECT n.n_name, r.r_name FROM nation n JOIN region r ON n.n_regionkey < r.r_regionkey")
def join_theta(spark, d):
    n, r = load(spark, d, "nation"), load(spark, d, "region")
    return rel.theta_join(n, r, n.n_regionkey < r.r_regionkey).select("n_name", "r_name")


@query(f"SELECT a.cid, a.pos AS p, b.pos AS q FROM ({EU}) a JOIN ({EU}) b USING (cid) WHERE a.item = 'error' AND b.item = 'purchase' AND b.pos - a.pos BETWEEN 2 AND 5")
def join_range(spark, d):
    tx = views.event_transactions(spark, d).select("cid", F.col("tid").cast("bigint").alias("tid"), F.col("items")[0].alias("item"))
    a = tx.where("item = 'error'").select("cid", F.col("tid").alias("p"))
    b = tx.where("item = 'purchase'").select("cid", F.col("tid").alias("q"))
    return rel.range_join(a, b, "cid", "p", "q", 2, 5).select("cid", "p", "q")


@query(f"SELECT e.cid, e.pos, max(p.pos) AS last_purchase FROM ({EU}) e LEFT JOIN ({EU}) p ON p.cid = e.cid AND p.item = 'purchase' AND p.pos <= e.pos AND e.pos - p.pos <= 10 WHERE e.item = 'error' GROUP BY ALL")
def join_asof(spark, d):
    """The last purchase at most ten events before each error."""
    tx = views.event_transactions(spark, d).select("cid", F.col("tid").cast("bigint").alias("pos"), F.col("items")[0].alias("item"))
    found = rel.asof_join(tx.where("item = 'error'").select("cid", "pos"), tx.where("item = 'purchase'").select("cid", "pos", F.col("pos").alias("last_purchase")), "cid", "pos", "last_purchase", 10)
    return found.select("cid", "pos", F.col("last_purchase_asof").alias("last_purchase"))


@query(f"SELECT a.item AS first, b.item AS second, count(DISTINCT a.cid) AS support_count FROM ({EW}) a JOIN ({EW}) b USING (cid) WHERE b.pos - a.pos BETWEEN 1 AND 3 GROUP BY ALL")
def join_self_pairs(spark, d):
    return rel.ordered_pairs(views.event_transactions(spark, d, "week"), GapWindow(0, 2))


# --- aggregation ---------------------------------------------------------------------------------------------------------


@query("SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean, min(value) AS low, max(value) AS high, count(*) FILTER (value > 50) AS large, CAST(bit_or(user_id) AS BIGINT) AS ids, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def agg_many(spark, d):
    large = F.count_if(F.col("value") > 50)
    return load(spark, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean"), F.min("value").alias("low"), F.max("value").alias("high"), large.alias("large"), F.bit_or("user_id").alias("ids"), F.countDistinct("user_id").alias("users"))


@query("SELECT count(*) AS rows, count(DISTINCT (l_orderkey, l_linenumber)) AS keys FROM lineitem")
def agg_distinct(spark, d):
    return load(spark, d, "lineitem", ["l_orderkey", "l_linenumber"]).agg(F.count("*").alias("rows"), F.countDistinct("l_orderkey", "l_linenumber").alias("keys"))


@query("SELECT count(DISTINCT l_orderkey || '-' || l_linenumber) AS exact, true AS approx_near, true AS sketch_near FROM lineitem")
def agg_approximate(spark, d):
    """Two sketches of the number of keys beside the exact count."""
    key = F.concat_ws("-", "l_orderkey", "l_linenumber")
    found = load(spark, d, "lineitem", ["l_orderkey", "l_linenumber"]).agg(F.countDistinct(key).alias("exact"), F.approx_count_distinct(key, 0.02).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg(key, 14)).alias("sketch"))
    near = lambda c: F.abs(F.col(c) / F.col("exact") - 1) < 0.08  # noqa: E731  four times the stated error
    return found.select("exact", near("approx").alias("approx_near"), near("sketch").alias("sketch_near"))


LEVELS = "SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*) AS n FROM orders GROUP BY {0}"


@query(LEVELS.format("GROUPING SETS ((o_orderstatus, o_orderpriority), (o_orderstatus), ())"))
def agg_grouping_sets(spark, d):
    o = load(spark, d, "orders").select(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    return o.groupingSets([["status", "priority"], ["status"], []], "status", "priority").agg(F.count("*").alias("n"))


@query(LEVELS.format("CUBE (o_orderstatus, o_orderpriority)"))
def agg_cube(spark, d):
    return load(spark, d, "orders").cube(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority")).agg(F.count("*").alias("n"))


@query(LEVELS.format("ROLLUP (o_orderstatus, o_orderpriority)"))
def agg_rollup(spark, d):
    return load(spark, d, "orders").rollup(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority")).agg(F.count("*").alias("n"))


@query("SELECT user_id, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")
def pivot_events(spark, d):
    return rel.pivot_items(load(spark, d, "events"), ["user_id"], "event_type", ["view", "purchase"], F.count(F.lit(1))).na.fill(0)


@query("SELECT p_partkey, 'p_brand' AS name, p_brand AS value FROM part UNION ALL SELECT p_partkey, 'p_type', p_type FROM part")
def unpivot_parts(spark, d):
    return rel.melt(load(spark, d, "part"), ["p_partkey"], ["p_brand", "p_type"], "name", "value")


@query("SELECT p_type, round(stddev_samp(p_retailprice), 4) AS sd, round(corr(p_size, p_retailprice), 6) AS r, round(regr_slope(p_retailprice, p_size), 6) AS slope, round(regr_r2(p_retailprice, p_size), 6) AS r2, round(quantile_cont(p_retailprice, 0.5), 4) AS median FROM part GROUP BY 1")
def agg_statistics(spark, d):
    size, price = F.col("p_size").cast("double"), F.col("p_retailprice")
    return load(spark, d, "part").groupBy("p_type").agg(
        F.round(F.stddev_samp(price), 4).alias("sd"), F.round(F.corr(size, price), 6).alias("r"), F.round(F.regr_slope(price, size), 6).alias("slope"), F.round(F.regr_r2(price, size), 6).alias("r2"), F.round(F.percentile(price, 0.5), 4).alias("median")
    )


# --- windows, sorting, sets ----------------------------------------------------------------------------------------------

RANKS = "row_number() OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey) AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey) AS nt"


@query(f"SELECT p_partkey, {RANKS} FROM part WINDOW w AS (PARTITION BY p_type ORDER BY p_size)")
def window_ranking(spark, d):
    w, exact = Window.partitionBy("p_type").orderBy("p_size"), Window.partitionBy("p_type").orderBy(F.desc("p_retailprice"), "p_partkey")
    return load(spark, d, "part").select("p_partkey", *[c.cast(t).alias(n) for n, t, c in (("rn", "bigint", F.row_number().over(exact)), ("rk", "bigint", F.rank().over(w)), ("dr", "bigint", F.dense_rank().over(w)), ("pr", "double", F.round(F.percent_rank().over(w), 6)), ("cd", "double", F.round(F.cume_dist().over(w), 6)), ("nt", "bigint", F.ntile(4).over(exact)))])


@query("SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after, first(event_type) OVER w AS first, nth_value(event_type, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def window_analytic(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = F.col("event_type")
    return load(spark, d, "events").select("event_id", F.lag(e).over(w).alias("before"), F.lead(e).over(w).alias("after"), F.first(e).over(w).alias("first"), F.nth_value(e, 2).over(w).alias("second"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 4) AS last4, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS hour FROM events")
def window_frames(spark, d):
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 0)
    micros = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return load(spark, d, "events").select("event_id", F.round(F.sum("value").over(rows), 4).alias("last4"), F.count("*").over(micros).alias("hour"))


@query("SELECT * FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC NULLS LAST, o_orderkey) AS rn FROM orders) WHERE rn <= 2".replace("SELECT *", "SELECT o_custkey, o_orderkey"))
def top_k_groups(spark, d):
    return rel.top_k(load(spark, d, "orders", ["o_custkey", "o_orderkey", "o_totalprice"]), [F.desc_nulls_last("o_totalprice"), F.col("o_orderkey")], 2, ["o_custkey"]).select("o_custkey", "o_orderkey")


@query("SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
def top_k_offset(spark, d):
    return rel.top_k(load(spark, d, "orders"), [F.desc("o_totalprice"), F.col("o_orderkey")], 10, offset=5).select("o_orderkey")


A, B = "SELECT pattern FROM (" + mine_sql(EW, 0.3, 0, 0, 2) + ")", "SELECT pattern FROM (" + mine_sql(EW, 0.3, 1, 1, 2) + ")"


@query(f"SELECT 'union' AS op, count(*) AS n FROM (({A}) UNION ({B})) UNION ALL SELECT 'all', count(*) FROM (({A}) UNION ALL ({B})) UNION ALL SELECT 'both', count(*) FROM (({A}) INTERSECT ({B})) UNION ALL SELECT 'first', count(*) FROM (({A}) EXCEPT ({B}))")
def set_operations(spark, d):
    """Outputs under two windows as sets."""
    from gapseq.miner.planner import mine

    weeks = views.user_weeks(spark, d)
    a, b = (mine(weeks, 0.3, w, max_len=2).select("pattern") for w in ((0, 0), (1, 1)))
    parts = {"union": a.union(b).distinct(), "all": a.union(b), "both": a.intersect(b), "first": a.subtract(b)}
    out = None
    for k, v in parts.items():
        row = v.agg(F.count("*").alias("n")).select(F.lit(k).alias("op"), "n")
        out = row if out is None else out.unionByName(row)
    return out


@query()
def sample_hash(spark, d):
    """A tenth of the users, the same whatever the partitioning."""
    return rel.hash_sample(load(spark, d, "events"), "user_id", 10).select("event_id", "user_id")


@query("SELECT CAST(0 AS BIGINT) AS cut_users, true AS about_a_tenth FROM (SELECT 1)")
def sample_hash_bounds(spark, d):
    """No user is taken in part, and the share of users is near the asked one."""
    events = load(spark, d, "events")
    own = rel.hash_sample(events, "user_id", 10).groupBy("user_id").agg(F.count("*").alias("n"))
    both = events.groupBy("user_id").agg(F.count("*").alias("whole")).join(own, "user_id", "left")
    return both.agg(F.count_if(F.col("n") < F.col("whole")).alias("cut_users"), (F.count("n") / F.count("*")).between(0.02, 0.2).alias("about_a_tenth"))


@query()
def sample_stratified(spark, d):
    return rel.stratified_sample(load(spark, d, "events"), "event_type", {"view": 0.1, "purchase": 0.5}, 7).select("event_id", "event_type")


# --- SQL, generators, scalar functions -----------------------------------------------------------------------------------


@contextmanager
def any_number_of_rows(spark):
    """Lifts the session's limit on rows of a recursive query, a guard against recursion without end, for what runs inside; bounded recursion needs none."""
    key = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(key)
    spark.conf.set(key, -1)
    try:
        yield
    finally:
        spark.conf.set(key, before)


@query(mine_sql(EW, 0.3, 0, 1, 3))
def sql_recursive(spark, d):
    """The id-list method as recursive SQL in this engine."""
    # Each level reads the rows again; a table is cheaper than their windows. Joins are merged, as its files take so few bytes a row that millions of rows pass for small enough to broadcast.
    rows = views.event_transactions(spark, d, "week").select("cid", F.col("tid").alias("pos"), F.col("items")[0].alias("item"))
    written(rows.repartition("cid"), "weeks").hint("merge").createOrReplaceTempView("gapseq_weeks")
    with any_number_of_rows(spark):
        return written(_recursive(spark), "recursive")


def _recursive(spark):
    return spark.sql("""
        WITH RECURSIVE r(cid, pattern, n, e) MAX RECURSION LEVEL 10 AS (
            SELECT cid, item, 1, pos FROM gapseq_weeks
            UNION ALL SELECT r.cid, r.pattern || ' > ' || s.item, r.n + 1, s.pos FROM r JOIN gapseq_weeks s ON s.cid = r.cid AND s.pos > r.e AND s.pos <= r.e + 2 WHERE r.n < 3
        ), t AS (SELECT count(DISTINCT cid) AS total FROM gapseq_weeks)
        SELECT pattern, n AS n_elements, count(DISTINCT cid) AS support_count, round(count(DISTINCT cid) / any_value(total), 6) AS support
        FROM r, t GROUP BY pattern, n HAVING count(DISTINCT cid) >= ceil(0.3BD * any_value(total))
    """)


@query("SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer) AND EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM orders)) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1)")
def sql_subqueries(spark, d):
    for t in ("customer", "orders", "nation"):
        load(spark, d, t).createOrReplaceTempView(f"gapseq_{t}")
    return spark.sql("""
        WITH rich AS (SELECT * FROM gapseq_customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM gapseq_customer))
        SELECT c_custkey FROM rich c WHERE EXISTS (SELECT 1 FROM gapseq_orders o WHERE o.o_custkey = c.c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM gapseq_orders))
        AND c_nationkey IN (SELECT n_nationkey FROM gapseq_nation WHERE n_regionkey = 1)
    """)


@query(f"SELECT cid, pos, item FROM ({EW})")
def generator_lateral(spark, d):
    """Sequences back to rows by a lateral generator."""
    views.user_weeks(spark, d).createOrReplaceTempView("gapseq_seqs")
    return spark.sql("SELECT cid, CAST(p + 1 AS BIGINT) AS pos, item FROM gapseq_seqs, LATERAL posexplode(seq) AS t(p, items), LATERAL explode(items) AS u(item)")


@query("SELECT doc_id, lower(text[1:20]) AS head, len(regexp_extract_all(text, '[A-Z]')) AS caps, instr(text, 'the') AS the, reverse(text[1:8]) AS back, levenshtein(lang, 'en') AS far, translate(lang, 'ef', 'EF') AS t FROM documents")
def scalar_string(spark, d):
    t = F.col("text")
    return load(spark, d, "documents").select("doc_id", F.lower(F.substring(t, 1, 20)).alias("head"), F.size(F.regexp_extract_all(t, F.lit("[A-Z]"), F.lit(0))).cast("bigint").alias("caps"), F.instr(t, "the").cast("bigint").alias("the"), F.reverse(F.substring(t, 1, 8)).alias("back"), F.levenshtein("lang", F.lit("en")).cast("bigint").alias("far"), F.translate("lang", "ef", "EF").alias("t"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, dayofweek(date_trunc('month', o_orderdate)) AS dow, CAST(epoch(o_orderdate + INTERVAL 36 HOUR) AS BIGINT) AS later FROM orders")
def scalar_dates(spark, d):
    t = F.col("o_orderdate")
    return load(spark, d, "orders").select("o_orderkey", F.year(t).cast("bigint").alias("y"), F.month(t).cast("bigint").alias("m"), F.datediff(t.cast("date"), F.lit("1992-01-01").cast("date")).cast("bigint").alias("days"), (F.dayofweek(F.date_trunc("month", t)) - 1).cast("bigint").alias("dow"), F.unix_seconds((t + F.expr("INTERVAL 36 HOUR")).cast("timestamp")).alias("later"))


@query("SELECT event_id, (user_id << 3) | 5 AS a, user_id & 12 AS b, xor(user_id, 7) AS c, bit_count(user_id) AS ones, round(exp(value / 100), 6) AS e, round(ln(value + 1), 6) AS l FROM events")
def scalar_bits(spark, d):
    u, v = F.col("user_id"), F.col("value")
    return load(spark, d, "events").select("event_id", F.shiftleft(u, 3).bitwiseOR(F.lit(5)).alias("a"), u.bitwiseAND(F.lit(12)).alias("b"), u.bitwiseXOR(F.lit(7)).alias("c"), F.bit_count(u).cast("bigint").alias("ones"), F.round(F.exp(v / 100), 6).alias("e"), F.round(F.log(v + 1), 6).alias("l"))


@query("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, CAST(list_max(embedding) AS DOUBLE) AS top, list_position(embedding, list_max(embedding)) AS place, CAST(embedding[1] + embedding[2] AS DOUBLE) AS two FROM embeddings")
def scalar_arrays(spark, d):
    e = F.col("embedding")
    return load(spark, d, "embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).cast("bigint").alias("positive"), F.array_max(e).cast("double").alias("top"), F.array_position(e, F.array_max(e)).alias("place"), F.aggregate(F.slice(e, 1, 2), F.lit(0).cast("float"), lambda a, x: (a + x).cast("float")).cast("double").alias("two"))


@query("SELECT user_id, count(*) FILTER (event_type = 'view') AS views, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1")
def scalar_maps(spark, d):
    counts = load(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("view")), F.lit(0)).alias("views"), F.size(F.transform_values("m", lambda k, v: v * 2)).cast("bigint").alias("kinds"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json_props(spark, d):
    e = load(spark, d, "events", ["event_id", "props"])
    return e.select("event_id", F.coalesce(F.get_json_object("props", "$.k"), F.from_json("props", "k bigint")["k"].cast("string"), F.variant_get(F.parse_json("props"), "$.k", "string")).cast("bigint").alias("k"))


@query("SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'middle' ELSE 'large' END AS band, coalesce(nullif(p_brand, 'Brand#11'), 'none') AS brand, CAST(round(CAST(p_retailprice AS DECIMAL(18, 4)), 1) AS DOUBLE) AS price FROM part")
def scalar_conditional(spark, d):
    size = F.col("p_size")
    return load(spark, d, "part").select("p_partkey", F.when(size < 10, "small").when(size < 30, "middle").otherwise("large").alias("band"), F.coalesce(F.nullif("p_brand", F.lit("Brand#11")), F.lit("none")).alias("brand"), F.round(F.col("p_retailprice").cast("decimal(18,4)"), 1).cast("double").alias("price"))


# --- functions of the methods --------------------------------------------------------------------------------------------

HOLDS = f"SELECT cid, max(hit) AS holds FROM (SELECT cid, 0 AS hit FROM ({EW}) UNION ALL SELECT a.cid, 1 FROM ({EW}) a JOIN ({EW}) b USING (cid) JOIN ({EW}) c USING (cid) WHERE a.item = 'view' AND b.item = 'click' AND c.item = 'purchase' AND b.pos - a.pos BETWEEN 1 AND 3 AND c.pos - b.pos BETWEEN 1 AND 3) GROUP BY cid"


@query(f"SELECT cid, holds = 1 AS holds FROM ({HOLDS})")
def udf_contains_pattern(spark, d):
    """Containment from built-in functions only."""
    return views.user_weeks(spark, d).select("cid", udfs.contains_pattern(F.col("seq"), [["view"], ["click"], ["purchase"]], 0, 2).alias("holds"))


@query("SELECT conv_id, CASE WHEN regexp_full_match(r, 's?(ua)+') THEN 'valid' WHEN regexp_full_match(r, 's?(ua)*u?') THEN 'legal' ELSE 'illegal' END AS state FROM (SELECT CAST(conv_id AS VARCHAR) AS conv_id, string_agg(role[1], '' ORDER BY turn) AS r FROM conversations GROUP BY 1)")
def udf_regex_state(spark, d):
    state = udfs.regex_state("system? (user assistant)+", ["assistant", "system", "user"])
    return views.roles(spark, d).select(F.col("cid").alias("conv_id"), state("seq").alias("state"))


@query(f"SELECT cid, item, CAST(bit_or(1::BIGINT << CAST(pos - 1 AS INTEGER)) AS BIGINT) AS bits FROM ({EW}) GROUP BY ALL")
def udf_support_bits(spark, d):
    tx = views.event_transactions(spark, d, "week").select("cid", "tid", F.col("items")[0].alias("item"))
    return tx.groupBy("cid", "item").agg(udfs.support_bits()("tid").alias("bits"))


@query(f"SELECT DISTINCT a.cid, CAST(b.pos AS INTEGER) AS \"end\" FROM ({EW}) a JOIN ({EW}) b USING (cid) WHERE a.item = 'view' AND b.item = 'purchase' AND b.pos - a.pos BETWEEN 1 AND 2")
def udtf_explode_matches(spark, d):
    udfs.register(spark)
    views.user_weeks(spark, d).createOrReplaceTempView("gapseq_matches")
    return spark.sql("SELECT cid, end FROM gapseq_matches, LATERAL explode_matches(seq, 'view > purchase', 0, 1)")


@query(mine_sql(EW, 0.2, 0, 1, 3))
def udtf_mine_table(spark, d):
    """The local strategy on a table argument."""
    udfs.register(spark)
    weeks = views.user_weeks(spark, d)
    total = weeks.count()
    weeks.select("cid", "seq").createOrReplaceTempView("gapseq_table")
    found = spark.sql(f"SELECT * FROM mine_table(TABLE(gapseq_table) WITH SINGLE PARTITION, {-(-total * 2 // 10)}, 1)")
    return found.select("pattern", F.size(F.split("pattern", " > ")).alias("n_elements"), "support_count", F.round(F.col("support_count") / total, 6).alias("support"))


# --- streams -------------------------------------------------------------------------------------------------------------

ALPHABET = ["click", "error", "purchase", "signup", "view"]
CLOSED = "(SELECT max(ts) - INTERVAL 1 DAY FROM events)"


@query("SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def batch_windowed_counts(spark, d):
    """The batch twin of the windowed stream."""
    e = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return streams.windowed_counts(e).select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query(f"SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL HAVING date_trunc('day', min(ts)) + INTERVAL 1 DAY <= {CLOSED}")
def stream_windowed_counts(spark, d):
    """Daily windows that the watermark has passed."""
    out = streams.run_available(streams.windowed_counts(streams.event_stream(spark, d)), "windowed")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query(f"SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('day', ts) - INTERVAL 12 HOUR, date_trunc('day', ts), date_trunc('day', ts) + INTERVAL 12 HOUR]) AS start, ts FROM events) WHERE ts >= start AND ts < start + INTERVAL 1 DAY AND start + INTERVAL 1 DAY <= {CLOSED} GROUP BY ALL")
def stream_sliding_counts(spark, d):
    out = streams.run_available(streams.windowed_counts(streams.event_stream(spark, d), "1 day", "12 hours"), "sliding")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query(f"""
    SELECT user_id, min(ts) AS start, count(*) AS len FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
        SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 8 HOUR THEN 0 ELSE 1 END AS fresh FROM events))
    GROUP BY user_id, s HAVING max(ts) + INTERVAL 8 HOUR <= {CLOSED}
""")
def stream_session_regions(spark, d):
    out = streams.run_available(streams.session_regions(streams.event_stream(spark, d)), "sessions")
    return out.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "len")


@query("SELECT DISTINCT event_id FROM events")
def stream_deduplicated(spark, d):
    e = streams.event_stream(spark, d)
    return streams.run_available(streams.deduplicated(e.union(e)).select("event_id"), "dedup")


@query("SELECT a.user_id, a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b USING (user_id) WHERE a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def stream_interval_join(spark, d):
    return streams.run_available(streams.interval_join(streams.event_stream(spark, d), "view", "purchase", "6 hours"), "joined")


MATCH_SQL = "SELECT CAST(a.cid AS BIGINT) AS user_id, CAST(count(*) FILTER (a.item = 'view' AND b.item = 'purchase') AS BIGINT) AS matches FROM ({0}) a LEFT JOIN ({0}) b ON b.cid = a.cid AND b.pos = a.pos + 1 GROUP BY a.cid".format(EU)


@query(MATCH_SQL)
def batch_stateful_matches(spark, d):
    e = load(spark, d, "events", ["user_id", "event_id", "ts", "event_type"])
    return streams.batch_matches(e, "view purchase", ALPHABET)


#: Users all of whose events the watermark has passed: it stands a day before the last event of all.
PASSED = "SELECT user_id FROM events GROUP BY user_id HAVING epoch_ms(max(ts)) + 1 <= (SELECT epoch_ms(max(ts)) FROM events) - 86400000"


@query(f"SELECT user_id, CAST(sum(hit) AS BIGINT) AS matches FROM (SELECT user_id, CAST(event_type = 'purchase' AND coalesce(lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id), '') = 'view' AS INTEGER) AS hit FROM events) WHERE user_id IN ({PASSED}) GROUP BY user_id")
def stream_stateful_matches(spark, d):
    """Matches per user among the events that the watermark has passed."""
    out = streams.run_available(streams.stateful_matches(streams.event_stream(spark, d), {"view purchase": "view purchase"}, ALPHABET), "stateful")
    return out.groupBy("user_id").agg(F.max("matches").alias("matches"))


@query(f"SELECT pattern, support_count FROM ({mine_sql(EU + f' WHERE user_id IN ({PASSED})', 0.0001, 0, 2, 3, keep='pattern IN ({})'.format(repr('view > purchase') + ', ' + repr('view > click > purchase')))})")
def stream_incremental_support(spark, d):
    """Support of given patterns over growing sequences, as far as the watermark has come."""
    given = {"view > purchase": "view purchase", "view > click > purchase": "view click purchase"}
    out = streams.run_available(streams.stateful_matches(streams.event_stream(spark, d), given, ALPHABET, GapWindow(0, 2)), "support")
    return streams.incremental_support(out)
