"""Driver queries of the mining engine and the SQL they are held against.

QUERIES: name -> (spark, sf_dir) -> DataFrame. ORACLES: name -> DuckDB SQL with the same columns. The SQL counts by recursion over
(sequence, pattern, end position) or by regular expressions over encoded strings, never by bitmaps.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gapseq import cost, model
from gapseq.baselines import methods
from gapseq.features import loglinear, properties, score, segment
from gapseq.gaps import GapPlan, GapWindow
from gapseq.kernel import Prune
from gapseq.miner.planner import mine
from gapseq.miner.trace import mine_topk, mine_trace, prune_counts, search_counters
from gapseq.pattern import to_text
from gapseq.plans.shared import written
from gapseq.query import structure
from gapseq.sources import views
from gapseq.sources.tables import load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def keep(fn):
        key = name or fn.__name__
        QUERIES[key] = fn
        if sql is not None:
            ORACLES[key] = sql
        return fn

    return keep


def rounded(c: Column | str, digits: int = 6) -> Column:
    return F.round(F.col(c) if isinstance(c, str) else c, digits)


def result(found: DataFrame) -> DataFrame:
    return found.select("pattern", F.col("n_elements").cast("int").alias("n_elements"), F.col("support_count").cast("bigint").alias("support_count"), rounded("support").alias("support"))


# --- SQL building blocks -------------------------------------------------------------------------------------------------

WEEK = "CAST((date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) + 3) // 7 AS BIGINT)"
EU = "SELECT CAST(user_id AS VARCHAR) AS cid, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos, event_type AS item FROM events"
EW = f"SELECT user_id || '-' || {WEEK} AS cid, row_number() OVER (PARTITION BY user_id, {WEEK} ORDER BY ts, event_id) AS pos, event_type AS item FROM events"
ED = f"SELECT user_id || '-' || {WEEK} AS cid, dense_rank() OVER (PARTITION BY user_id, {WEEK} ORDER BY CAST(ts AS DATE)) AS pos, event_type AS item FROM events"
CR = "SELECT CAST(conv_id AS VARCHAR) AS cid, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS pos, role AS item FROM conversations"
BASKET_ROWS = "SELECT o_custkey AS cid, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate) AS pos, p_type AS item FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON p_partkey = l_partkey"
OB = f"SELECT DISTINCT CAST(cid AS VARCHAR) AS cid, pos, item FROM ({BASKET_ROWS})"
OP = "SELECT CAST(o_custkey AS VARCHAR) AS cid, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS pos, unnest([o_orderpriority, o_orderstatus]) AS item FROM orders"
LABELLED = "SELECT CAST(user_id AS VARCHAR) AS cid, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos, upper(event_type[1]) AS residue, CASE WHEN value >= 69 THEN 'h' WHEN value >= 15 THEN 'e' ELSE 'l' END AS label FROM events"
WORDS = "SELECT lang, word, count(*) AS weight FROM (SELECT lang, unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS word FROM documents) GROUP BY ALL"


def least(min_sup: float, total: str = "(SELECT count(DISTINCT cid) FROM s)") -> str:
    return f"ceil(CAST({min_sup} AS DECIMAL(9, 4)) * {total})"


def mine_sql(seqs: str, min_sup: float, lo: int = 0, hi: int | None = None, max_len: int = 5, keep: str = "true", per_place: list[tuple[int, int | None]] | None = None) -> str:
    """Single-item patterns: distinct (sequence, pattern, end) by recursion."""

    def window(lo: int, hi: int | None) -> str:
        return f"s.pos > r.e + {lo}" + (f" AND s.pos <= r.e + {hi + 1}" if hi is not None else "")

    near = window(lo, hi)
    if per_place:
        near = "(" + " OR ".join(f"(r.n {'=' if k < len(per_place) else '>='} {k} AND {window(*w)})" for k, w in enumerate(per_place, 1)) + ")"
    return f"""
        WITH RECURSIVE s AS ({seqs}),
        r AS (SELECT DISTINCT cid, CAST(item AS VARCHAR) AS pattern, 1 AS n, pos AS e FROM s
            UNION SELECT r.cid, r.pattern || ' > ' || s.item, r.n + 1, s.pos FROM r JOIN s ON s.cid = r.cid AND {near} WHERE r.n < {max_len})
        SELECT pattern, CAST(n AS INTEGER) AS n_elements, count(DISTINCT cid) AS support_count, round(count(DISTINCT cid) / (SELECT count(DISTINCT cid) FROM s), 6) AS support
        FROM r WHERE {keep} GROUP BY pattern, n HAVING count(DISTINCT cid) >= {least(min_sup)}
    """


def mine_sets_sql(seqs: str, min_sup: float, lo: int, hi: int | None, max_len: int, max_items: int = 99) -> str:
    """Patterns of item sets: every subset of every element is enumerated."""
    near = f"s.pos > r.e + {lo}" + (f" AND s.pos <= r.e + {hi + 1}" if hi is not None else "")
    return f"""
        WITH RECURSIVE i AS ({seqs}), b AS (SELECT cid, pos, list(DISTINCT item ORDER BY item) AS items FROM i GROUP BY ALL),
        m AS (SELECT cid, pos, items, unnest(range(1, CAST(pow(2, len(items)) AS BIGINT))) AS mask FROM b),
        s AS (SELECT cid, pos, array_to_string(list_filter(items, lambda x, k: (mask >> (k - 1)) & 1 = 1), ',') AS item, bit_count(mask) AS size FROM m),
        r AS (SELECT cid, item AS pattern, 1 AS n, CAST(size AS INTEGER) AS k, pos AS e FROM s WHERE size <= {max_items}
            UNION SELECT r.cid, r.pattern || ' > ' || s.item, r.n + 1, CAST(r.k + s.size AS INTEGER), s.pos FROM r JOIN s ON s.cid = r.cid AND {near} WHERE r.n < {max_len} AND r.k + s.size <= {max_items})
        SELECT pattern, CAST(n AS INTEGER) AS n_elements, count(DISTINCT cid) AS support_count, round(count(DISTINCT cid) / (SELECT count(DISTINCT cid) FROM b), 6) AS support
        FROM r GROUP BY pattern, n HAVING count(DISTINCT cid) >= {least(min_sup, '(SELECT count(DISTINCT cid) FROM b)')}
    """


# --- sequence views ------------------------------------------------------------------------------------------------------


def seq_text(seqs: DataFrame) -> DataFrame:
    return seqs.select("cid", F.array_join(F.transform("seq", lambda e: F.array_join(e, ",")), " > ").alias("sequence"), F.col("n_pos").cast("bigint").alias("n_pos"))


def seq_sql(rows: str) -> str:
    return f"WITH s AS ({rows}), e AS (SELECT cid, pos, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM s GROUP BY ALL) SELECT cid, string_agg(items, ' > ' ORDER BY pos) AS sequence, count(*) AS n_pos FROM e GROUP BY cid"


TAGS = "SELECT CAST(page_id AS VARCHAR) AS cid, generate_subscripts(t, 1) AS pos, unnest(t) AS item FROM (SELECT page_id, regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1) AS t FROM pages)"
for _name, _view, _rows in (("events", views.user_events, EU), ("weeks", views.user_weeks, EW), ("baskets", views.baskets, OB), ("orders", views.order_states, OP), ("roles", views.roles, CR), ("tags", views.page_tags, TAGS)):
    query(seq_sql(_rows), f"seq_view_{_name}")(lambda spark, d, view=_view: seq_text(view(spark, d)))
    query(f"SELECT item, row_number() OVER (ORDER BY item) - 1 AS code, count(DISTINCT cid) AS seq_count FROM ({_rows}) GROUP BY item", f"alphabet_{_name}")(
        lambda spark, d, view=_view: model.item_dictionary(view(spark, d)).select("item", F.col("code").cast("bigint").alias("code"), "seq_count")
    )


@query(f"SELECT lang || ':' || word AS cid, array_to_string(list_transform(string_split(word, ''), lambda x: x), ' > ') AS sequence, CAST(length(word) AS BIGINT) AS n_pos, weight FROM ({WORDS})")
def seq_view_words(spark, d):
    seqs = views.word_sequences(views.letter_words(spark, d))
    return seq_text(seqs).join(seqs.select("cid", "weight"), "cid")


@query("SELECT CAST(vec_id AS VARCHAR) AS cid, 8 AS n_pos FROM embeddings")
def seq_view_embeddings(spark, d):
    return views.embedding_signs(spark, d).select("cid", F.size("seq").alias("n_pos"))


@query(f"SELECT cid, pos AS tid, CAST(item = 'click' AS INTEGER) AS click, CAST(item = 'error' AS INTEGER) AS error, CAST(item = 'purchase' AS INTEGER) AS purchase, CAST(item = 'signup' AS INTEGER) AS signup, CAST(item = 'view' AS INTEGER) AS view FROM ({EW})")
def bitmap_rows_weeks(spark, d):
    tx = views.event_transactions(spark, d, "week").select("cid", F.col("tid").cast("bigint").alias("tid"), "items")
    return model.bitmap_rows(tx, ["click", "error", "purchase", "signup", "view"])


@query(f"SELECT cid, item, CAST(bit_or(1::BIGINT << CAST(pos - 1 AS INTEGER)) AS BIGINT) AS bits FROM ({EW}) GROUP BY ALL")
def bitmap_word_weeks(spark, d):
    return model.to_bitmaps(views.user_weeks(spark, d)).select("cid", "item", "bits")


@query(f"SELECT cid, count(DISTINCT item) AS items, coalesce(CAST(bit_or(CASE WHEN item = 'view' THEN 1::BIGINT << CAST(pos - 1 AS INTEGER) ELSE 0 END) AS BIGINT), 0) AS view_bits FROM ({EW}) GROUP BY cid")
def bitmap_map_weeks(spark, d):
    """The map layout: one row per sequence."""
    m = model.to_bitmap_map(views.user_weeks(spark, d))
    return m.select("cid", F.size("bits").cast("bigint").alias("items"), F.coalesce(F.try_element_at("bits", F.lit("view")), F.lit(0).cast("bigint")).alias("view_bits"))


@query(f"SELECT cid AS seq_id, CAST(pos AS INTEGER) AS pos, residue, label FROM ({LABELLED})")
def from_strings_events(spark, d):
    """Residue and label strings of whole users, cut into positions again."""
    rows = F.array_sort(F.collect_list(F.struct("pos", "residue", "label")))
    joined = lambda k: F.array_join(F.transform("r", lambda x: x[k]), "")
    strings = views.labelled_events(spark, d).groupBy("seq_id").agg(rows.alias("r")).select("seq_id", joined("residue").alias("residues"), joined("label").alias("labels"))
    return model.from_strings(strings, "seq_id", "residues", "labels")


@query(f"SELECT cid, item, count(*) AS ones, CAST((max(n) - 1) // 63 + 1 AS BIGINT) AS words FROM (SELECT *, max(pos) OVER (PARTITION BY cid) AS n FROM ({EU})) GROUP BY cid, item")
def bitmap_words_events(spark, d):
    w = model.to_bitmap_words(views.user_events(spark, d))
    ones = F.aggregate("words", F.lit(0), lambda a, x: a + F.bit_count(x))
    return w.select("cid", "item", ones.cast("bigint").alias("ones"), F.size("words").cast("bigint").alias("words"))


@query(f"SELECT cid, pos AS tid, item AS items FROM ({EW})")
def round_trip_weeks(spark, d):
    return model.to_transactions(views.user_weeks(spark, d)).select("cid", F.col("tid").cast("bigint").alias("tid"), F.array_join("items", ",").alias("items"))


@query(f"SELECT count(*) AS sequences, CAST(sum(weight) AS BIGINT) AS weight FROM (SELECT sequence, count(*) AS weight FROM ({seq_sql(CR)}) GROUP BY 1)")
def collapse_roles(spark, d):
    return model.collapse(views.roles(spark, d)).agg(F.count("*").alias("sequences"), F.sum("weight").alias("weight"))


# The worked example's settings on a table: item sets without a bound, one or two elements long at this threshold. Its own four sequences are in the tests.
for _name, (_lo, _hi) in {"free": (0, None), "contig": (0, 0), "maxgap1": (0, 1), "gap_1_1": (1, 1), "mingap1": (1, None)}.items():
    query(mine_sets_sql(ED, 0.5, _lo, _hi, 5), f"worked_example_{_name}")(lambda spark, d, w=(_lo, _hi): result(mine(views.week_days(spark, d), 0.5, w)))


@query(f"SELECT * FROM ({mine_sets_sql(ED, 0.04, 0, None, 5)}) WHERE regexp_matches(pattern, '^view( > view)* > (click|error) > (click|error) > purchase$')")
def worked_example_regex(spark, d):
    """A week has at most seven days; at this threshold no answer has more than five elements."""
    return result(mine(views.week_days(spark, d), 0.04, None, "view+ [click error]2 purchase", allow_istep=False))


# --- mining --------------------------------------------------------------------------------------------------------------

WINDOWS = {"free": (0, None), "maxgap0": (0, 0), "maxgap1": (0, 1), "maxgap2": (0, 2), "maxgap5": (0, 5), "mingap1": (1, None), "mingap2": (2, None), "gap_1_3": (1, 3)}
for _name, (_lo, _hi) in WINDOWS.items():
    query(mine_sql(EW, 0.2, _lo, _hi), f"mine_{_name}")(lambda spark, d, lo=_lo, hi=_hi: result(mine(views.user_weeks(spark, d), 0.2, (lo, hi))))


@query(mine_sql(EW, 0.05, 0, 0))
def mine_contig(spark, d):
    return result(mine(views.user_weeks(spark, d), 0.05, GapWindow(0, 0)))


@query(mine_sql(EU, 0.2, 0, 3, 3))
def mine_long(spark, d):
    """Sequences beyond one word."""
    return result(mine(views.user_events(spark, d), 0.2, GapWindow(0, 3), max_len=3))


@query(mine_sql(CR, 0.3))
def mine_roles(spark, d):
    return result(mine(views.roles(spark, d), 0.3, max_len=5))


@query(mine_sql(TAGS, 0.5, 0, 0, 3))
def mine_tags(spark, d):
    return result(mine(views.page_tags(spark, d), 0.5, GapWindow(0, 0), max_len=3))


@query(mine_sets_sql(OB, 0.2, 0, 0, 2))
def mine_baskets(spark, d):
    return result(mine(views.baskets(spark, d), 0.2, GapWindow(0, 0), max_len=2))


@query(mine_sets_sql(OB, 0.2, 1, 2, 2))
def mine_baskets_gap(spark, d):
    return result(mine(views.baskets(spark, d), 0.2, GapWindow(1, 2), max_len=2))


@query(mine_sets_sql(OP, 0.2, 0, 1, 3, 4))
def mine_order_states(spark, d):
    return result(mine(views.order_states(spark, d), 0.2, GapWindow(0, 1), max_len=3, max_items=4))


#: Queries whose SQL bounds the length, here without a bound: the recursion of the SQL gets too slow for them.
WHOLE = {
    "mine_roles_all": (views.roles, 0.3, (0, None), {}),
    "mine_tags_all": (views.page_tags, 0.5, (0, 0), {}),
    "mine_baskets_all": (views.baskets, 0.2, (0, 0), {}),
    "mine_baskets_gap_all": (views.baskets, 0.2, (1, 2), {}),
    "mine_order_states_all": (views.order_states, 0.2, (0, 1), {}),
    "mine_regex_macro_all": (views.user_weeks, 0.05, (0, 2), {"regex": "/browse+ purchase", "properties": {"view": ["browse"], "click": ["browse"]}}),
}
for _name, (_view, _sup, _gaps, _options) in WHOLE.items():
    query(name=_name)(lambda spark, d, view=_view, s=_sup, gaps=_gaps, options=_options: result(mine(view(spark, d), s, gaps, **options)))


@query(mine_sql(EW, 0.1, max_len=4, per_place=[(0, 0), (1, 3), (0, None)]))
def mine_local_gaps(spark, d):
    """A window of its own for each place of a pattern."""
    return result(mine(views.user_weeks(spark, d), 0.1, GapPlan((GapWindow(0, 0), GapWindow(1, 3), GapWindow())), max_len=4))


@query(f"SELECT * FROM ({mine_sql(EW, 0.1, 0, 2, 4)}) ORDER BY support_count DESC, pattern LIMIT 20")
def mine_topk_weeks(spark, d):
    return result(mine_topk(views.user_weeks(spark, d), 20, GapWindow(0, 2), max_len=4))


TIMED = f"SELECT CAST(user_id AS VARCHAR) AS cid, epoch(ts) AS pos, event_type AS item FROM events"
TIME_SQL = mine_sql(TIMED, 0.3, 0, None, 3).replace("s.pos > r.e + 0", "s.pos > r.e + 60 AND s.pos <= r.e + 86400")


@query(TIME_SQL)
def mine_time_gap(spark, d):
    """The next event is more than a minute and at most a day later."""
    e = load(spark, d, "events", ["user_id", "ts", "event_type"])
    seconds = F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000
    return result(methods.mine_time_gaps(e, F.col("user_id"), seconds, F.col("event_type"), 0.3, 60, 86_400, 3))


REGEXES = {
    "plus": ("view+ purchase", r"^(view > )+purchase$"),
    "class": ("[view click] [error|purchase]", r"^(view|click) > (error|purchase)$"),
    "count": ("view2 click", r"^view > view > click$"),
    "star": ("signup click* purchase", r"^signup( > click)* > purchase$"),
    "option": ("view (click | error view)? purchase", r"^view( > click| > error > view)? > purchase$"),
    "any": ("view . purchase", r"^view > [a-z]+ > purchase$"),
}
for _name, (_regex, _sql) in REGEXES.items():
    query(mine_sql(EW, 0.05, 0, 2, 5, f"regexp_matches(pattern, '{_sql}')"), f"mine_regex_{_name}")(lambda spark, d, regex=_regex: result(mine(views.user_weeks(spark, d), 0.05, (0, 2), regex)))


@query(mine_sql(EW, 0.05, 0, 2, 4, "regexp_matches(pattern, '^(view|click)( > (view|click))* > purchase$')"))
def mine_regex_macro(spark, d):
    """/browse: every item that carries the property."""
    return result(mine(views.user_weeks(spark, d), 0.05, (0, 2), "/browse+ purchase", properties={"view": ["browse"], "click": ["browse"]}, max_len=4))


@query(mine_sql(EW, 0.05, 0, 2, 5, "regexp_matches(pattern, '^view( > view)*( > purchase)?$')"))
def mine_regex_legal(spark, d):
    """All legal nodes, accepting or not."""
    return result(mine(views.user_weeks(spark, d), 0.05, (0, 2), "view+ purchase", prune=Prune(final_valid=False), max_len=5))


@query(f"SELECT * FROM ({mine_sets_sql(OP, 0.1, 0, 1, 4, 4)}) WHERE regexp_matches(replace(pattern, ' > ', ','), '^(1-URGENT,)?F,(1-URGENT,)?O$')")
def mine_regex_linear(spark, d):
    """Items of a set are read one after another in text order, wherever elements end."""
    return result(mine(views.order_states(spark, d), 0.1, (0, 1), "1-URGENT? F 1-URGENT? O"))


@query(f"SELECT * FROM ({mine_sets_sql(OP, 0.1, 0, 1, 2, 4)}) WHERE regexp_matches(pattern, '^([^>]*,)?F(,[^>]*)? > ([^>]*,)?O(,[^>]*)?$')")
def mine_regex_element(spark, d):
    """A set is read as one symbol and matches where one of its items does."""
    return result(mine(views.order_states(spark, d), 0.1, (0, 1), "F O", itemset_mode="element"))


SETS_LINEAR = f"SELECT * FROM ({mine_sets_sql(OP, 0.1, 0, 1, 4, 4)}) WHERE regexp_matches(replace(pattern, ' > ', ','), '^((1-URGENT|2-HIGH),)?F,((1-URGENT|2-HIGH),)?[FO]$')"
SETS_ELEMENT = f"SELECT * FROM ({mine_sets_sql(OP, 0.1, 0, 1, 3, 6)}) WHERE regexp_matches(pattern, '^([^>]*,)?F(,[^>]*)?( > ([^>]*,)?(1-URGENT|2-HIGH)(,[^>]*)?)? > ([^>]*,)?O(,[^>]*)?$')"
for _name in ("local", "levelwise", "two_pass", "prefix_tasks"):
    query(SETS_LINEAR, f"mine_regex_sets_linear_{_name}")(lambda spark, d, s=_name: result(mine(views.order_states(spark, d), 0.1, (0, 1), "[1-URGENT 2-HIGH]? F [1-URGENT 2-HIGH]? [F O]", strategy=s)))
    query(SETS_ELEMENT, f"mine_regex_sets_element_{_name}")(lambda spark, d, s=_name: result(mine(views.order_states(spark, d), 0.1, (0, 1), "F [1-URGENT 2-HIGH]? O", itemset_mode="element", strategy=s)))


@query(f"SELECT * FROM ({mine_sets_sql(OB, 0.2, 0, 0, 2, 2)}) WHERE pattern LIKE '%,%' OR n_elements = 2")
def mine_regex_sets_baskets(spark, d):
    """Any two items, in one basket or in neighbouring ones."""
    return result(mine(views.baskets(spark, d), 0.2, (0, 0), ". ."))


def gap_regex_sql(runs: dict[str, list[tuple[int, int | None]]], min_sup: float) -> str:
    """Patterns that are each mined under windows of their own for each place."""
    return " UNION ALL ".join("SELECT * FROM (" + mine_sql(EW, min_sup, max_len=len(w) + 1, per_place=w, keep=f"pattern = '{p}'") + ")" for p, w in runs.items())


@query(gap_regex_sql({" > ".join(["view"] * k + ["purchase"]): [(0, 0)] * (k - 1) + [(1, 2)] for k in (1, 2, 3)}, 0.02))
def mine_regex_gap(spark, d):
    """A run of variable length, and a window at the place behind it alone."""
    return result(mine(views.user_weeks(spark, d), 0.02, (0, 0), "view{1,3} <1,2> purchase"))


@query(gap_regex_sql({"click > view > purchase": [(0, 1), (1, 3)], "error > view > purchase": [(0, 1), (1, 3)], "click > view > purchase > error": [(0, 1), (1, 3), (2, None)], "error > view > purchase > error": [(0, 1), (1, 3), (2, None)]}, 0.01))
def mine_regex_gap_open(spark, d):
    return result(mine(views.user_weeks(spark, d), 0.01, (0, 1), "[click error] view <1,3> purchase (<2,*> error)?"))


STRATEGY_SQL = mine_sql(EW, 0.2, 0, 2, 4)
for _name in ("local", "levelwise", "two_pass", "prefix_tasks", "auto"):
    query(STRATEGY_SQL, f"strategy_{_name}")(lambda spark, d, s=_name: result(mine(views.user_weeks(spark, d), 0.2, (0, 2), strategy=s)))

PRUNE_SQL = mine_sql(EW, 0.05, 0, 1, 4, "regexp_matches(pattern, '^view( > (click|error))* > purchase$')")
PRUNES = {"none": Prune(regex="none"), "items": Prune(regex="items"), "legal": Prune(), "live": Prune(regex="live"), "live_bounded": Prune(regex="live_bounded"), "no_lists": Prune(lists=False), "single": Prune(count="single"), "pairs": Prune(pairs=True)}
for _name, _prune in PRUNES.items():
    query(PRUNE_SQL, f"prune_{_name}")(lambda spark, d, p=_prune: result(mine(views.user_weeks(spark, d), 0.05, (0, 1), "view [click error]* purchase", prune=p, max_len=4)))


TRACE_SQL = f"""
    WITH g AS ({mine_sql(EW, 0.0001, 0, 0, 2)}), f AS ({mine_sql(EW, 0.0001, 0, None, 2)}), t AS (SELECT {least(0.3, '(SELECT count(DISTINCT cid) FROM (' + EW + '))')} AS t)
    SELECT CASE WHEN coalesce(g.support_count, 0) >= t THEN 'kept' WHEN f.support_count >= t THEN 'gap' ELSE 'support' END AS verdict, count(*) AS nodes FROM t, f LEFT JOIN g USING (pattern) GROUP BY 1
"""


@query(TRACE_SQL)
def trace_counts(spark, d):
    """Verdicts on all nodes of up to two elements."""
    return search_counters(mine_trace(views.user_weeks(spark, d), 0.3, (0, 0), max_len=2))


@query()
def trace_regex(spark, d):
    return mine_trace(views.user_weeks(spark, d), 0.2, (0, 1), "view+ [click error]2 purchase")


# --- baselines -----------------------------------------------------------------------------------------------------------

CORE_SQL = mine_sql(EW, 0.3, 0, 2, 4)


@query(mine_sql(EW, 0.3, 0, None, 4))
def baseline_unconstrained(spark, d):
    return result(methods.mine_unconstrained(views.user_weeks(spark, d), 0.3, max_len=4))


@query(CORE_SQL)
def baseline_idlist(spark, d):
    return result(methods.baseline_idlist(views.user_weeks(spark, d), 0.3, GapWindow(0, 2), 4))


@query(CORE_SQL)
def baseline_levelwise(spark, d):
    return result(methods.baseline_levelwise(views.user_weeks(spark, d), 0.3, (0, 2), 4))


SLID = f"SELECT cid, pos, item FROM ({EW}) UNION SELECT cid, pos - 1, item FROM ({EW}) WHERE pos > 1"


@query(mine_sql(SLID, 0.3, 0, 0, 3))
def baseline_levelwise_slide(spark, d):
    return result(methods.baseline_levelwise(views.user_weeks(spark, d), 0.3, (0, 0), 3, slide=1))


@query(mine_sql(f"{EW} UNION ALL SELECT cid, pos, 'browse' FROM ({EW}) WHERE item IN ('view', 'click')", 0.3, 0, 1, 3))
def baseline_levelwise_taxonomy(spark, d):
    return result(methods.baseline_levelwise(views.user_weeks(spark, d), 0.3, (0, 1), 3, taxonomy={"view": ["browse"], "click": ["browse"]}))


@query(mine_sql(CR, 0.3))
def baseline_projection(spark, d):
    return result(methods.baseline_projection(views.roles(spark, d), 0.3, 5))


@query(mine_sql(EW, 0.2, 0, 2, 3, "regexp_matches(pattern, '^view > [a-z]+ > purchase$')"))
def baseline_filter_after(spark, d):
    return result(methods.mine_then_filter(views.user_weeks(spark, d), 0.2, (0, 2), "view . purchase", max_len=3))


@query(mine_sql(f"SELECT * FROM ({EW}) WHERE item <> 'error'", 0.3, 0, 2, 3, "regexp_matches(pattern, 'purchase')").replace("(SELECT count(DISTINCT cid) FROM s)", f"(SELECT count(DISTINCT cid) FROM ({EW}))"))
def baseline_item_constraints(spark, d):
    only = methods.ItemFilter(exclude=frozenset({"error"}), must_contain=frozenset({"purchase"}))
    return result(methods.mine_item_constraints(views.user_weeks(spark, d), 0.3, only, (0, 2), max_len=3))


@query(f"WITH p AS ({mine_sql(EW, 0.3, 0, 2, 3)}) SELECT a.pattern AS prefix, b.pattern, b.support_count, a.support_count AS prefix_count, round(b.support_count / a.support_count, 6) AS confidence FROM p b JOIN p a ON a.pattern = regexp_replace(b.pattern, ' > [^>]*$', '') WHERE b.n_elements > 1 AND b.support_count / a.support_count >= 0.6")
def baseline_rules(spark, d):
    rules = score.sequence_rules(mine(views.user_weeks(spark, d), 0.3, (0, 2), max_len=3), 0.6)
    return rules.select("prefix", "pattern", "support_count", "prefix_count", rounded("confidence").alias("confidence"))


# --- regions and features ------------------------------------------------------------------------------------------------

RUNS = f"""
    SELECT cid AS seq_id, run, region, min(pos) AS start, count(*) AS len, string_agg(residue, '' ORDER BY pos) AS items FROM (
        SELECT cid, pos, residue, label AS region, sum(starts) OVER (PARTITION BY cid ORDER BY pos) - 1 AS run FROM (
            SELECT *, CASE WHEN label IS NOT DISTINCT FROM lag(label) OVER (PARTITION BY cid ORDER BY pos) AND pos > 1 THEN 0 ELSE 1 END AS starts FROM ({LABELLED})
        )
    ) GROUP BY cid, run, region
"""


def region_rows(spark, d):
    return segment.segment_regions(views.labelled_events(spark, d))


@query(f"SELECT seq_id || '#' || run AS region_id, seq_id, region, start, len, items FROM ({RUNS})")
def region_runs(spark, d):
    r = region_rows(spark, d)
    return r.select("region_id", "seq_id", "region", F.col("start").cast("bigint").alias("start"), "len", F.array_join("items", "").alias("items"))


@query(f"SELECT region = 'h' AS inside, count(*) AS regions, CAST(sum(len) AS BIGINT) AS positions FROM ({RUNS}) GROUP BY 1")
def region_split(spark, d):
    own, other = segment.split_regions(region_rows(spark, d), "h")
    total = lambda df, inside: df.agg(F.count("*").alias("regions"), F.sum("len").alias("positions")).select(F.lit(inside).alias("inside"), "regions", "positions")
    return total(own, True).unionByName(total(other, False))


BROWSE = {"view": ["browse"], "click": ["browse"], "purchase": ["money", "rare"]}
PROPERTY_ROWS = "SELECT * FROM (VALUES ('view', 'browse'), ('click', 'browse'), ('purchase', 'money'), ('purchase', 'rare')) AS t(item, prop)"
for _mode, _rows in (("both", f"{EW} UNION ALL SELECT cid, pos, prop FROM ({EW}) JOIN ({PROPERTY_ROWS}) USING (item)"), ("residue", EW), ("property", f"SELECT cid, pos, prop AS item FROM ({EW}) LEFT JOIN ({PROPERTY_ROWS}) USING (item)")):
    query(f"SELECT cid, string_agg(items, ' > ' ORDER BY pos) AS sequence, count(*) AS n_pos FROM (SELECT cid, pos, coalesce(string_agg(DISTINCT item, ',' ORDER BY item), '') AS items FROM ({_rows}) GROUP BY cid, pos) GROUP BY cid", f"subst_{_mode}")(
        lambda spark, d, mode=_mode: seq_text(segment.substitute(views.user_weeks(spark, d), BROWSE, mode))
    )

VOWELS, CONSONANTS = properties.LETTER_CLASSES["vowel"], properties.LETTER_CLASSES["consonant"]


def words_by_region(spark, d, english: bool):
    """Letter sequences of English or of all other words, identical words as one with their weight."""
    words = views.letter_words(spark, d).where((F.col("lang") == "en") == english)
    return views.word_sequences(words)


def runs_sql(letters: str, english: bool, longest: int) -> str:
    side = "lang = 'en'" if english else "lang <> 'en'"
    return f"""
        WITH w AS ({WORDS}), k AS (SELECT unnest(range(1, {longest + 1})) AS k),
        c AS (SELECT k, sum(weight) FILTER ({side} AND regexp_matches(word, '[{letters}]{{' || k || '}}')) AS own, sum(weight) FILTER ({side}) AS own_all,
            sum(weight) FILTER (NOT ({side}) AND regexp_matches(word, '[{letters}]{{' || k || '}}')) AS other, sum(weight) FILTER (NOT ({side})) AS other_all FROM w, k GROUP BY k)
        SELECT CAST(k AS INTEGER) AS n_elements, CAST(own AS BIGINT) AS support_count, round(own / own_all, 6) AS support, round(other / other_all, 6) AS support_outside,
            round((own / own_all) / (other / other_all), 6) AS uniqueness FROM c WHERE own >= ceil(CAST(0.01 AS DECIMAL(9, 4)) * own_all)
    """


def run_uniqueness(spark, d, name: str, english: bool, longest: int):
    props = properties.of_letters(only=(name,))
    own, other = (segment.substitute(words_by_region(spark, d, e), props, "property") for e in (english, not english))
    found = mine(own, 0.01, GapWindow(0, 0), f"/{name}+", properties={}, max_len=longest)
    u = score.uniqueness(found, other, GapWindow(0, 0))
    return u.select(F.col("n_elements").cast("int").alias("n_elements"), "support_count", rounded("support").alias("support"), rounded("support_outside").alias("support_outside"), rounded("uniqueness").alias("uniqueness"))


@query(runs_sql(VOWELS, False, 8))
def run_uniqueness_vowel(spark, d):
    return run_uniqueness(spark, d, "vowel", False, 8)


@query(runs_sql(CONSONANTS, True, 8))
def run_uniqueness_consonant(spark, d):
    return run_uniqueness(spark, d, "consonant", True, 8)


@query(f"SELECT n_elements, round(uniqueness / (uniqueness + 1), 5) AS implied_precision FROM ({runs_sql(VOWELS, False, 8)})")
def run_precision_vowel(spark, d):
    """The precision that each uniqueness implies under equal priors; five implies 83 %."""
    u = run_uniqueness(spark, d, "vowel", False, 8)
    return u.select("n_elements", rounded(score.implied_precision(F.col("uniqueness")), 5).alias("implied_precision"))


def motif_sql(min_len: int, shape: str, english: bool, n: int) -> str:
    side = "lang = 'en'" if english else "lang <> 'en'"
    grams = " UNION ALL ".join(f"SELECT DISTINCT lang, word, weight, word[i:i + {k - 1}] AS g FROM (SELECT *, unnest(range(1, greatest(length(word) - {k - 1}, 0) + 1)) AS i FROM w)" for k in range(min_len, n + 1))
    return f"""
        WITH w AS ({WORDS}), t AS (SELECT sum(weight) FILTER ({side}) AS a, sum(weight) FILTER (NOT ({side})) AS b FROM w), g AS ({grams}),
        c AS (SELECT g, sum(weight) FILTER ({side}) AS own, coalesce(sum(weight) FILTER (NOT ({side})), 0) AS other FROM g WHERE regexp_full_match(g, '{shape}') GROUP BY g)
        SELECT array_to_string(string_split(g, ''), ' > ') AS pattern, CAST(own AS BIGINT) AS support_count, round(own / a, 6) AS support, round(other / b, 6) AS support_outside,
            CASE WHEN other > 0 THEN round((own / a) / (other / b), 6) END AS uniqueness, other = 0 AS exclusive FROM c, t WHERE own >= ceil(CAST(0.01 AS DECIMAL(9, 4)) * a)
    """


@query(motif_sql(3, f"[{CONSONANTS}]+[{VOWELS}]+[{CONSONANTS}]+", True, 4))
def motif_shape(spark, d):
    """Residue patterns of a consonant - vowel - consonant shape, by uniqueness to English words."""
    letters = properties.of_letters(only=("vowel", "consonant"))
    own, other = words_by_region(spark, d, True), words_by_region(spark, d, False)
    found = mine(own, 0.01, GapWindow(0, 0), "/consonant+ /vowel+ /consonant+", properties=letters, max_len=4)
    u = score.uniqueness(score.filter_features(found, min_len=3), other, GapWindow(0, 0))
    return u.select("pattern", "support_count", rounded("support").alias("support"), rounded("support_outside").alias("support_outside"), rounded("uniqueness").alias("uniqueness"), "exclusive")


def nines_sql() -> str:
    """Every word as a string of v and c, cut where a letter is neither; its stretches of nine."""
    spelled = f"regexp_replace(regexp_replace(regexp_replace(word, '[^{VOWELS}{CONSONANTS}]', '.', 'g'), '[{VOWELS}]', '1', 'g'), '[{CONSONANTS}]', '2', 'g')"
    return f"""
        WITH w AS (SELECT lang = 'en' AS en, {spelled} AS p, weight, row_number() OVER () AS id FROM ({WORDS}) WHERE length(word) >= 9 AND lang IS NOT NULL),
        t AS (SELECT sum(weight) FILTER (NOT en) AS a, sum(weight) FILTER (en) AS b FROM w),
        g AS (SELECT DISTINCT id, en, weight, p[i:i + 8] AS g FROM (SELECT *, unnest(range(1, length(p) - 7)) AS i FROM w)),
        c AS (SELECT g, sum(weight) FILTER (NOT en) AS own, coalesce(sum(weight) FILTER (en), 0) AS other FROM g WHERE regexp_full_match(g, '[12]{{9}}') GROUP BY g)
        SELECT array_to_string(list_transform(string_split(g, ''), lambda x: CASE x WHEN '1' THEN 'vowel' ELSE 'consonant' END), ' > ') AS pattern, CAST(own AS BIGINT) AS support_count, round(own / a, 6) AS support,
            CASE WHEN other > 0 THEN round((own / a) / (other / b), 6) END AS uniqueness FROM c, t WHERE own >= ceil(CAST(0.01 AS DECIMAL(9, 4)) * a)
        ORDER BY (own / a) / nullif(other / b, 0) DESC NULLS LAST, pattern LIMIT 10
    """


@query(nines_sql())
def property_nines(spark, d):
    """Any nine contiguous properties of longer words; the ten of highest uniqueness to non-English words."""
    props = properties.of_letters(only=("vowel", "consonant"))
    own, other = (segment.substitute(words_by_region(spark, d, e).where("n_pos >= 9"), props, "property") for e in (False, True))
    found = mine(own, 0.01, GapWindow(0, 0), "/prp9", property_items=("vowel", "consonant"), max_len=9)
    return score.filter_features(score.uniqueness(found, other, GapWindow(0, 0)), top=10, by="uniqueness").select("pattern", "support_count", rounded("support").alias("support"), rounded("uniqueness").alias("uniqueness"))


FOURS = mine_sets_sql(f"SELECT cid, pos, prop AS item FROM ({EW}) JOIN ({PROPERTY_ROWS}) USING (item)", 0.02, 0, 0, 4, 4).replace("(SELECT count(DISTINCT cid) FROM b)", f"(SELECT count(DISTINCT cid) FROM ({EW}))")


@query(f"SELECT * FROM ({FOURS}) WHERE len(string_split(replace(pattern, ' > ', ','), ',')) = 4")
def property_fours_weeks(spark, d):
    """Any four contiguous properties of a user's week; an event may carry two, which are read one after another."""
    weeks = segment.substitute(views.user_weeks(spark, d), BROWSE, "property")
    return result(mine(weeks, 0.02, (0, 0), "/prp4", property_items=("browse", "money", "rare")))


def _week_sides(spark, d):
    weeks = views.user_weeks(spark, d)
    inside = F.substring_index("cid", "-", 1).cast("int") % 2 == 0
    return weeks.where(inside), weeks.where(~inside)


EVEN, ODD = (f"SELECT * FROM ({EW}) WHERE CAST(split_part(cid, '-', 1) AS INTEGER) % 2 = {k}" for k in (0, 1))
SIDES_SQL = f"""
    WITH a AS ({mine_sql(EVEN, 0.2, 0, 1, 3)}), b AS ({mine_sql(ODD, 0.0001, 0, 1, 3)})
    SELECT a.pattern, a.n_elements, a.support_count, a.support, round(coalesce(b.support_count, 0) / (SELECT count(DISTINCT cid) FROM ({ODD})), 6) AS support_outside,
        CASE WHEN b.support_count > 0 THEN round((a.support_count / (SELECT count(DISTINCT cid) FROM ({EVEN}))) / (b.support_count / (SELECT count(DISTINCT cid) FROM ({ODD}))), 6) END AS uniqueness,
        coalesce(b.support_count, 0) = 0 AS exclusive FROM a LEFT JOIN b USING (pattern)
"""


def _unique(spark, d, **options):
    own, other = _week_sides(spark, d)
    u = score.uniqueness(mine(own, 0.2, (0, 1), max_len=3), other, (0, 1), **options)
    return result(u).join(u.select("pattern", rounded("support_outside").alias("support_outside"), rounded("uniqueness").alias("uniqueness"), "exclusive"), "pattern")


@query(SIDES_SQL)
def feature_uniqueness_exact(spark, d):
    return _unique(spark, d)


@query(f"""
    WITH a AS ({mine_sql(EVEN, 0.2, 0, 1, 3)}), b AS ({mine_sql(ODD, 0.01, 0, 1, 3)})
    SELECT a.pattern, a.n_elements, a.support_count, a.support, b.support AS support_outside,
        round((a.support_count / (SELECT count(DISTINCT cid) FROM ({EVEN}))) / (b.support_count / (SELECT count(DISTINCT cid) FROM ({ODD}))), 6) AS uniqueness,
        coalesce(b.support_count = 0, false) AS exclusive FROM a LEFT JOIN b USING (pattern)
""")
def feature_uniqueness_floored(spark, d):
    return _unique(spark, d, mode="floored", floor=0.01, max_len=3)


@query(mine_sql(EW, 0.0001, 0, 5, 3, "pattern IN ('view > click > purchase', 'view > purchase', 'error')"))
def feature_support(spark, d):
    return result(score.pattern_support(views.user_weeks(spark, d), ["view > click > purchase", "view > purchase", "error"], (0, 5)))


SETS_SQL = mine_sets_sql(f"{EW} UNION ALL SELECT cid, pos, prop FROM ({EW}) JOIN ({PROPERTY_ROWS}) USING (item)", 0.5, 0, 0, 2, 3)
APR_SQL = f"""
    SELECT *, round(CASE WHEN mixed = 0 THEN n_elements ELSE (n_elements - mixed) / mixed END, 6) AS apr FROM (
        SELECT *, CAST(len(list_filter(string_split(pattern, ' > '), lambda e: list_has_any(string_split(e, ','), ['browse', 'money', 'rare']))) AS INTEGER) AS mixed FROM ({SETS_SQL}))
"""


def _scored(spark, d):
    found = mine(segment.substitute(views.user_weeks(spark, d), BROWSE, "both"), 0.5, (0, 0), max_len=2, max_items=3)
    return score.score_features(found, 1.0, 0.5, 2.0, ("browse", "money", "rare"))


@query(f"SELECT pattern, n_elements, support_count, support, apr FROM ({APR_SQL})")
def feature_apr(spark, d):
    s = _scored(spark, d)
    return result(s).join(s.select("pattern", rounded("apr").alias("apr")), "pattern")


@query(f"SELECT pattern, round(n_elements + 0.5 * CASE WHEN mixed = 0 THEN n_elements ELSE (n_elements - mixed) / mixed END + 2 * support_count / (SELECT count(DISTINCT cid) FROM ({EW})), 6) AS score FROM ({APR_SQL})")
def feature_score(spark, d):
    return _scored(spark, d).select("pattern", rounded("score").alias("score"))


@query(f"SELECT * FROM ({mine_sql(EW, 0.2, 0, 2, 3, 'n >= 2')}) ORDER BY support_count DESC, pattern LIMIT 10")
def feature_top(spark, d):
    return result(score.filter_features(mine(views.user_weeks(spark, d), 0.2, (0, 2), max_len=3), min_len=2, top=10, by="support_count"))


@query(mine_sql(EW, 0.3, 0, 2, 3, "regexp_matches(pattern, '^view > (click|error)$')"))
def feature_regex_filter(spark, d):
    found = mine(views.user_weeks(spark, d), 0.3, (0, 2), max_len=3)
    return result(score.filter_features(found, min_sup=0.3, regex="view [click error]", alphabet=["click", "error", "purchase", "signup", "view"]))


@query(f"""
    SELECT pattern, round(percent_rank() OVER (ORDER BY n_elements), 6) AS rank_length, round(percent_rank() OVER (ORDER BY support), 6) AS rank_support, round(percent_rank() OVER (ORDER BY support_outside DESC), 6) AS rank_rarity FROM ({SIDES_SQL})
""")
def feature_rank(spark, d):
    own, other = _week_sides(spark, d)
    u = score.uniqueness(mine(own, 0.2, (0, 1), max_len=3), other, (0, 1))
    ranked = score.rank_features(u.withColumns({"support": rounded("support"), "support_outside": rounded("support_outside")}), ("length", "support", "rarity"))
    return ranked.select("pattern", *[rounded(f"rank_{k}").alias(f"rank_{k}") for k in ("length", "support", "rarity")])


@query()
def feature_pipeline_bands(spark, d):
    """All three phases on value-band runs of events."""
    from gapseq.features.pipeline import feature_pipeline

    found = feature_pipeline(views.labelled_events(spark, d), "h", {"C": ["browse"], "V": ["browse"]}, "both", 0.02, (0, 1), min_len=2, max_len=3)
    return found.select("pattern", "support_count", rounded("score").alias("score"), rounded("uniqueness").alias("uniqueness"), rounded("promise").alias("promise"))


MATRIX = ["view > purchase", "view > click > purchase"]


@query(f"SELECT cid, 'view > purchase' AS feature, 1 AS value FROM ({EW}) a JOIN ({EW}) b USING (cid) WHERE a.item = 'view' AND b.item = 'purchase' AND b.pos - a.pos IN (1, 2) GROUP BY cid UNION ALL SELECT cid, 'view > click > purchase', 1 FROM ({EW}) a JOIN ({EW}) b USING (cid) JOIN ({EW}) c USING (cid) WHERE a.item = 'view' AND b.item = 'click' AND c.item = 'purchase' AND b.pos - a.pos IN (1, 2) AND c.pos - b.pos IN (1, 2) GROUP BY cid")
def feature_matrix(spark, d):
    return loglinear.feature_matrix(views.user_weeks(spark, d), MATRIX, (0, 1)).select("cid", "feature", "value")


@query(f"""
    WITH s AS ({EW}), h AS (SELECT a.cid, 1 AS f, a.pos AS p, b.pos AS q, NULL AS r FROM s a JOIN s b USING (cid) WHERE a.item = 'view' AND b.item = 'purchase' AND b.pos - a.pos IN (1, 2)
        UNION ALL SELECT a.cid, 2, a.pos, b.pos, c.pos FROM s a JOIN s b USING (cid) JOIN s c USING (cid) WHERE a.item = 'view' AND b.item = 'click' AND c.item = 'purchase' AND b.pos - a.pos IN (1, 2) AND c.pos - b.pos IN (1, 2))
    SELECT DISTINCT cid, CAST(unnest([p, q, r]) AS INTEGER) AS pos, CASE f WHEN 1 THEN 'view > purchase' ELSE 'view > click > purchase' END AS feature FROM h QUALIFY pos IS NOT NULL
""".replace(" QUALIFY pos IS NOT NULL", ""))
def feature_matrix_positions(spark, d):
    m = loglinear.feature_matrix(views.user_weeks(spark, d), MATRIX, (0, 1), level="position").select("cid", "pos", "feature")
    return m


ORACLES["feature_matrix_positions"] = f"SELECT * FROM ({ORACLES['feature_matrix_positions']}) WHERE pos IS NOT NULL"

DOC_FEATURES = {"caps": r"[A-Z]{4,}", "marks": r"[$%&#*]{3}", "bars": r" \| "}


def _doc_rows(spark, d):
    text = F.coalesce("text", F.lit(""))
    found = load(spark, d, "documents").select("doc_id", *[text.rlike(p).cast("int").alias(k) for k, p in DOC_FEATURES.items()])
    return found.join(load(spark, d, "labels"), "doc_id")


DOC_SQL = "SELECT doc_id, quality, " + ", ".join(f"CAST(regexp_matches(coalesce(text, ''), '{p}') AS INTEGER) AS {k}" for k, p in DOC_FEATURES.items()) + " FROM documents JOIN labels USING (doc_id)"


@query(f"SELECT doc_id, round(1 / (1 + exp(-(2.0 - 3.0 * caps - 2.5 * marks - 2.0 * bars))), 6) AS proba FROM ({DOC_SQL})")
def loglinear_proba(spark, d):
    return loglinear.loglinear_proba(_doc_rows(spark, d), list(DOC_FEATURES), [-3.0, -2.5, -2.0], 2.0).select("doc_id", rounded("proba").alias("proba"))


@query(f"SELECT count(*) AS n, round(avg(hit), 6) AS accuracy, round((avg(hit) FILTER (quality = 1) + avg(hit) FILTER (quality = 0)) / 2, 6) AS balanced, round(greatest(avg(quality), 1 - avg(quality)), 6) AS majority FROM (SELECT quality, CAST((1 / (1 + exp(-(2.0 - 3.0 * caps - 2.5 * marks - 2.0 * bars))) >= 0.5) = (quality = 1) AS INTEGER) AS hit FROM ({DOC_SQL}))")
def accuracy_quality(spark, d):
    p = loglinear.loglinear_proba(_doc_rows(spark, d), list(DOC_FEATURES), [-3.0, -2.5, -2.0], 2.0)
    a = loglinear.per_position_accuracy(p, (F.col("proba") >= 0.5).cast("int"), F.col("quality"))
    return a.select("n", *[rounded(c).alias(c) for c in ("accuracy", "balanced", "majority")])


@query()
def loglinear_fitted(spark, d):
    """Weights fitted on documents of even id, accuracy on the others."""
    rows = _doc_rows(spark, d)
    weights, bias = loglinear.fit_loglinear(rows.where("doc_id % 2 = 0"), list(DOC_FEATURES), "quality")
    p = loglinear.loglinear_proba(rows.where("doc_id % 2 = 1"), list(DOC_FEATURES), weights, bias)
    return loglinear.per_position_accuracy(p, (F.col("proba") >= 0.5).cast("int"), F.col("quality"))


@query()
def predict_positions(spark, d):
    """Features to prediction: patterns that are specific to runs of the label h become columns of positions, a log-linear model is fitted on users of even
    id, and its labels are compared with those of the others, position by position."""
    positions = views.labelled_events(spark, d)
    own, other = (segment.as_sequences(x) for x in segment.split_regions(segment.segment_regions(positions), "h"))
    found = score.uniqueness(mine(own, 0.02, (0, 0), max_len=3), other, (0, 0))
    best = score.filter_features(found.where("uniqueness is not null and support_outside > 0"), top=6, by="uniqueness").select("elements").collect()
    names = {to_text(r.elements): f"f{k}" for k, r in enumerate(best)}
    residues = model.to_sequences(positions.select(F.col("seq_id").alias("cid"), F.col("pos").alias("tid"), F.array("residue").alias("items")))
    matrix = loglinear.feature_matrix(residues, [r.elements for r in best], (0, 0), level="position")
    columns = matrix.groupBy(F.col("cid").alias("seq_id"), "pos").agg(*[F.max((F.col("feature") == text).cast("int")).alias(c) for text, c in names.items()])
    rows = positions.join(columns, ["seq_id", "pos"], "left").na.fill(0, list(names.values())).withColumn("truth", (F.col("label") == "h").cast("int"))
    even = F.col("seq_id").cast("bigint") % 2 == 0
    weights, bias = loglinear.fit_loglinear(rows.where(even), list(names.values()), "truth")
    p = loglinear.loglinear_proba(rows.where(~even), list(names.values()), weights, bias)
    return loglinear.per_position_accuracy(p, (F.col("proba") >= F.lit(0.5)).cast("int"), F.col("truth"))


def lse(a: str, b: str) -> str:
    return f"(greatest({a}, {b}) + ln(1 + exp(-abs(({a}) - ({b})))))"


@query(f"""
    WITH RECURSIVE s AS (SELECT CAST(user_id AS VARCHAR) AS cid, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS tid, CASE WHEN event_type = 'purchase' THEN 1.0::DOUBLE ELSE -1.0::DOUBLE END AS w, count(*) OVER (PARTITION BY user_id) AS n FROM events),
    f AS (SELECT cid, tid, 0.0::DOUBLE AS f0, w AS f1 FROM s WHERE tid = 1
        UNION ALL SELECT s.cid, s.tid, {lse('f0 + 1.5', 'f1')}, s.w + {lse('f0', 'f1 + 1.5')} FROM f JOIN s ON s.cid = f.cid AND s.tid = f.tid + 1),
    b AS (SELECT cid, tid, 0.0::DOUBLE AS b0, 0.0::DOUBLE AS b1 FROM s WHERE tid = n
        UNION ALL SELECT s.cid, s.tid - 1, {lse('b0 + 1.5', 's.w + b1')}, {lse('b0', 's.w + b1 + 1.5')} FROM b JOIN s ON s.cid = b.cid AND s.tid = b.tid WHERE s.tid > 1)
    SELECT cid, CAST(tid AS INTEGER) AS tid, round(1 / (1 + exp(f0 + b0 - f1 - b1)), 6) AS proba FROM f JOIN b USING (cid, tid)
""")
def chain_marginals(spark, d):
    """Per-position marginals of a two-label chain over event values."""
    e = views.event_transactions(spark, d, "user").select("cid", "tid", (F.array_contains("items", "purchase").cast("double") * 2 - 1).alias("w"))
    return loglinear.chain_proba(e, "cid", "tid", "w", 1.5).select("cid", "tid", rounded("proba").alias("proba"))


# --- structure queries ---------------------------------------------------------------------------------------------------

STRUCTURE = {"label": "<l 3 5><? 0 *><h 4 4>", "mixed": "<h 3 8><? 0 *><E 2 3>", "gap_bounded": "<h 2 4><? 0 3><P 2 3>", "gap_open": "<h 2 3><? 0 *><P 3 3><e 2 4>", "outside": "<? 3 *><h 2 *><? 1 2><P 2 3><? 5 *>"}
PAIRS = f"SELECT cid, string_agg(residue || label, '' ORDER BY pos) AS pairs FROM ({LABELLED}) GROUP BY cid"


def structure_sql(text: str) -> str:
    return f"SELECT cid FROM ({PAIRS}) WHERE regexp_matches(pairs, '{structure.regex_text(structure.of(text))}')"


ENGINES = {
    "automaton": lambda pos, q: structure.by_automaton(structure.labelled_db(pos), q),
    "mine": lambda pos, q: structure.by_mining(structure.labelled_db(pos), q),
    "regex": structure.by_regex,
    "segments": structure.by_segments,
}
for _name, _text in STRUCTURE.items():
    query(structure_sql(_text), f"query_{_name}")(lambda spark, d, q=_text: structure.by_automaton(structure.labelled_db(views.labelled_events(spark, d)), q))
for _name, _engine in ENGINES.items():
    query(structure_sql(STRUCTURE["gap_bounded"]), f"query_engine_{_name}")(lambda spark, d, e=_engine: e(views.labelled_events(spark, d), STRUCTURE["gap_bounded"]))


@query(" UNION ALL ".join(f"SELECT '{k}' AS query, cid FROM ({structure_sql(v)})" for k, v in STRUCTURE.items()))
def query_batch(spark, d):
    return structure.query_many(structure.labelled_db(views.labelled_events(spark, d)), STRUCTURE)


RUN_SQL = f"SELECT cid, sym, min(pos) AS a, max(pos) AS b FROM (SELECT *, pos - row_number() OVER (PARTITION BY cid, sym ORDER BY pos) AS island FROM (SELECT cid, pos, unnest([residue, label]) AS sym FROM ({LABELLED}))) GROUP BY cid, sym, island"


@query(f"SELECT DISTINCT x.cid FROM ({RUN_SQL}) x JOIN ({RUN_SQL}) y USING (cid) WHERE x.sym = 'h' AND x.b - x.a + 1 BETWEEN 2 AND 4 AND y.sym = 'P' AND y.b - y.a + 1 BETWEEN 2 AND 3 AND y.a - x.b - 1 BETWEEN 0 AND 3")
def query_maximal(spark, d):
    return structure.by_automaton(structure.labelled_db(views.labelled_events(spark, d)), STRUCTURE["gap_bounded"], maximal=True)


@query(ORACLES["query_maximal"])
def query_maximal_segments(spark, d):
    return structure.by_segments(views.labelled_events(spark, d), STRUCTURE["gap_bounded"], maximal=True)


@query(f"SELECT p.cid, CAST(k AS INTEGER) AS \"end\" FROM ({PAIRS}) p, range(1, 200) AS t(k) WHERE 2 * k <= length(pairs) AND regexp_matches(pairs[1:2 * k], '{structure.regex_text(structure.of(STRUCTURE['gap_bounded']))}$')")
def query_positions(spark, d):
    return structure.query_positions(structure.labelled_db(views.labelled_events(spark, d)), STRUCTURE["gap_bounded"])


#: Each string that the query accepts, as a query of its own.
SPELLED = {" > ".join(["h"] * i + ["P"] * j): f"<h {i} {i}><? 0 3><P {j} {j}>" for i in (2, 3, 4) for j in (2, 3)}
SPELLED_SQL = " UNION ALL ".join(f"SELECT '{p}' AS pattern, count(*) AS support_count FROM ({structure_sql(q)}) HAVING count(*) > 0" for p, q in SPELLED.items())


@query(SPELLED_SQL)
def query_patterns(spark, d):
    found = structure.query_patterns(structure.labelled_db(views.labelled_events(spark, d)), STRUCTURE["gap_bounded"])
    return found.groupBy("pattern").agg(F.countDistinct("cid").alias("support_count"))


for _name in ("auto", "two_pass", "prefix_tasks"):
    query(SPELLED_SQL, f"query_supports_{_name}")(
        lambda spark, d, s=_name: structure.query_supports(structure.labelled_db(views.labelled_events(spark, d)), STRUCTURE["gap_bounded"], strategy=s).select("pattern", "support_count")
    )


# --- measures and curves -------------------------------------------------------------------------------------------------


def memory_sql(setting: str, rows: str, mined: str, operations: str) -> str:
    return f"SELECT '{setting}' AS setting, round(positions * (items + patterns) / 8, 3) AS bytes, {operations} AS operations FROM (SELECT count(*) AS positions, count(DISTINCT item) AS items FROM ({rows})), (SELECT count(*) AS patterns FROM ({mined}))"


@query(f"{memory_sql('features', EW, CORE_SQL, 'CAST(NULL AS DOUBLE)')} UNION ALL {memory_sql('query', EU, mine_sql(EU, 0.9, 0, 1, 3), 'CAST(positions * patterns AS DOUBLE)')}")
def memory_estimate(spark, d):
    """The model on weeks with their frequent patterns, and on whole users with those that a query scans."""
    out = None
    for setting, view, min_sup, gaps, max_len in (("features", views.user_weeks, 0.3, (0, 2), 4), ("query", views.user_events, 0.9, (0, 1), 3)):
        seqs = written(view(spark, d), "sequences")
        size = seqs.agg(F.count("*").alias("sequences"), F.avg("n_pos").alias("positions"))
        items = model.item_counts(seqs).agg(F.count("*").alias("items"))
        one = size.crossJoin(items).crossJoin(cost.output_size(mine(seqs, min_sup, gaps, max_len=max_len)))
        known = [F.col(c) for c in ("sequences", "positions", "items", "patterns")]
        operations = F.round(cost.query_cost(known[0], known[1], known[3]), 3) if setting == "query" else F.lit(None)
        row = one.select(F.lit(setting).alias("setting"), rounded(cost.memory_estimate(*known)["total"], 3).alias("bytes"), operations.cast("double").alias("operations"))
        out = row if out is None else out.unionByName(row)
    return out


@query(f"SELECT count(*) AS sequences, round(avg(n), 6) AS mean_positions, sum(n) * 5 / 8 AS model_bytes, CAST(sum((n + 62) // 63) * 5 * 8 AS BIGINT) AS word_bytes FROM (SELECT cid, count(*) AS n FROM ({EU}) GROUP BY cid)")
def memory_actual(spark, d):
    return cost.word_bytes(views.user_events(spark, d), 5).withColumn("mean_positions", rounded("mean_positions"))


def curve(spark, d, settings: list[tuple[str, float, tuple]], max_len: int | None = None, view=views.user_weeks):
    """Output sizes. Each window is mined once, at its lowest threshold; higher ones count the finds that reach them."""
    seqs = written(view(spark, d), "sequences")
    total = model.total_weight(seqs)
    out = None
    for window in dict.fromkeys(w for _, _, w in settings):
        own = [(n, model.threshold_of(s, total)) for n, s, w in settings if w == window]
        found = mine(seqs, min(t for _, t in own), window, max_len=max_len)
        sizes = found.agg(*[F.count_if(F.col("support_count") >= t).alias(n) for n, t in own])
        row = sizes.select(F.inline(F.array(*[F.struct(F.lit(n).alias("setting"), F.col(f"`{n}`").alias("patterns")) for n, _ in own])))
        out = row if out is None else out.unionByName(row)
    return out


def curve_sql(settings: list[tuple[str, float, tuple]], max_len: int = 5, rows: str = EW, sets: bool = False) -> str:
    mined = (lambda s, w: mine_sets_sql(rows, s, *w, max_len)) if sets else (lambda s, w: mine_sql(rows, s, *w, max_len))
    return " UNION ALL ".join(f"SELECT '{n}' AS setting, count(*) AS patterns FROM ({mined(s, w)})" for n, s, w in settings)


MAXGAP = [(f"maxgap {g}", 0.2, (0, g)) for g in (0, 1, 2, 3, 4, 5, 6, 8, 10, 12)] + [("maxgap none", 0.2, (0, None))]
MINGAP = [(f"mingap {g}", 0.2, (g, None)) for g in range(6)]
MINSUP = [(f"minsup {s} maxgap {g}", s, (0, g)) for s in (0.05, 0.1, 0.2, 0.3, 0.4, 0.5) for g in (0, 1, 2, 3, 4, 5, None)]
BASKET_GAPS = [(f"minsup {s} maxgap {g}", s, (0, g)) for s in (0.2, 0.3, 0.4) for g in (0, 1, 2)]
USER_GAPS = [(f"mingap {g}", 0.9, (g, g + 1)) for g in range(4)]


@query(curve_sql(MAXGAP))
def curve_maxgap_output(spark, d):
    return curve(spark, d, MAXGAP)


@query(curve_sql(MINGAP))
def curve_mingap_output(spark, d):
    return curve(spark, d, MINGAP)


@query(curve_sql(MINSUP, 4))
def curve_minsup_output(spark, d):
    return curve(spark, d, MINSUP, 4)


@query()
def curve_minsup_output_all(spark, d):
    """Output sizes with patterns of every length; the SQL of curve_minsup_output counts up to four elements."""
    return curve(spark, d, MINSUP)


@query(f"WITH c AS ({curve_sql(MAXGAP)}) SELECT setting, patterns, round(1 - patterns / max(patterns) OVER (), 6) AS removed FROM c")
def curve_reduction(spark, d):
    return score.reduction(curve(spark, d, MAXGAP), "setting", "patterns").select("setting", "patterns", rounded("removed").alias("removed"))


@query(curve_sql(BASKET_GAPS, 2, OB, True))
def curve_baskets(spark, d):
    """Sets of items: sizes by threshold and maximum gap, patterns of up to two elements."""
    return curve(spark, d, BASKET_GAPS, 2, views.baskets)


@query(curve_sql(USER_GAPS, 3, EU))
def curve_users(spark, d):
    """Whole users, sequences of any length: sizes by minimum gap, patterns of up to three elements."""
    return curve(spark, d, USER_GAPS, 3, views.user_events)


@query()
def curve_runtime_minsup(spark, d):
    """Seconds and patterns by threshold and maximum gap, each setting mined on its own."""
    weeks = written(views.user_weeks(spark, d), "sequences")
    rows = []
    for name, s, w in MINSUP:
        began = time.perf_counter()
        n = mine(weeks, s, w, max_len=5).count()
        rows.append((name, float(s), w[1], time.perf_counter() - began, n))
    return spark.createDataFrame(rows, "setting string, min_sup double, max_gap int, seconds double, patterns bigint")


@query()
def prune_counters(spark, d):
    """Nodes by verdict under each prune, on single items and on sets: what a prune saves; its results are those of prune_*."""
    out = None
    for view, regex, gaps in ((views.user_weeks, "view [click error]* purchase", (0, 1)), (views.order_states, "[1-URGENT 2-HIGH]? F [1-URGENT 2-HIGH]? O", (0, 1))):
        row = prune_counts(view(spark, d), 0.1, gaps, regex, PRUNES, max_len=4, max_items=4).select(F.lit(view.__name__).alias("view"), "prune", "verdict", "nodes")
        out = row if out is None else out.unionByName(row)
    return out


SIZES = (25, 50, 75, 100)
PART = "CAST(split_part(cid, '-', 1) AS BIGINT) * 37 % 100"


@query(" UNION ALL ".join(f"SELECT {p} AS share, (SELECT count(DISTINCT cid) FROM ({EW}) WHERE {PART} < {p}) AS sequences, count(*) AS patterns FROM ({mine_sql(f'SELECT * FROM ({EW}) WHERE {PART} < {p}', 0.2, 0, 2, 5)})" for p in SIZES))
def curve_size_output(spark, d):
    weeks = written(views.user_weeks(spark, d), "sequences")
    out = None
    for p in SIZES:
        own = weeks.where((F.substring_index("cid", "-", 1).cast("bigint") * 37) % 100 < p)
        row = cost.output_size(mine(own, 0.2, (0, 2))).select(F.lit(p).alias("share"), F.lit(own.count()).cast("bigint").alias("sequences"), "patterns")
        out = row if out is None else out.unionByName(row)
    return out


@query()
def curve_runtime(spark, d):
    """Seconds by share of the input and window, with the slope and fit of seconds over sequences."""
    weeks = written(views.user_weeks(spark, d), "sequences")
    rows = []
    for p in SIZES:
        own = weeks.where((F.substring_index("cid", "-", 1).cast("bigint") * 37) % 100 < p)
        n = own.count()
        for name, w in (("maxgap 0", (0, 0)), ("maxgap 2", (0, 2)), ("none", (0, None))):
            rows.append(F.struct(F.lit(name).alias("window"), F.lit(n).alias("sequences"), F.lit(cost.measure_runtime(lambda own=own, w=w: mine(own, 0.2, w))).alias("seconds")))
    points = spark.range(1).select(F.inline(F.array(*rows)))
    return cost.linear_fit(points, "sequences", "seconds", ["window"])
