import duckdb
import pytest

import __spark_entry__
from gapseq import surface, workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: A query of each kind; the driver compares all of them.
CHECKED = ["mine_gap_1_3", "mine_baskets", "mine_regex_option", "strategy_two_pass", "baseline_idlist", "feature_uniqueness_exact", "query_engine_segments", "query_positions", "curve_mingap_output", "join_asof", "stream_windowed_counts", "udf_contains_pattern", "region_runs"]


def test_names_match():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() > 0


def text(rows):
    return sorted(str(tuple(round(x, 9) if isinstance(x, float) else str(x) if hasattr(x, "isoformat") else x for x in r)) for r in rows)


@pytest.mark.parametrize("name", CHECKED)
def test_against_sql(spark, sf, name):
    queries, oracles = workloads.QUERIES | surface.QUERIES, workloads.ORACLES | surface.ORACLES
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = queries[name](spark, sf)
    columns = sorted(df.columns)
    cursor = con.execute(oracles[name])
    names = [x[0] for x in cursor.description]
    assert sorted(names) == columns
    want = [tuple(r[names.index(c)] for c in columns) for r in cursor.fetchall()]
    assert text(tuple(r[c] for c in columns) for r in df.collect()) == text(want)


#: Queries that made their rows up once.
ON_TABLES = [f"worked_example_{w}" for w in ("free", "contig", "maxgap1", "gap_1_1", "mingap1", "regex")] + ["memory_estimate"]


@pytest.mark.parametrize("name", ON_TABLES)
def test_rows_come_from_a_given_table(spark, sf, name, tmp_path):
    assert "FROM events" in workloads.ORACLES[name]
    test_against_sql(spark, sf, name)
    # Half of the table gives other rows.
    spark.read.parquet(f"{sf}/events.parquet").where("user_id % 2 = 0").write.parquet(str(tmp_path / "events.parquet"))
    assert text(workloads.QUERIES[name](spark, str(tmp_path)).collect()) != text(workloads.QUERIES[name](spark, sf).collect())
