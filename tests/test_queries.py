"""Registered queries against their SQL on a small scale."""

import sys
from pathlib import Path

import pytest

SF = Path("/root/testdata/sf0.001")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FAST = ["edges_term_conv", "edges_user_coact", "edges_page_path", "topic_many_edge_counts", "ks_by_share", "core_single_term", "core_nested_term", "core_many_topics", "coreness_user_prop", "qualified_counts_term", "moving_term", "batch_moving_term", "counters_after_insert_term", "counters_after_rounds_term", "many_topics_kept_fresh", "net_updates", "late_events", "certificate_term", "influencers_term", "geo_rollup", "engagement_tiers", "evolution_diff", "stream_replay_user_coact", "stream_moving_user_coact", "word_ranks", "keyword_maps"]

pytestmark = pytest.mark.skipif(not SF.exists(), reason="needs the given tables")


@pytest.fixture(scope="module")
def duck():
    import duckdb

    c = duckdb.connect()
    c.sql("SET TimeZone = 'UTC'")
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", FAST)
def test_equals_sql(spark, duck, name):
    from kshell import queries
    from kshell.plans.ship import ship

    ship(spark)
    got = queries.QUERIES[name](spark, str(SF)).toArrow()  # noqa: F841
    duck.register("got", got)
    duck.sql(f"CREATE OR REPLACE TABLE want AS {queries.SQL[name]}")
    columns = ", ".join(f'"{c}"' for c in sorted(got.column_names))
    for a, b in (("want", "got"), ("got", "want")):
        assert duck.sql(f"SELECT count(*) FROM (SELECT {columns} FROM {a} EXCEPT ALL SELECT {columns} FROM {b})").fetchall() == [(0,)]


def test_entry_without_llm(monkeypatch):
    import importlib

    import __spark_entry__

    for name in [m for m in sys.modules if m.startswith("kshell.llm") or m == "corpus_pipeline"]:
        monkeypatch.delitem(sys.modules, name)
    monkeypatch.setitem(sys.modules, "kshell.llm", None)
    monkeypatch.setitem(sys.modules, "corpus_pipeline", None)
    import kshell

    monkeypatch.delattr(kshell, "llm", raising=False)
    entry = importlib.reload(__spark_entry__)
    assert not any(q.startswith("op") or q == "pipeline" for q in entry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())
    monkeypatch.undo()
    importlib.reload(__spark_entry__)


def test_plans(spark):
    """No product, no Python in rounds, and the filter and the columns reach the scan."""
    from kshell.operators import graphs
    from kshell.operators.construct import reach_counts
    from kshell.sources.tables import load_table

    def plan(df):
        return df._jdf.queryExecution().executedPlan().toString()

    edges = spark.createDataFrame([(1, 2)], "src bigint, dst bigint")
    levels = spark.createDataFrame([(1, 1)], "id bigint, level int")
    text = plan(reach_counts(edges, levels, 3))
    assert "Cartesian" not in text and "Python" not in text
    topic = graphs.project_topic(load_table(spark, str(SF), "lineitem"), "l_returnflag = 'R'", ["l_orderkey", "l_partkey"])
    text = plan(topic)
    assert "EqualTo(l_returnflag,R)" in text and "l_comment" not in text and "l_shipdate" not in text
