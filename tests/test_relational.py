"""Joins and user-defined functions."""

from pyspark.sql import functions as F

from kshell.operators import relational
from kshell.operators.construct import coreness_of, degrees
from kshell.plans.ship import ship
from kshell.sources.tables import rate_stream


def test_asof(spark):
    left = spark.sql("SELECT * FROM VALUES (1, 'a', timestamp'2024-01-01 10:00:00'), (2, 'a', timestamp'2024-01-03 00:00:00'), (3, 'b', timestamp'2024-01-01 00:00:00'), (4, 'a', timestamp'2023-12-31 00:00:00') AS t(i, k, ts)")
    right = spark.sql("SELECT * FROM VALUES ('a', timestamp'2024-01-01 09:00:00', 5), ('a', timestamp'2024-01-01 10:00:00', 6), ('a', timestamp'2024-01-01 10:00:00', 7), ('b', timestamp'2024-01-02 00:00:00', 9) AS t(k, ts, v)")
    for seconds in (60, 3600, 86_400 * 400):
        got = relational.asof_join(left, right, "k", "ts", "v", seconds=seconds)
        assert {r["i"]: r["asof_v"] for r in got.collect()} == {1: 7, 2: 7, 3: None, 4: None}


def test_interval_join(spark):
    a = spark.sql("SELECT 1 AS k, timestamp'2024-01-01 00:00:00' AS ta UNION ALL SELECT 2, timestamp'2024-01-01 00:00:00'")
    b = spark.sql("SELECT 1 AS k, timestamp'2024-01-01 00:05:00' AS tb UNION ALL SELECT 2, timestamp'2024-01-01 01:00:00'")
    assert relational.interval_join(a, b, "k", "ta", "tb", "10 MINUTES").count() == 1
    streamed = relational.interval_join(rate_stream(spark).selectExpr("u as k", "ts as ta"), rate_stream(spark).selectExpr("u as k", "ts as tb"), "k", "ta", "tb", "10 MINUTES", watermark="1 hour")
    assert streamed.isStreaming


def test_functions(spark):
    ship(spark)
    df = spark.createDataFrame([("a", 3), ("a", 3), ("a", 1), ("b", 9)], "k string, x bigint")
    assert {r["k"]: r["h"] for r in df.groupBy("k").agg(relational.h_index("x").alias("h")).collect()} == {"a": 2, "b": 1}
    got = spark.range(1).select(relational.level_from_counts(F.array(F.lit(5), F.lit(2)), F.array(F.lit(4), F.lit(3))).alias("x")).first()["x"]
    assert got == 1
    relational.register_vertex_ops(spark)
    assert {tuple(r) for r in spark.sql("SELECT * FROM vertex_ops('D', 5, array(2L, 9L))").collect()} == {("D", 2, 5), ("D", 5, 9)}


def test_h_index_rounds_reach_coreness(spark):
    pairs = [(1, 2), (2, 3), (1, 3), (3, 4), (4, 5)]
    edges = spark.createDataFrame([*pairs, *[(b, a) for a, b in pairs]], "src bigint, dst bigint")
    now = degrees(edges).selectExpr("id", "deg as x")
    for _ in range(4):
        far = edges.join(now.withColumnRenamed("id", "dst"), "dst")
        now = far.groupBy(F.col("src").alias("id")).agg(relational.h_index("x").alias("x"))
    assert {r["id"]: r["x"] for r in now.collect()} == coreness_of(pairs)
