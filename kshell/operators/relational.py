"""Relational operators around the views: as-of and interval joins, user-defined functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType
from pyspark.sql.window import Window

from kshell.functions.text import words


def asof_join(left: DataFrame, right: DataFrame, key: str, ts: str, value: str, *, seconds: int = 86_400) -> DataFrame:
    """``left`` with the latest ``value`` of ``right`` of the same ``key`` not after ``ts`` (at equal times the
    greatest value). Rows meet in buckets of ``seconds``, so one key's rows spread over tasks; what came
    before a bucket is carried over by one row a key and bucket."""
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    bucket = F.floor(F.col("_t") / (seconds * 1_000_000))
    r = right.select(F.col(key).alias("_k"), micros(ts).alias("_t"), F.col(value).alias("_v")).withColumn("_b", bucket)
    l = left.withColumn("_t", micros(ts)).withColumn("_b", bucket).withColumn("_k", F.col(key))  # noqa: E741
    tops = r.groupBy("_k", "_b").agg(F.max(F.struct("_t", "_v")).alias("_top"))
    marks = tops.unionByName(l.select("_k", "_b").distinct().withColumn("_top", F.lit(None).cast(tops.schema["_top"].dataType)))
    marks = marks.groupBy("_k", "_b").agg(F.max("_top").alias("_top"))
    before = F.last("_top", ignorenulls=True).over(Window.partitionBy("_k").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1))
    carried = marks.select("_k", "_b", before.alias("_before"))
    both = l.select(*left.columns, "_k", "_b", "_t", F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v")).unionByName(r.withColumn("_side", F.lit(0)), allowMissingColumns=True)
    seen = F.max(F.when(F.col("_side") == 0, F.struct("_t", "_v"))).over(Window.partitionBy("_k", "_b").orderBy("_t").rangeBetween(Window.unboundedPreceding, 0))
    out = both.withColumn("_seen", seen).where("_side = 1").join(carried, ["_k", "_b"], "left")
    return out.select(*left.columns, F.coalesce("_seen", "_before")["_v"].alias(f"asof_{value}"))


def interval_join(left: DataFrame, right: DataFrame, key: str, left_ts: str, right_ts: str, within: str, *, watermark: str | None = None) -> DataFrame:
    """Rows of two streams (or tables) of one key whose times are at most ``within`` apart; watermarks bound the state."""
    if watermark:
        left, right = left.withWatermark(left_ts, watermark), right.withWatermark(right_ts, watermark)
    a, b = left.alias("a"), right.alias("b")
    near = F.expr(f"a.{key} = b.{key} AND b.{right_ts} BETWEEN a.{left_ts} - INTERVAL {within} AND a.{left_ts} + INTERVAL {within}")
    return a.join(b, near)


def word_counts(df: DataFrame, key: str, text_col: str = "text") -> DataFrame:
    """(key, word, n): how often each word stands in the texts of a key."""
    return df.select(key, F.explode(words(F.col(text_col))).alias("word")).groupBy(key, "word").agg(F.count(F.lit(1)).alias("n"))


def ranked(df: DataFrame, key: str, value: str, tie: str, n: int) -> DataFrame:
    """The first ``n`` rows of each key by ``value``, equal ones by ``tie``: place, rank and dense rank, and the values of the
    rows before and after."""
    line = Window.partitionBy(key).orderBy(F.desc(value), tie)
    alike = Window.partitionBy(key).orderBy(F.desc(value))
    # as many rows of each key as the last place and its successor need, before any frame is built
    few = df.withColumn("place", F.row_number().over(line)).where(F.col("place") <= n + 1)
    out = few.withColumns({"rank": F.rank().over(alike), "tie": F.dense_rank().over(alike), "before": F.lag(value).over(line), "after": F.lead(value).over(line)})
    return out.where(F.col("place") <= n)


def word_maps(df: DataFrame, key: str, text_col: str, keywords: list[str]) -> DataFrame:
    """(key, word, n) of chosen words. Each text gives a map from word to count, whose other keys are filtered out before
    anything is shuffled; the maps of a key are summed up entry by entry."""
    some = F.filter(words(F.col(text_col)), lambda w: w.isin(*keywords))
    counts = F.map_from_entries(F.transform(F.array_distinct(some), lambda w: F.struct(w, F.size(F.filter(some, lambda x: x == w)))))
    entries = df.select(key, F.explode(F.map_filter(counts, lambda _, n: n > 0)).alias("word", "n"))
    return entries.groupBy(key, "word").agg(F.sum("n").alias("n"))


@F.pandas_udf(LongType())
def h_index(values: pd.Series) -> int:
    """The greatest h such that h values are h or more: one round of the level fixpoint, as an aggregate."""
    ranked = values.sort_values(ascending=False).to_numpy()
    return int(sum(v >= i + 1 for i, v in enumerate(ranked)))


@F.pandas_udf(IntegerType())
def level_from_counts(counts: pd.Series, ks: pd.Series) -> pd.Series:
    """The greatest level whose count reaches its threshold; a cross-check of the native expression."""
    return pd.Series([max((j + 1 for j, (c, k) in enumerate(zip(x, y, strict=True)) if c >= k), default=0) for x, y in zip(counts, ks, strict=True)])


def register_vertex_ops(spark) -> None:
    """SQL table function ``vertex_ops(op, id, neighbours)``: edge operations of a vertex operation."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="op string, u bigint, v bigint")
    class VertexOps:
        def eval(self, op: str, vertex: int, neighbours: list):
            for w in neighbours or []:
                yield op, min(vertex, w), max(vertex, w)

    spark.udtf.register("vertex_ops", VertexOps)
