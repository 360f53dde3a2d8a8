"""Certificates and comparisons of views."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kshell.model import CoreView
from kshell.operators.construct import _peeled, degrees


def level_mismatches(a: DataFrame, b: DataFrame) -> DataFrame:
    """(id, a, b) where two (id, level) frames differ; a missing vertex counts as level 0."""
    both = a.select("id", F.col("level").alias("a")).join(b.select("id", F.col("level").alias("b")), "id", "full_outer").na.fill(0, ["a", "b"])
    return both.where("a <> b")


def removal_rounds(edges: DataFrame, k: int) -> DataFrame:
    """(id, round): when a peel by ``k`` takes each vertex out; no round for members."""
    state = _peeled(edges, degrees(edges).withColumn("settled", F.lit(None).cast("int")), k, 0, 400, None, "certificate")
    return state.select("id", F.when(F.col("settled").isNotNull(), F.col("at")).alias("round"))


def certify(view: CoreView, rounds: dict[int, DataFrame] | None = None) -> DataFrame:
    """(level, members, violations) in one pass over the edges: a member of stratum j needs k_j neighbours in
    it; a vertex outside, taken out in round r, has fewer than k_j neighbours that are members or
    went in round r or later. No violations: the stratum is exactly that core."""
    out = None
    for j, k in enumerate(view.spec, 1):
        when = (rounds or {}).get(j)
        when = removal_rounds(view.edges, k) if when is None else when
        marks = view.vertices.select("id", (F.col("level") >= j).alias("member")).join(when, "id", "left").select("id", "member", F.coalesce("round", F.lit(1 << 30)).alias("r"))
        near = view.edges.join(marks.select(F.col("id").alias("src"), F.col("member").alias("m"), F.col("r").alias("own")), "src").join(marks.select(F.col("id").alias("dst"), F.col("member").alias("fm"), F.col("r").alias("far")), "dst")
        counts = near.groupBy("src", "m", "own").agg(F.count_if("fm").alias("inside"), F.count_if(F.col("fm") | (F.col("far") >= F.col("own"))).alias("later"))
        bad = F.count_if((F.col("m") & (F.col("inside") < k)) | (~F.col("m") & (F.col("later") >= k)))
        row = counts.agg(F.lit(j).alias("level"), F.count_if("m").alias("members"), bad.alias("violations"))
        out = row if out is None else out.unionByName(row)
    return out
