"""Stratum degrees and qualified neighbour counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kshell.model import CoreSpec, CoreView
from kshell.operators.graphs import KeyedGraph


def _near(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """(src, dst, own, far): edges with the levels of both ends."""
    level = vertices.select("id", "level")
    return edges.join(level.select(F.col("id").alias("src"), F.col("level").alias("own")), "src").join(level.select(F.col("id").alias("dst"), F.col("level").alias("far")), "dst")


def level_degrees(edges: DataFrame, vertices: DataFrame, n: int) -> DataFrame:
    """(id, level, deg): deg[j] = neighbours of level j or more, for j = 0..level."""
    counts = _near(edges, vertices).groupBy(F.col("src").alias("id"), F.col("own").alias("level")).agg(*[F.count_if(F.col("far") >= j).alias(f"d{j}") for j in range(n + 1)])
    return counts.select("id", "level", F.slice(F.array(*[f"d{j}" for j in range(n + 1)]), 1, F.col("level") + 1).alias("deg"))


def qualified_counts(edges: DataFrame, vertices: DataFrame, spec: CoreSpec) -> DataFrame:
    """(id, level, deg, qual): qual[j] = neighbours in stratum j whose deg[j] reaches the next k."""
    n = len(spec)
    deg = level_degrees(edges, vertices, n)
    marks = [(F.get("deg", F.lit(j)) >= spec.k(j + 1)) & (F.col("level") >= j) if j < n else F.lit(False) for j in range(n + 1)]
    sent = deg.select(F.col("id").alias("dst"), F.array(*[F.coalesce(m, F.lit(False)) for m in marks]).alias("ready"))
    seen = edges.join(sent, "dst").groupBy(F.col("src").alias("id")).agg(*[F.count_if(F.get("ready", F.lit(j))).alias(f"q{j}") for j in range(n + 1)])
    out = deg.join(seen, "id")
    return out.select("id", "level", "deg", F.slice(F.array(*[f"q{j}" for j in range(n + 1)]), 1, F.col("level") + 1).alias("qual"))


def own_counters(edges: DataFrame, vertices: DataFrame, spec: CoreSpec) -> DataFrame:
    """(id, level, deg_own, qual_own, ready): the counters at each vertex's own level. A vertex of a
    higher level qualifies of itself, so only neighbours of the same level have to be tested."""
    near = _near(edges, vertices)
    deg = near.groupBy(F.col("src").alias("id"), F.col("own").alias("level")).agg(F.count_if(F.col("far") >= F.col("own")).alias("deg_own"))
    nexts = F.get(F.array(*[F.lit(int(k)) for k in spec]), F.col("level"))
    deg = deg.withColumn("ready", F.coalesce(F.col("deg_own") >= nexts, F.lit(False)))
    sent = deg.select(F.col("id").alias("dst"), F.col("level").alias("far"), "ready")
    seen = edges.join(sent, "dst").join(deg.select(F.col("id").alias("src"), F.col("level").alias("own")), "src")
    counts = seen.groupBy(F.col("src").alias("id")).agg(F.count_if((F.col("far") > F.col("own")) | ((F.col("far") == F.col("own")) & F.col("ready"))).alias("qual_own"))
    return deg.join(counts, "id").select("id", "level", "deg_own", F.when(F.col("level") < len(spec), F.col("qual_own")).otherwise(0).alias("qual_own"), "ready")


def changed_edges(edges: DataFrame | KeyedGraph, net: DataFrame) -> DataFrame | KeyedGraph:
    """The directed edge frame, or the graph of keys, after net changes (op, u, v)."""
    if isinstance(edges, KeyedGraph):
        return edges.changed(net)

    def both(op: str) -> DataFrame:
        x = net.where(F.col("op") == op)
        return x.select(F.col("u").alias("src"), F.col("v").alias("dst")).unionByName(x.select(F.col("v").alias("src"), F.col("u").alias("dst")))

    return edges.select("src", "dst").join(both("D"), ["src", "dst"], "left_anti").unionByName(both("I")).distinct()


def refresh_levels(view: CoreView, changed: DataFrame, counters: DataFrame) -> DataFrame:
    """Own counters after the vertices ``changed`` (id) took other levels: theirs, their neighbours'
    degrees, and the qualified counts two steps away; all others are taken from ``counters``."""
    step = lambda ids: view.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").select(F.col("dst").alias("id"))
    one = changed.select("id").unionByName(step(changed)).distinct()
    two = one.unionByName(step(one)).distinct()
    around = view.edges.join(two.withColumnRenamed("id", "src"), "src", "left_semi")
    reach = around.select(F.col("dst").alias("id")).unionByName(two).distinct()
    local = view.edges.join(reach.withColumnRenamed("id", "src"), "src", "left_semi")
    fresh = own_counters(local, view.vertices, view.spec).join(two, "id", "left_semi")
    return counters.join(two, "id", "left_anti").unionByName(fresh)
