"""Communities per resolution and what readers ask of them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from kshell.functions.levels import tier
from kshell.model import CoreView, one_way
from kshell.operators.components import connected_components


def communities(view: CoreView, j: int) -> DataFrame:
    """(id, level, community): connected parts of stratum ``j``, named by their smallest vertex."""
    edges = one_way(view.stratum_edges(j))
    parts = connected_components(edges)
    return view.stratum_vertices(j).join(parts, "id", "left").select("id", F.lit(j).alias("level"), F.coalesce("component", "id").alias("community"))


def influencers(view: CoreView, j: int, n: int = 10, by: DataFrame | None = None) -> DataFrame:
    """(level, rank, id, deg): the vertices of the highest degree within stratum ``j``; per ``community`` if
    ``by`` (id, community) is given."""
    deg = view.stratum_edges(j).groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("deg"))
    keys = []
    if by is not None:
        deg, keys = deg.join(by.select("id", "community"), "id"), ["community"]
    else:
        deg = deg.orderBy(F.desc("deg"), "id").limit(n)
    rank = F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("deg"), "id"))
    return deg.withColumn("rank", rank).where(F.col("rank") <= n).select(F.lit(j).alias("level"), *keys, "rank", "id", "deg")


def level_summary(view: CoreView) -> DataFrame:
    """(level, n_vertices, n_edges, density) of each shell, an edge counting at its level."""
    v = view.vertices.groupBy("level").agg(F.count(F.lit(1)).alias("n_vertices"))
    e = view.edge_levels().groupBy("level").agg(F.count(F.lit(1)).alias("n_edges"))
    out = v.join(e, "level", "left").na.fill(0, ["n_edges"])
    return out.withColumn("density", F.round(2.0 * F.col("n_edges") / F.greatest(F.col("n_vertices") * (F.col("n_vertices") - 1), F.lit(1)), 9))


def diff_views(before: DataFrame, after: DataFrame) -> DataFrame:
    """(id, level_before, level_after, change) between two (id, level) snapshots."""
    a, b = before.select("id", F.col("level").alias("level_before")), after.select("id", F.col("level").alias("level_after"))
    x, y = F.coalesce("level_before", F.lit(0)), F.coalesce("level_after", F.lit(0))
    change = F.when((x == 0) & (y > 0), "entered").when((x > 0) & (y == 0), "left").when(y > x, "rose").when(y < x, "fell").otherwise("stayed")
    return a.join(b, "id", "full_outer").select("id", x.cast("int").alias("level_before"), y.cast("int").alias("level_after"), change.alias("change"))


def with_content(vertices: DataFrame, content: DataFrame, key: str) -> DataFrame:
    """Members with the attributes of ``content`` whose ``key`` they are."""
    return vertices.join(content.withColumnRenamed(key, "id"), "id")


def engagement_tiers(view: CoreView) -> DataFrame:
    return view.vertices.select("id", "level", tier(F.col("level"), view.top).alias("tier"))
