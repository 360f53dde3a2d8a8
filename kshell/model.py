"""Graphs, thresholds and core views.

``edges`` (src, dst) holds both directions of a simple undirected graph; its canonical form
(u, v) has u < v. A view keeps one edge frame and one vertex frame (id, level, and once counted
deg and qual): stratum j is a filter on level, never a copy, so moving a vertex between strata
touches one row. Changes of a batch are laid over the stored frames as small local relations, and
written into them once in ``OVERLAYS`` batches.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, replace

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import DataType, IntegerType, LongType, StringType, StructField, StructType

from kshell.functions.levels import core_of

#: Batches that are laid over a stored view before it is written anew, and directed edges a directory of a counted view.
OVERLAYS, PART_EDGES = 8, 4_000_000


@dataclass(frozen=True)
class CoreSpec:
    """Ascending distinct positive thresholds; equal ones are merged."""

    ks: tuple[int, ...]

    def __init__(self, ks: Iterable[int]):
        ks = tuple(sorted({int(k) for k in ks}))
        if not ks or ks[0] < 1:
            raise ValueError("thresholds must be positive integers, one at least")
        object.__setattr__(self, "ks", ks)

    def __iter__(self):
        return iter(self.ks)

    def __len__(self) -> int:
        return len(self.ks)

    def k(self, level: int) -> float:
        """k of a level; 0 below the first, no bound above the last."""
        return 0 if level == 0 else self.ks[level - 1] if level <= len(self.ks) else float("inf")


def canonical(edges: DataFrame, a: str = "u", b: str = "v") -> DataFrame:
    """(u, v) with u < v: no nulls, no self loops, no repeats."""
    u, v = F.col(a), F.col(b)
    return edges.where(u.isNotNull() & v.isNotNull() & (u != v)).select(F.least(u, v).alias("u"), F.greatest(u, v).alias("v")).distinct()


def mirror(edges_c: DataFrame) -> DataFrame:
    """Both directions (src, dst)."""
    return edges_c.select(F.col("u").alias("src"), F.col("v").alias("dst")).unionByName(edges_c.select(F.col("v").alias("src"), F.col("u").alias("dst")))


def one_way(edges: DataFrame) -> DataFrame:
    return edges.where("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"))


def small_frame(spark: SparkSession, columns: dict[str, list], types: dict[str, DataType]) -> DataFrame:
    """A local relation, whose size the planner knows."""
    table = pa.Table.from_arrays([pa.array(columns[c], to_arrow_type(t)) for c, t in types.items()], list(types))
    return spark.createDataFrame(table, StructType([StructField(c, t) for c, t in types.items()]))


def part_of(vertex: Column, parts: int) -> Column:
    """The directory of a vertex's edges."""
    return F.crc32(vertex.cast("string").cast("binary")) % parts


@dataclass(frozen=True)
class CoreView:
    """A graph with the level of each vertex that has an edge; ``counted``, also its own-level counters, and
    its edges in directories (``part``) by source vertex, so that a few vertices are read from a few files."""

    edges: DataFrame
    vertices: DataFrame
    spec: CoreSpec
    parts: int = 1
    overlays: int = 0
    #: (edges (op, src, dst), vertices (op, id, level, deg, qual)) of each change since the view was read; None if not known.
    changes: tuple[tuple[DataFrame, DataFrame], ...] | None = ()

    @property
    def top(self) -> int:
        return len(self.spec)

    def with_(self, **changes) -> CoreView:
        return replace(self, **changes)

    def labelled(self) -> DataFrame:
        """(id, level, core_k)."""
        return self.vertices.select("id", F.col("level").cast("int").alias("level"), core_of(F.col("level"), self.spec.ks).alias("core_k"))

    def stratum_vertices(self, j: int) -> DataFrame:
        return self.vertices.where(F.col("level") >= j)

    def stratum_edges(self, j: int) -> DataFrame:
        """Edges with both ends of level ``j`` or more."""
        ids = self.stratum_vertices(j).select("id")
        out = self.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return out.select("src", "dst")

    def edge_levels(self) -> DataFrame:
        """(u, v, level): the lower level of the two ends."""
        level = self.vertices.select("id", "level")
        out = one_way(self.edges).join(level.select(F.col("id").alias("u"), F.col("level").alias("lu")), "u").join(level.select(F.col("id").alias("v"), F.col("level").alias("lv")), "v")
        return out.select("u", "v", F.least("lu", "lv").cast("int").alias("level"))

    def counted(self, part_edges: int = PART_EDGES) -> CoreView:
        """This view with (deg, qual) of each vertex at its own level."""
        if {"deg", "qual"} <= set(self.vertices.columns):
            return self
        from kshell.operators.counters import own_counters
        from kshell.plans.rounds import kept

        rows = own_counters(self.edges, self.vertices, self.spec).select("id", F.col("level").cast("int").alias("level"), F.col("deg_own").alias("deg"), F.col("qual_own").alias("qual"))
        vertices = kept(rows, "vertices")
        parts = max(1, -(-self.edges.count() // part_edges))
        edges = self.edges.select("src", "dst")
        if parts > 1:
            edges = kept(edges.withColumn("part", part_of(F.col("src"), parts).cast("int")).repartition("part"), "edges", partition="part")
        return self.with_(edges=edges, vertices=vertices, parts=parts)

    def overlaid(self, vertices: dict[str, list], gone: list, added: tuple[list, list], removed: tuple[list, list]) -> CoreView:
        """This view with bounded changes laid over it: rows of ``vertices`` in place of those of the ids in ``gone``, and
        directed edges added and removed."""
        spark, kind = self.edges.sparkSession, self.edges.schema["src"].dataType
        (plus_src, plus_dst), (minus_src, minus_dst) = added, removed
        lost = sorted(set(gone) - set(vertices["id"]))
        none = [None] * len(lost)
        edges = small_frame(
            spark,
            {"op": ["I"] * len(plus_src) + ["D"] * len(minus_src), "src": plus_src + minus_src, "dst": plus_dst + minus_dst},
            {"op": StringType(), "src": kind, "dst": kind},
        )
        rows = small_frame(
            spark,
            {"op": ["I"] * len(vertices["id"]) + ["D"] * len(lost), "id": vertices["id"] + lost} | {c: vertices[c] + none for c in ("level", "deg", "qual")},
            {"op": StringType(), "id": kind, "level": IntegerType(), "deg": LongType(), "qual": LongType()},
        )
        changes = None if self.changes is None else (*self.changes, (edges, rows))
        out = self.laid_over(edges, rows).with_(overlays=self.overlays + 1, changes=changes)
        return out.settled() if out.overlays >= OVERLAYS else out

    def laid_over(self, edges: DataFrame, vertices: DataFrame) -> CoreView:
        """This view with bounded changes put over it: edges (op, src, dst) and vertices (op, id, level, deg, qual)."""
        now = self.edges.join(F.broadcast(edges.select("src", "dst")), ["src", "dst"], "left_anti")
        new = edges.where("op = 'I'").select("src", "dst")
        if "part" in now.columns:
            new = new.withColumn("part", part_of(F.col("src"), self.parts).cast("int"))
        rows = self.vertices.join(F.broadcast(vertices.select("id")), "id", "left_anti").select("id", "level", "deg", "qual")
        rows = rows.unionByName(vertices.where("op = 'I'").select("id", "level", "deg", "qual"))
        return self.with_(edges=now.unionByName(new), vertices=rows)

    def settled(self) -> CoreView:
        """This view written out, with no changes laid over it."""
        from kshell.plans.rounds import kept

        if not self.overlays:
            return self
        split = "part" if "part" in self.edges.columns else None
        edges = self.edges.repartition("part") if split else self.edges
        return self.with_(edges=kept(edges, "edges", partition=split), vertices=kept(self.vertices, "vertices"), overlays=0)

    def materialise(self, path: str) -> str:
        """Write the view for readers: vertices, and the edges of its lowest stratum alone, in files sorted by source, whose
        statistics let a reader skip all others. A vertex that has left the lowest core has no edge there."""
        self.vertices.write.mode("overwrite").parquet(f"{path}/vertices")
        self.stratum_edges(1).repartitionByRange("src").sortWithinPartitions("src").write.mode("overwrite").parquet(f"{path}/edges")
        return path
