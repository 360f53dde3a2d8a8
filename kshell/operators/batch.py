"""Batch maintenance: opposite operations cancel, deletes go first, inserts share one search a level.

A batch is settled in the region around its edges, as long as this region stays below a bound
(``maintain.Region``); the counters change at once, and the view is given back with a small
change laid over it, so the cost goes with the region and not with the graph. Beyond the bound
all sets stay distributed: levels change in rounds, of which the driver reads one count each, and
counters are recounted around the vertices that changed.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kshell.model import CoreView
from kshell.operators.certify import level_mismatches
from kshell.operators.construct import _peeled, core_nested, reach_counts
from kshell.operators.counters import changed_edges, refresh_levels
from kshell.operators.graphs import KeyedGraph, edges_of
from kshell.operators.maintain import REGION_EDGES, Region, RegionTooLarge, settle_batch
from kshell.plans.rounds import Metrics, bounded_broadcast, forget, kept


@dataclass(frozen=True)
class BatchPolicy:
    """A batch is flushed at ``max_ops`` operations or ``max_age`` (a Spark interval), whichever comes first."""

    max_ops: int = 10_000
    max_age: str = "1 minute"


def last_operations(updates: DataFrame, *, cancel: bool = True) -> DataFrame:
    """(op, u, v): the last valid operation on each edge; without ``cancel``, each kind of operation on it once."""
    u, v = F.col("u"), F.col("v")
    clean = updates.where(u.isNotNull() & v.isNotNull() & (u != v) & F.col("op").isin("I", "D"))
    clean = clean.select("seq", "op", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"))
    last = clean.groupBy("u", "v").agg(F.max_by("op", F.struct("seq", "op")).alias("op")) if cancel else clean.select("u", "v", "op").distinct()
    return last.select("op", "u", "v")


def net_updates(updates: DataFrame, edges: DataFrame | KeyedGraph, *, cancel: bool = True) -> DataFrame:
    """(op, u, v): the last operation on each edge, where it changes the graph. ``updates``: (seq, op, u, v)."""
    last = last_operations(updates, cancel=cancel)
    if isinstance(edges, KeyedGraph):
        last = kept(last, "last")
        edges = kept(edges.edges_of(bounded_broadcast(last.select(F.col("u").alias("src")).distinct())), "asked")
    present = edges.select(F.col("src").alias("u"), F.col("dst").alias("v"))
    inserts = last.where("op = 'I'").join(present, ["u", "v"], "left_anti")
    deletes = last.where("op = 'D'").join(present, ["u", "v"], "left_semi")
    return inserts.unionByName(deletes).select("op", "u", "v")


def _raised(vertices: DataFrame, moved: DataFrame) -> DataFrame:
    """Levels with those of ``moved`` (id, new) put in."""
    out = vertices.join(moved.select("id", "new"), "id", "left")
    return kept(out.select("id", F.coalesce("new", "level").cast("int").alias("level")), "vertices")


def _ends(changes: DataFrame) -> DataFrame:
    return changes.select(F.col("u").alias("id")).unionByName(changes.select(F.col("v").alias("id"))).distinct()


def _now(vertices: DataFrame, delta: DataFrame | None) -> DataFrame:
    """Levels with a delta (id, new) put over them; nothing is written."""
    if delta is None:
        return vertices
    out = vertices.join(bounded_broadcast(delta.select("id", "new")), "id", "left")
    return out.select("id", F.coalesce("new", "level").cast("int").alias("level"))


def _stored(edges: DataFrame | KeyedGraph) -> DataFrame | KeyedGraph:
    return edges if isinstance(edges, KeyedGraph) else kept(edges, "edges")


def batch_delete(view: CoreView, dels: DataFrame, *, metrics: Metrics | None = None, max_rounds: int = 400) -> CoreView:
    """Remove ``dels`` (u, v). Vertices whose support is gone fall as far as they must, again and again, and
    only neighbours of those that fell are looked at in the next round. The falls are kept as a delta beside
    the levels, which are written once at the end."""
    edges = _stored(changed_edges(view.edges, dels.select(F.lit("D").alias("op"), "u", "v")))
    vertices = view.vertices.select("id", F.col("level").cast("int").alias("level"))
    active, delta = kept(_ends(dels), "active"), None
    for n in range(1, max_rounds + 1):
        began = time.time()
        some, now = bounded_broadcast(active), _now(vertices, delta)
        near = edges_of(edges, some.withColumnRenamed("id", "src"))
        if isinstance(edges, KeyedGraph):
            near = kept(near, "near")
        counts = reach_counts(near, now, view.top)
        best = F.greatest(F.lit(0), F.lit(0), *[F.when((F.col(f"c{j}") >= k) & (F.col("level") >= j), j).otherwise(0) for j, k in enumerate(view.spec, 1)])
        visits = F.coalesce("seen", F.lit(0)).alias("seen")
        judged = now.join(some, "id", "left_semi").join(counts, "id", "left").select("id", "level", F.coalesce(best, F.lit(0)).cast("int").alias("new"), visits)
        judged = kept(judged, "judged")
        fell = judged.where("new < level")
        moved, seen = judged.agg(F.count_if(F.col("new") < F.col("level")), F.sum("seen")).first()
        if metrics is not None:
            metrics.add("batch-delete", 0, n, changed=moved, edge_visits=seen or 0, millis=int(1000 * (time.time() - began)))
        if not moved:
            alive = edges.degrees().select("id") if isinstance(edges, KeyedGraph) else edges.select(F.col("src").alias("id")).distinct()
            return view.with_(edges=edges, vertices=kept(now.join(alive, "id", "left_semi"), "vertices"), parts=1, overlays=0, changes=None)
        newest = fell.select("id", "new")
        before, delta = delta, kept(newest if delta is None else delta.join(newest.select("id"), "id", "left_anti").unionByName(newest), "delta")
        # A neighbour can be hurt only if it stood above where the vertex has gone.
        levels = _now(vertices, delta).select(F.col("id").alias("dst"), "level")
        hurt = (near if isinstance(edges, KeyedGraph) else edges).join(bounded_broadcast(newest).select(F.col("id").alias("src"), "new"), "src").join(levels, "dst").where(F.col("level") > F.col("new"))
        again = kept(hurt.select(F.col("dst").alias("id")).distinct(), "active")
        for old in (before, judged, active, near):
            forget(old)
        active = again
    raise RuntimeError("the deletes did not settle")


def expand_pruned(edges: DataFrame, frontier: DataFrame, eligible: DataFrame, found: DataFrame) -> DataFrame:
    """(id): eligible neighbours of ``frontier`` that aren't found yet: one step of the search."""
    near = edges.join(bounded_broadcast(frontier).withColumnRenamed("id", "src"), "src", "left_semi").select(F.col("dst").alias("id")).distinct()
    return near.join(eligible.select("id"), "id", "left_semi").join(found.select("id"), "id", "left_anti")


def _qualified(edges: DataFrame, vertices: DataFrame, shell: DataFrame, level: int, k: int) -> DataFrame:
    """(id): vertices of ``shell``, those of ``level``, with ``k`` neighbours of their level or more, and ``k`` that stand further in
    or have as many themselves. Edges from other vertices aren't read."""
    far = vertices.where(F.col("level") >= level).select(F.col("id").alias("dst"), "level")
    near = edges.join(shell.withColumnRenamed("id", "src"), "src", "left_semi").join(far, "dst")
    counts = near.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("deg"), F.count_if(F.col("level") > level).alias("inner"))
    counts = kept(counts.where(F.col("deg") >= k), "counts")
    ready = near.where(F.col("level") == level).join(counts.select(F.col("id").alias("dst")), "dst", "left_semi")
    ready = ready.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("ready"))
    return counts.join(ready, "id", "left").where(F.col("inner") + F.coalesce("ready", F.lit(0)) >= k).select("id")


def candidate_region(edges: DataFrame, vertices: DataFrame, spec, level: int, seeds: DataFrame, *, prune: bool = True, metrics: Metrics | None = None, max_rounds: int = 400) -> DataFrame:
    """(id): vertices of ``level`` reached from ``seeds`` over vertices that qualify for the next core."""
    k = int(spec.k(level + 1))
    shell = vertices.where(F.col("level") == level).select("id")
    eligible = kept(_qualified(edges, vertices, shell, level, k) if prune else shell, "eligible")
    found = frontier = kept(seeds.select("id").distinct().join(eligible, "id", "left_semi"), "found")
    for n in range(1, max_rounds + 1):
        began = time.time()
        size = frontier.count()
        if metrics is not None:
            visits = edges.join(bounded_broadcast(frontier).withColumnRenamed("id", "src"), "src", "left_semi").count()
            metrics.add("search", k, n, changed=size, edge_visits=visits, millis=int(1000 * (time.time() - began)))
        if not size:
            return found
        passed, frontier = frontier, kept(expand_pruned(edges, frontier, eligible, found), "frontier")
        found = kept(found.unionByName(frontier), "found")
        if n > 1:
            forget(passed)
    raise RuntimeError("the search did not end")


def promoted(edges: DataFrame, vertices: DataFrame, spec, level: int, found: DataFrame, *, metrics: Metrics | None = None) -> DataFrame:
    """(id, new): candidates that keep enough neighbours among themselves and further in."""
    k = int(spec.k(level + 1))
    mine = edges.join(found.withColumnRenamed("id", "src"), "src", "left_semi")
    inner = mine.join(vertices.where(F.col("level") > level).select(F.col("id").alias("dst")), "dst", "left_semi").groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("inner"))
    among = kept(mine.join(found.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst"), "candidate-edges")
    support = found.join(among.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("c")), "id", "left").join(inner, "id", "left")
    state = support.select("id", (F.coalesce("c", F.lit(0)) + F.coalesce("inner", F.lit(0))).alias("deg"), F.lit(None).cast("int").alias("settled"))
    left = _peeled(among, state, k, level, 400, metrics, "candidate-peel").where("settled is null")
    return kept(left.select("id", F.lit(level + 1).alias("new")), "promoted")


def batch_insert(view: CoreView, ins: DataFrame, *, mode: str = "exact", prune: bool = True, metrics: Metrics | None = None) -> CoreView:
    """Add ``ins`` (u, v). ``exact``: levels in ascending order, each finished before the next is searched from
    the new edges. ``single_pass``: all levels on the levels as they were, each vertex rising one at most
    (it may leave vertices too low)."""
    if mode not in ("exact", "single_pass"):
        raise ValueError(mode)
    ins = kept(ins.select("u", "v"), "inserts")
    edges = _stored(changed_edges(view.edges, ins.select(F.lit("I").alias("op"), "u", "v")))
    fresh = _ends(ins).join(view.vertices.select("id"), "id", "left_anti").select("id", F.lit(0).alias("level"))
    vertices = kept(view.vertices.select("id", F.col("level").cast("int").alias("level")).unionByName(fresh), "vertices")
    base, all_moved = vertices, None
    # only vertices below the top rise, so the search reads edges from no others
    low = kept(edges_of(edges, kept(vertices.where(F.col("level") < view.top).select(F.col("id").alias("src")), "low")), "low-edges") if isinstance(edges, KeyedGraph) else edges
    for j in range(view.top):
        now = base if mode == "single_pass" else vertices
        side = lambda c: now.select(F.col("id").alias(c), F.col("level").alias(f"l{c}"))  # noqa: B023, E731
        at = ins.join(side("u"), "u").join(side("v"), "v").where((F.col("lu") >= j) & (F.col("lv") >= j))
        seeds = at.where(F.col("lu") == j).select(F.col("u").alias("id")).unionByName(at.where(F.col("lv") == j).select(F.col("v").alias("id")))
        found = candidate_region(low, now, view.spec, j, seeds, prune=prune, metrics=metrics)
        if not found.limit(1).count():
            continue
        up = promoted(low, now, view.spec, j, found, metrics=metrics)
        if mode == "single_pass":
            all_moved = up if all_moved is None else all_moved.unionByName(up)
        else:
            vertices = _raised(vertices, up)
    if all_moved is not None:
        vertices = _raised(vertices, all_moved)
    return view.with_(edges=edges, vertices=vertices, parts=1, overlays=0, changes=None)


def _within_region(view: CoreView, updates: DataFrame, mode: str, order: str, cancel: bool, metrics: Metrics | None, limit: int) -> CoreView:
    """The batch settled in memory, or ``RegionTooLarge``."""
    began = time.time()
    rows = last_operations(updates, cancel=cancel).limit(limit // 4 + 1).toArrow()
    if rows.num_rows > limit // 4:
        raise RegionTooLarge("too many operations")
    log = list(zip(*[c.to_pylist() for c in rows.columns], strict=True)) if rows.num_rows else []
    region = Region(view, limit)
    region.prepare(log)
    net = [x for x in log if (x[0] == "I") != region.has(x[1], x[2])]
    work = settle_batch(region, net, mode=mode, order=order)
    out = region.flush()
    if metrics is not None:
        moved = work["promoted"] + work["demoted"]
        metrics.add("region", 0, region.jobs, rows_in=len(net), changed=moved, edge_visits=work["edge_visits"], millis=int(1000 * (time.time() - began)))
        for name in ("candidates", "promoted", "demoted"):
            metrics.add(name, 0, 0, changed=work[name])
    return out


def _recounted(before: CoreView, after: CoreView, net: DataFrame) -> CoreView:
    """``after`` with counters: those of ``before``, recounted around the changed edges and levels."""
    levels = after.vertices.select("id", "level")
    changed = level_mismatches(before.vertices, levels).select("id").unionByName(_ends(net)).distinct()
    changed = kept(changed.join(levels, "id", "left_semi"), "changed")
    old = before.vertices.select("id", "level", F.col("deg").alias("deg_own"), F.col("qual").alias("qual_own"), F.lit(False).alias("ready"))
    old = old.join(levels.select("id"), "id", "left_semi")
    rows = refresh_levels(after.with_(vertices=levels), changed, old)
    return after.with_(vertices=kept(rows.select("id", "level", F.col("deg_own").alias("deg"), F.col("qual_own").alias("qual")), "vertices"))


def apply_batch(view: CoreView, updates: DataFrame, *, mode: str = "exact", order: str = "delete_first", cancel: bool = True, metrics: Metrics | None = None, region_edges: int = REGION_EDGES) -> CoreView:
    """The view, with its counters, after a batch of (seq, op, u, v). Regions of up to ``region_edges`` directed edges are
    settled in memory (0: none), larger ones in distributed rounds, with the same result. Graphs of keys go through rounds; their
    views keep no counters, so the search counts those of the level that it is at."""
    if mode not in ("exact", "single_pass"):
        raise ValueError(mode)
    keyed = isinstance(view.edges, KeyedGraph)
    view = view if keyed else view.counted()
    if region_edges and not keyed:
        try:
            return _within_region(view, updates, mode, order, cancel, metrics, region_edges)
        except RegionTooLarge:
            pass
    net = kept(net_updates(updates, view.edges, cancel=cancel), "net")
    counts = {r["op"]: r["n"] for r in net.groupBy("op").agg(F.count(F.lit(1)).alias("n")).collect()}
    before = view
    for op in ["D", "I"] if order == "delete_first" else ["I", "D"]:
        if counts.get(op):
            some = net.where(F.col("op") == op).select("u", "v")
            view = batch_delete(view, some, metrics=metrics) if op == "D" else batch_insert(view, some, mode=mode, metrics=metrics)
    return _recounted(before, view, net) if counts and not keyed else view


def rebuild(edges: DataFrame, ks, **options) -> CoreView:
    """From scratch (a baseline)."""
    return core_nested(edges, ks, **options)
