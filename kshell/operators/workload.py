"""Update workloads, sampled by md5 order so that any engine draws the same rows."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from kshell.functions.text import md5_order
from kshell.model import mirror
from kshell.operators import batch, maintain, measure
from kshell.operators.certify import level_mismatches
from kshell.operators.construct import core_nested
from kshell.operators.graphs import KeyedGraph
from kshell.plans.rounds import kept


def sampled_edges(edges_c: DataFrame | KeyedGraph, n: int, seed: str = "a") -> DataFrame:
    """(u, v): the md5-first ``n`` vertices, and of each its md5-first edge; fewer where two draw the same."""
    order = md5_order(seed, F.col("id"))
    if isinstance(edges_c, KeyedGraph):
        chosen = kept(edges_c.degrees().select("id").orderBy(order, "id").limit(n), "chosen")
        mine = edges_c.edges_of(F.broadcast(chosen.withColumnRenamed("id", "src")))
        mine = mine.select(F.col("src").alias("id"), F.least("src", "dst").alias("u"), F.greatest("src", "dst").alias("v"))
    else:
        ends = edges_c.select(F.col("u").alias("id"), "u", "v").unionByName(edges_c.select(F.col("v").alias("id"), "u", "v"))
        chosen = ends.select("id").distinct().orderBy(order, "id").limit(n)
        mine = ends.join(F.broadcast(chosen), "id", "left_semi")
    key = F.struct(md5_order(seed, F.col("u"), F.col("v")).alias("h"), F.col("u").alias("u"), F.col("v").alias("v"))
    out = mine.groupBy("id").agg(F.min(key).alias("e")).select("e.u", "e.v").distinct()
    return kept(out, "sample") if isinstance(edges_c, KeyedGraph) else out


@dataclass(frozen=True)
class Workload:
    """A graph to start from and a log (seq, op, u, v)."""

    start: DataFrame | KeyedGraph
    updates: DataFrame


def _without(edges_c: DataFrame | KeyedGraph, gone: DataFrame) -> DataFrame | KeyedGraph:
    return edges_c.without(gone) if isinstance(edges_c, KeyedGraph) else edges_c.join(gone, ["u", "v"], "left_anti")


def extending(edges_c: DataFrame, n: int, seed: str = "x") -> Workload:
    """Edges hidden at first are inserted again."""
    hidden = sampled_edges(edges_c, n, seed)
    return Workload(_without(edges_c, hidden), _log(hidden, "I", seed, 2, 0))


def shrinking(edges_c: DataFrame, n: int, seed: str = "s") -> Workload:
    return Workload(edges_c, _log(sampled_edges(edges_c, n, seed), "D", seed, 2, 1))


def moving(edges_c: DataFrame, n: int, seed: str = "m") -> Workload:
    """Hidden edges are inserted in turn with deletes of others."""
    hidden = sampled_edges(edges_c, n, f"{seed}i")
    start = _without(edges_c, hidden)
    gone = sampled_edges(start, n, f"{seed}d")
    return Workload(start, _log(hidden, "I", seed, 2, 0).unionByName(_log(gone, "D", seed, 2, 1)))


SCENARIOS = {"extending": extending, "shrinking": shrinking, "moving": moving}


def _log(sample: DataFrame, op: str, seed: str, stride: int, offset: int) -> DataFrame:
    """Numbers in md5 order; one task is enough, as the sample has at most the workload's ``n`` rows."""
    place = F.row_number().over(Window.orderBy(md5_order(seed, F.col("u"), F.col("v")), "u", "v"))
    return sample.select((place * stride + offset).cast("bigint").alias("seq"), F.lit(op).alias("op"), "u", "v")


def batch_size(edges_c: DataFrame | KeyedGraph, most: int = 10_000) -> int:
    """The published size, or a quarter of the edges of a graph too small for it."""
    size = edges_c.degrees().agg(F.sum("deg")).first()[0] // 2 if isinstance(edges_c, KeyedGraph) else edges_c.count()
    return min(most, size // 4)


def run_scenario(edges_c: DataFrame, ks, kind: str, n: int = 1000, *, batch_n: int | None = 10_000, individual: bool = True, seed: str | None = None) -> dict:
    """Seconds of a rebuild, of a batch and of single updates, with the ratios between them: ``n`` operations (of each kind) one
    by one, and, if ``batch_n``, a batch of that many. The views are counted when they are built, as the counters are
    kept from then on; a rebuild is the nested construction of the changed graph, without counters."""
    more = [seed] if seed else []
    out: dict = {}
    for size, single in ((n, True), (batch_n, False)):
        if not size or (single and not individual):
            continue
        load = SCENARIOS[kind](edges_c, size, *more)
        load = Workload(kept(load.start, "start"), kept(load.updates, "log"))
        view = core_nested(mirror(load.start), ks).counted()
        operations = load.updates.count()
        fresh = kept(batch.changed_edges(view.edges, batch.net_updates(load.updates, view.edges)), "final")
        rebuilt, full = measure.time_run(lambda fresh=fresh: batch.rebuild(fresh, ks).vertices)
        if single:
            log = [(r["op"], r["u"], r["v"]) for r in load.updates.orderBy("seq").collect()]
            seconds, after = measure.time_run(lambda view=view, log=log: maintain.apply_one_by_one(view, log)[0].vertices)
            mean = measure.mean_update_time(seconds, operations)
            out |= {"single_operations": operations, "single_s": seconds, "single_rebuild_s": rebuilt, "mean_update_s": mean, "maintenance_speedup": measure.speedup_maintenance(rebuilt, mean)}
        else:
            seconds, after = measure.time_run(lambda view=view, load=load: batch.apply_batch(view, load.updates).vertices)
            out |= {"batch_operations": operations, "batch_s": seconds, "batch_rebuild_s": rebuilt}
            out |= {f"batch_vs_rebuild_{k}": v for k, v in measure.speedup_batch_rebuild(rebuilt, seconds, operations).items()}
            if "mean_update_s" in out:
                out["batch_vs_individual"] = measure.speedup_batch_individual(out["mean_update_s"] * operations, seconds)
        out["mismatches"] = out.get("mismatches", 0) + level_mismatches(after, full).count()
    return out


def batch_sweep(edges_c: DataFrame, ks, kind: str, sizes: Iterable[int]) -> list[dict]:
    """``run_scenario`` for batches of several sizes."""
    return [{"size": n} | run_scenario(edges_c, ks, kind, batch_n=n, individual=False) for n in sizes]
