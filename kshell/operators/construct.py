"""Construction of core views: one k, each k alone, nested over all k, level fixpoint, and in one task."""

from __future__ import annotations

import functools as ft
import time
from collections import Counter, defaultdict
from collections.abc import Iterable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType
from pyspark.sql.window import Window

from kshell.functions.levels import level_of
from kshell.model import CoreSpec, CoreView, mirror, small_frame
from kshell.operators import graphs
from kshell.plans.rounds import Metrics, forget, kept, run_until_stable

#: Vertices that fall in a round, and edges from them, up to which rounds are worked out over their neighbourhoods.
TAIL_VERTICES, TAIL_EDGES = 5_000, 200_000
#: Vertices that fall in a round up to which they are sent to the edges, and not the edges to them.
SENT_VERTICES = 500_000
#: Directed edges of a core up to which its further levels are worked out in one task.
RESIDUAL_EDGES = 400_000


def degrees(edges: DataFrame) -> DataFrame:
    """(id, deg) of all vertices with an edge."""
    return edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("deg"))


def core_single(edges: DataFrame, k: int, *, strategy: str = "delta", max_rounds: int = 200, metrics: Metrics | None = None) -> DataFrame:
    """Edges of the k-core. ``rescan`` counts all degrees that are left in each round and filters the edges;
    ``delta`` keeps the degrees and subtracts the edges of the vertices just dropped."""
    if strategy == "rescan":
        now = kept(edges.select("src", "dst"), "edges")
        size = now.count()
        for n in range(1, max_rounds + 1):
            began = time.time()
            alive = degrees(now).where(F.col("deg") >= k).select("id")
            left = now.join(alive.withColumnRenamed("id", "src"), "src", "left_semi").join(alive.withColumnRenamed("id", "dst"), "dst", "left_semi")
            left = kept(left.select("src", "dst"), "edges")
            rest = left.count()
            if metrics is not None:
                metrics.add("single-rescan", k, n, rows_in=size, changed=size - rest, edge_visits=size, millis=int(1000 * (time.time() - began)))
            forget(now)
            if rest == size:
                return left
            now, size = left, rest
        raise RuntimeError("the core did not settle")
    if strategy != "delta":
        raise ValueError(strategy)
    gone = _peeled(edges, degrees(edges).withColumn("settled", F.lit(None).cast("int")), k, 0, max_rounds, metrics, "single-delta")
    alive = gone.where("settled is null").select("id")
    return edges.join(alive.withColumnRenamed("id", "src"), "src", "left_semi").join(alive.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst")


def _peeled(edges: DataFrame | graphs.KeyGroups, state: DataFrame, k: int, level: int, max_rounds: int, metrics: Metrics | None, phase: str, tail: int = TAIL_VERTICES) -> DataFrame:
    """Settle at ``level`` all vertices of (id, deg, settled) that fall below ``k``; a vertex settles
    once, and its edges are charged to its neighbours in that round alone. Rounds in which at most ``tail`` vertices
    fall are worked out over their neighbourhoods alone, and the state is written once after them."""
    open_ = F.col("settled").isNull() & (F.col("deg") < k)

    def step(now: DataFrame, n: int, few: bool) -> DataFrame:
        drop = now.where(open_).select(F.col("id").alias("src"))
        less = graphs.edges_of(edges, F.broadcast(drop) if few else drop).groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("less"))
        out = now.join(less, "id", "left")
        return out.select(
            "id",
            F.when(open_ | F.col("settled").isNotNull(), F.col("deg")).otherwise(F.col("deg") - F.coalesce("less", F.lit(0))).alias("deg"),
            F.when(open_, F.lit(level)).otherwise(F.col("settled")).cast("int").alias("settled"),
            F.when(open_, F.lit(n)).otherwise(F.col("at")).alias("at"),
        )

    now = kept(state.select("id", "deg", "settled", F.lit(-1).alias("at")), "peel")
    n = 0
    while n < max_rounds:
        began = time.time()
        falling, visits = now.agg(F.count_if(open_), F.sum(F.when(open_, F.col("deg")))).first()
        if not falling:
            return now
        before = now
        if falling <= tail:
            now, rounds, falling, visits = _tail(edges, now, k, level, n, tail)
        else:
            rounds = 0
        if not rounds:
            now, rounds = kept(step(now, n + 1, falling <= SENT_VERTICES), "peel"), 1
        n += rounds
        if metrics is not None:
            metrics.add(phase, k, n, changed=falling, edge_visits=visits or 0, millis=int(1000 * (time.time() - began)))
        forget(before)
    raise RuntimeError(f"{phase} did not settle within {max_rounds} rounds")


def _tail(edges: DataFrame | graphs.KeyGroups, now: DataFrame, k: int, level: int, n: int, tail: int) -> tuple[DataFrame, int, int, int]:
    """(state, rounds, fallen, edges seen) after the rounds that follow, as long as few vertices fall in them and few edges
    leave these; no rounds if there are too many at once."""
    spark, kind = now.sparkSession, now.schema["id"].dataType
    alive = now.where("settled is null").select(F.col("id").alias("dst"), "deg")
    got = alive.where(F.col("deg") < k).toArrow()
    wave = dict(zip(got.column("dst").to_pylist(), got.column("deg").to_pylist(), strict=True))
    fell, less, first, visits, rounds = {}, Counter(), {}, 0, 0
    while wave and len(wave) <= tail:
        ids = F.broadcast(small_frame(spark, {"src": list(wave)}, {"src": kind}))
        got = graphs.edges_of(edges, ids).select("dst").join(alive, "dst").select("dst", "deg").limit(TAIL_EDGES + 1).toArrow()
        if got.num_rows > TAIL_EDGES:
            break
        rounds += 1
        fell |= dict.fromkeys(wave, n + rounds)
        visits += sum(wave.values())
        hit = set()
        for v, deg in zip(got.column("dst").to_pylist(), got.column("deg").to_pylist(), strict=True):
            if v not in fell:
                less[v] += 1
                first[v] = deg
                hit.add(v)
        wave = {v: first[v] - less[v] for v in hit if first[v] - less[v] < k}
    if not rounds:
        return now, 0, 0, 0
    ids = [*fell, *(v for v in less if v not in fell)]
    rows = small_frame(spark, {"id": ids, "less": [0 if v in fell else less[v] for v in ids], "fell": [fell.get(v) for v in ids]}, {"id": kind, "less": LongType(), "fell": IntegerType()})
    out = now.join(F.broadcast(rows), "id", "left").select(
        "id", (F.col("deg") - F.coalesce("less", F.lit(0))).alias("deg"), F.when(F.col("fell").isNotNull(), F.lit(level)).otherwise(F.col("settled")).cast("int").alias("settled"), F.coalesce("fell", "at").alias("at")
    )
    return kept(out, "peel"), rounds, len(fell), visits


#: Degree of a vertex that never falls.
PINNED = 1 << 40


def _start(edges: DataFrame, pinned: DataFrame | None) -> DataFrame:
    """(id, deg, settled) before the first round; the vertices ``pinned`` (id) never fall."""
    out = degrees(edges).withColumn("settled", F.lit(None).cast("int"))
    if pinned is None:
        return out
    out = out.join(pinned.select("id", F.lit(True).alias("sure")), "id", "left")
    return out.select("id", F.when(F.col("sure"), F.lit(PINNED)).otherwise(F.col("deg")).alias("deg"), "settled")


def core_each(edges: DataFrame | graphs.KeyGroups, ks: Iterable[int], *, metrics: Metrics | None = None, strategy: str = "delta") -> DataFrame:
    """(id, level): the core of each k by a run of its own from the whole graph; the greatest level counts. ``delta`` never
    writes edges, only degrees; groups of keys give the levels of the ids that aren't certain."""
    spec = CoreSpec(ks)
    start = edges.degrees().withColumn("settled", F.lit(None).cast("int")) if isinstance(edges, graphs.KeyGroups) else _start(edges, None)
    if strategy == "delta":
        start = kept(start, "degrees")
    out = start.select("id", F.lit(0).alias("level"))
    for j, k in enumerate(spec, 1):
        if strategy == "delta":
            members = _peeled(edges, start, k, 0, 200, metrics, "single-delta").where("settled is null").select("id", F.lit(j).alias("level"))
        else:
            members = core_single(edges, k, strategy=strategy, metrics=metrics).select(F.col("src").alias("id"), F.lit(j).alias("level")).distinct()
        out = out.unionByName(members)
    return out.groupBy("id").agg(F.max("level").alias("level"))


def core_by_keys(pairs: DataFrame, ks: Iterable[int], method: str = "nested", repeated: bool = False) -> DataFrame:
    """(id, level) of the graph in which ids that share a key are neighbours, from (key, id), distinct unless ``repeated``: the levels of all its
    edges, though edges among ids that a large key settles are not made, and by ``each`` none are stored."""
    spec = CoreSpec(ks)
    if method == "each":
        groups = graphs.KeyGroups(pairs, spec.ks[-1], repeated)
        certain, rest = groups.certain, groups.groups
    elif method == "nested":
        certain, rest = graphs.settled_by_keys(pairs.distinct() if repeated else pairs, spec.ks[-1])
        rest = kept(rest, "graph")
    else:
        raise ValueError(method)
    sure = certain.select("id", F.lit(len(spec)).cast("int").alias("level"))
    if rest.isEmpty():  # large keys have settled all ids, so there is nothing to peel
        return sure
    levels = core_each(groups, spec) if method == "each" else core_nested(mirror(rest), spec, pinned=certain).vertices
    return levels.join(certain, "id", "left_anti").select("id", F.col("level").cast("int").alias("level")).unionByName(sure)


def core_keyed(graph: graphs.KeyedGraph, ks: Iterable[int], *, slack: float = 1.125, metrics: Metrics | None = None) -> CoreView:
    """All levels in one pass, as ``core_nested``, of a graph whose edges aren't stored, but for those of vertices whose degree is
    below ``slack`` of the greatest k: most vertices that fall are among them, and edges of others are made as they fall."""
    spec = CoreSpec(ks)
    start = kept(graph.degrees(), "degrees")
    graph = graph.cover(start.where(F.col("deg") < int(slack * spec.ks[-1])))
    state = start.withColumn("settled", F.lit(None).cast("int"))
    for level, k in enumerate(spec):
        state = _peeled(graph, state, k, level, 400, metrics, "nested")
    return CoreView(graph, state.select("id", F.coalesce("settled", F.lit(len(spec))).cast("int").alias("level")), spec)


def core_nested(edges: DataFrame, ks: Iterable[int], *, skip_empty: bool = True, max_rounds: int = 400, metrics: Metrics | None = None, residual: int = RESIDUAL_EDGES, pinned: DataFrame | None = None) -> CoreView:
    """All levels in one pass: the core of the first k, then each next one within it. Working degrees are
    kept; a settled vertex lowers its neighbours once. A core of at most ``residual`` directed edges is finished in one
    task (0: never). The vertices ``pinned`` (id) are in every core. With ``skip_empty``, the smallest degree that
    is left, taken after the decrements, says which level comes next."""
    spec = CoreSpec(ks)
    edges = kept(edges.select("src", "dst"), "graph")
    inner, state = edges, _start(edges, pinned)
    level, done = 0, []
    while level < len(spec):
        state = _peeled(inner, state, spec.ks[level], level, max_rounds, metrics, "nested")
        level += 1
        # settled vertices, and the edges that lead to them, are of no use to the next levels
        done.append(state.where("settled is not null").select("id", F.col("settled").alias("level")))
        state = state.where("settled is null").select("id", "deg", "settled")
        if level == len(spec):
            break
        if skip_empty:
            least = state.agg(F.min("deg")).first()[0]
            if least is None:
                break
            while level < len(spec) and least >= spec.ks[level]:
                level += 1
        if level < len(spec):
            ids = state.select("id")
            last, inner = inner, kept(inner.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi"), "inner")
            if last is not edges:
                forget(last)
            size = inner.count()
            if size <= residual and pinned is None:  # what is left fits one task: the sequential method gives all its levels at once
                pairs = inner.where("src < dst").toArrow()
                core = coreness_of(zip(pairs.column("src").to_pylist(), pairs.column("dst").to_pylist(), strict=True))
                levels = {"id": list(core), "level": [sum(k <= c for k in spec) for c in core.values()]}
                done.append(small_frame(edges.sparkSession, levels, {"id": edges.schema["src"].dataType, "level": IntegerType()}))
                state = state.limit(0)
                if metrics is not None:
                    metrics.add("residual", spec.ks[level], 1, rows_in=size, changed=len(core), edge_visits=size)
                break
    rest = state.select("id", F.lit(len(spec)).alias("level"))
    vertices = kept(ft.reduce(DataFrame.unionByName, [*done, rest]).select("id", F.col("level").cast("int").alias("level")), "vertices")
    return CoreView(edges, vertices, spec)


def reach_counts(edges: DataFrame, levels: DataFrame, n: int) -> DataFrame:
    """(id, c1..cn, seen): neighbours of level j or more, for each j, and all of them."""
    near = edges.join(levels.select(F.col("id").alias("dst"), F.col("level").alias("far")), "dst")
    return near.groupBy(F.col("src").alias("id")).agg(*[F.count_if(F.col("far") >= j).alias(f"c{j}") for j in range(1, n + 1)], F.count(F.lit(1)).alias("seen"))


def core_fixpoint(edges: DataFrame, ks: Iterable[int], init: DataFrame | None = None, *, max_rounds: int = 400, metrics: Metrics | None = None) -> CoreView:
    """All levels at once from above: each vertex takes the greatest level, at most its own, at which
    enough neighbours stand; ``init`` (id, level) must be an upper bound."""
    spec = CoreSpec(ks)
    edges = kept(edges.select("src", "dst"), "graph")
    start = init if init is not None else degrees(edges).select("id", level_of(F.col("deg"), spec.ks).alias("level"))
    first = kept(start.select("id", F.col("level").cast("int").alias("level"), F.lit(1).alias("moved")), "levels")

    def step(now: DataFrame, _: int) -> DataFrame:
        counts = reach_counts(edges, now, len(spec))
        best = F.greatest(F.lit(0), F.lit(0), *[F.when((F.col(f"c{j}") >= k) & (F.col("level") >= j), j).otherwise(0) for j, k in enumerate(spec, 1)])
        out = now.select("id", "level").join(counts, "id", "left").withColumn("new", F.coalesce(best, F.lit(0)).cast("int"))
        return out.select("id", F.col("new").alias("level"), (F.col("new") < F.col("level")).cast("int").alias("moved"))

    size = edges.count() if metrics is not None else 0
    out = run_until_stable(first, step, lambda now: now.agg(F.sum("moved"), F.lit(size)), max_rounds=max_rounds, metrics=metrics, phase="fixpoint")
    return CoreView(edges, out.select("id", "level"), spec)


def coreness(edges: DataFrame, *, max_rounds: int = 400) -> DataFrame:
    """(id, coreness) of all vertices: each takes the h-index of its neighbours' values until nothing falls."""
    edges = kept(edges.select("src", "dst"), "graph")
    first = kept(degrees(edges).select("id", F.col("deg").alias("value"), F.lit(1).alias("moved")), "coreness")

    def step(now: DataFrame, _: int) -> DataFrame:
        far = now.select(F.col("id").alias("dst"), F.col("value").alias("far"))
        own = now.select(F.col("id").alias("src"), F.col("value").alias("own"))
        seen = edges.join(far, "dst").join(own, "src").groupBy("src", F.least("far", "own").alias("h")).agg(F.count(F.lit(1)).alias("c"))
        above = F.sum("c").over(Window.partitionBy("src").orderBy(F.desc("h")))
        best = seen.select("src", F.least("h", above).alias("b")).groupBy(F.col("src").alias("id")).agg(F.max("b").alias("new"))
        return now.join(best, "id").select("id", F.col("new").alias("value"), (F.col("new") < F.col("value")).cast("int").alias("moved"))

    out = run_until_stable(first, step, lambda now: now.agg(F.sum("moved"), F.lit(0)), max_rounds=max_rounds, phase="coreness")
    return out.select("id", F.col("value").alias("coreness"))


def coreness_of(pairs: Iterable[tuple]) -> dict:
    """Coreness by the sequential bucket method, linear in the edges; ``pairs`` are undirected."""
    near = defaultdict(set)
    for a, b in pairs:
        if a != b:
            near[a].add(b)
            near[b].add(a)
    degree = {v: len(x) for v, x in near.items()}
    buckets = defaultdict(list)
    for v, d in degree.items():
        buckets[d].append(v)
    out, now, d = {}, 0, 0
    top = max(degree.values(), default=0)
    while d <= top:
        if not buckets[d]:
            d += 1
            continue
        v = buckets[d].pop()
        if v in out or degree[v] != d:
            continue
        now = max(now, d)
        out[v] = now
        for w in near[v]:
            if w not in out and degree[w] > d:
                degree[w] -= 1
                buckets[degree[w]].append(w)
        d = max(0, d - 1)
    return out


def core_local(edges: DataFrame, ks: Iterable[int], key: str | None = None, most: int = RESIDUAL_EDGES) -> DataFrame:
    """(key, id, level), each graph of ``key`` of at most ``most`` directed edges in one task: for many graphs that are small
    each. Larger ones go through rounds, all of them as one graph. ``edges``: (key, src, dst), both directions."""
    spec = CoreSpec(ks)
    kind = edges.schema["src"].dataType.simpleString()
    key = key or "view_key"
    if key not in edges.columns:
        edges = edges.withColumn(key, F.lit("all"))
    sizes = edges.groupBy(key).agg(F.count(F.lit(1)).alias("size"))
    sizes = kept(sizes.select(F.col(key).alias("k"), "size", F.monotonically_increasing_id().alias("g")), "sizes")
    small, large = (edges.join(F.broadcast(sizes.where(w)), F.col(key).eqNullSafe(F.col("k"))) for w in (f"size <= {most}", f"size > {most}"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        core = coreness_of(zip(pdf["src"], pdf["dst"], strict=True))
        ids = list(core)
        return pd.DataFrame({key: pdf[key].iloc[0] if len(pdf) else None, "id": ids, "level": [sum(k <= core[v] for k in spec) for v in ids]})

    out = small.select(key, "src", "dst").groupBy(key).applyInPandas(run, f"{key} string, id {kind}, level int")
    if sizes.where(F.col("size") > most).isEmpty():
        return out
    # a vertex of several graphs is one in each: the number of its graph goes with it
    at = lambda c: F.concat_ws(graphs.KEY_MARK, F.col("g").cast("string"), F.col(c).cast("string")).alias(c)
    cut = F.split("id", f"\\{graphs.KEY_MARK}", 2)
    far = core_fixpoint(large.select(at("src"), at("dst")), spec).vertices.select(cut[0].cast("bigint").alias("g"), cut[1].cast(kind).alias("id"), F.col("level").cast("int").alias("level"))
    far = far.join(F.broadcast(sizes), "g").select(F.col("k").cast("string").alias(key), "id", "level")
    return far if sizes.where(F.col("size") <= most).isEmpty() else out.unionByName(far)


def build_view(edges: DataFrame, ks: Iterable[int], method: str = "nested", **options) -> CoreView:
    """A view by ``nested``, ``each``, ``fixpoint`` or ``local``."""
    spec = CoreSpec(ks)
    if method == "nested":
        return core_nested(edges, spec, **options)
    if method == "fixpoint":
        return core_fixpoint(edges, spec, **options)
    if method == "each":
        return CoreView(edges, kept(core_each(edges, spec, **options), "vertices"), spec)
    if method == "local":
        return CoreView(edges, kept(core_local(edges, spec).select("id", "level"), "vertices"), spec)
    raise ValueError(method)
