"""Maintenance in the neighbourhood of the changed edges.

A view keeps, for each vertex, its level and two counters at that level: ``deg`` (neighbours of its
level or more) and ``qual`` (neighbours that stand further in, or at the same level with a degree that
reaches the next k). Few vertices are touched by an update or a batch of them, so their
neighbourhoods are read from the view up to a bound, settled in memory, and given back as small
changes to the view; a region beyond the bound is left to the distributed rounds of ``batch``.
The counters decide whom a search may step on, so adjacency is read only for vertices that a search
or a cascade really passes, never for those that it merely looks at.

Insert: only vertices of the base level (the lower level of the two ends) can rise, by one. The
search steps over vertices of that level whose both counters reach the next k; vertices further in
only lend support; the candidates are peeled.
Delete: ends that lose their support fall by one level, and take others with them.
"""

from __future__ import annotations

import zlib
from collections import Counter, deque
from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kshell.model import CoreSpec, CoreView, one_way, small_frame

#: Directed edges that are read into memory for one region at most.
REGION_EDGES = 500_000


class RegionTooLarge(RuntimeError):
    """A region passed the bound; the distributed rounds take it."""


class MemoryGraph:
    """Adjacency, levels and own-level counters in memory.

    ``deg`` is always up to date. ``qual`` is as of the last ``sync``: until then ``stale`` holds the (level, ready)
    that each vertex changed since had at that time, which is what its neighbours' counts were made of."""

    def __init__(self, pairs: Iterable[tuple], level: dict | None = None, spec: CoreSpec | None = None):
        self.near: dict = {}
        self.level: dict = dict(level or {})
        self.deg: dict = {}
        self.qual: dict = {}
        self.stale: dict = {}
        self.spec: CoreSpec | None = None
        for a, b in pairs:
            self.near.setdefault(a, set()).add(b)
            self.near.setdefault(b, set()).add(a)
        if spec is not None:
            self.bind(spec)

    def bind(self, spec: CoreSpec) -> None:
        """Set the thresholds, and count all counters if they aren't there."""
        if self.spec is not None:
            return
        self.spec = spec
        for v in {*self.near, *self.level}:
            self.deg[v] = sum(self.lev(w) >= self.lev(v) for w in self.neighbours(v))
        for v in self.deg:
            self.qual[v] = self._qualified(v)

    # what is known of a graph in memory is all there is
    def load(self, ids: Iterable) -> None:
        for v in ids:
            self.deg.setdefault(v, 0)
            self.qual.setdefault(v, 0)

    def fetch(self, ids: Iterable) -> None:
        for v in ids:
            self.near.setdefault(v, set())
        self.load(ids)

    def has(self, a, b) -> bool:
        return b in self.near.get(a, ())

    def neighbours(self, v) -> set:
        return self.near.get(v, set())

    def lev(self, v) -> int:
        return self.level.get(v, 0)

    def state(self, v) -> tuple[int, bool]:
        """Level, and whether the degree there reaches the next k."""
        j = self.lev(v)
        return j, j < len(self.spec) and self.deg.get(v, 0) >= self.spec.ks[j]

    def lends(self, state: tuple[int, bool], level: int) -> bool:
        """Whether a neighbour in ``state`` counts as qualified for a vertex of ``level``."""
        return level < len(self.spec) and (state[0] > level or (state[0] == level and state[1]))

    def _qualified(self, v) -> int:
        return sum(self.lends(self.state(w), self.lev(v)) for w in self.neighbours(v))

    def _touch(self, v) -> tuple[int, bool]:
        return self.stale.setdefault(v, self.state(v))

    def _edge(self, a, b, step: int) -> None:
        was = self._touch(a), self._touch(b)
        for v, w, mine, theirs in ((a, b, *was), (b, a, *reversed(was))):
            if self.lev(w) >= self.lev(v):
                self.deg[v] += step
            if self.lends(theirs, mine[0]):
                self.qual[v] += step

    def link(self, a, b) -> None:
        self.load([a, b])
        self.near.setdefault(a, set()).add(b)
        self.near.setdefault(b, set()).add(a)
        self._edge(a, b, 1)

    def cut(self, a, b) -> None:
        self.load([a, b])
        self.near[a].discard(b)
        self.near[b].discard(a)
        self._edge(a, b, -1)

    def move(self, new: dict) -> set:
        """Give vertices other levels; returns the neighbours whose degree changed by it."""
        self.fetch(list(new))
        old = {v: self.lev(v) for v in new}
        for v in new:
            self._touch(v)
        self.level.update(new)
        hit = set()
        for v, j in new.items():
            self.deg[v] = sum(self.lev(w) >= j for w in self.near[v])
            for w in self.near[v]:
                if w not in new:
                    step = (j >= self.lev(w)) - (old[v] >= self.lev(w))
                    if step:
                        # the state before the move, taken once: w's own level isn't moving
                        self._touch(w)
                        self.deg[w] += step
                        hit.add(w)
        return hit

    def sync(self) -> None:
        """Bring the qualified counts up to date with all levels and degrees."""
        changed = {v: was for v, was in self.stale.items() if self.state(v) != was}
        self.stale = {}
        if not changed:
            return
        # the states while the fetch adds vertices are those before it; new ones are as stored
        self.fetch(list(changed))
        shifted = {v for v, was in changed.items() if was[0] != self.lev(v)}
        for v, was in changed.items():
            now = self.state(v)
            for w in self.near[v]:
                if w not in shifted:
                    step = self.lends(now, self.lev(w)) - self.lends(was, self.lev(w))
                    if step:
                        self.qual[w] += step
        for v in shifted:
            self.qual[v] = self._qualified(v)


class Region(MemoryGraph):
    """Neighbourhoods of a counted view, read when they are first needed, at most ``max_edges`` directed edges and as
    many vertices in all; changes are held here until ``flush``."""

    def __init__(self, view: CoreView, max_edges: int = REGION_EDGES):
        super().__init__(())
        self.view, self.spec, self.max_edges = view.counted(), view.spec, max_edges
        self.spark = self.view.edges.sparkSession
        self.kind = self.view.edges.schema["src"].dataType
        self.read = 0
        self.jobs = 0
        self.first: dict = {}  # stored (level, deg, qual); None for a vertex the view doesn't have
        self.present: dict = {}  # pairs whose presence is known
        self.plus: dict = {}
        self.minus: dict = {}

    def _ids(self, ids: list, name: str) -> DataFrame:
        return F.broadcast(small_frame(self.spark, {name: ids}, {name: self.kind}))

    def _taken(self, rows: DataFrame) -> list[tuple]:
        got = rows.limit(self.max_edges - self.read + 1).toArrow()
        self.jobs += 1
        self.read += got.num_rows
        if self.read > self.max_edges:
            raise RegionTooLarge(f"over {self.max_edges} rows around the update")
        return list(zip(*[c.to_pylist() for c in got.columns], strict=True)) if got.num_rows else []

    def _know(self, v, level, deg, qual) -> None:
        if v not in self.first:
            self.first[v] = (level, deg, qual)
            self.level[v], self.deg[v], self.qual[v] = level, deg, qual

    def load(self, ids: Iterable) -> None:
        new = list({v for v in ids if v not in self.first})
        if not new:
            return
        for row in self._taken(self.view.vertices.join(self._ids(new, "id"), "id").select("id", "level", "deg", "qual")):
            self._know(*row)
        for v in new:
            if v not in self.first:
                self.first[v] = None
                self.level[v] = self.deg[v] = self.qual[v] = 0
                self.near[v] = set(self.plus.get(v, ()))

    def _adjacent(self, at: DataFrame) -> DataFrame:
        far = self.view.vertices.select(F.col("id").alias("dst"), "level", "deg", "qual")
        return at.join(far, "dst").select("src", "dst", "level", "deg", "qual")

    def _keep(self, rows: list[tuple], ids: Iterable) -> None:
        for src, dst, level, deg, qual in rows:
            self._know(dst, level, deg, qual)
            self.near.setdefault(src, set()).add(dst)
        for v in ids:
            mine = self.near.setdefault(v, set())
            mine |= self.plus.get(v, set())
            mine -= self.minus.get(v, set())

    def fetch(self, ids: Iterable) -> None:
        new = [v for v in dict.fromkeys(ids) if v not in self.near]
        if not new:
            return
        self.load(new)
        new = [v for v in new if v not in self.near]
        if not new:
            return
        edges = self.view.edges
        if "part" in edges.columns and len(new) < 64:  # a few vertices lie in a few directories
            edges = edges.where(F.col("part").isin(sorted({zlib.crc32(str(v).encode()) % self.view.parts for v in new})))
        self._keep(self._taken(self._adjacent(edges.join(self._ids(new, "src"), "src").select("src", "dst"))), new)

    def probe(self, pairs: Iterable[tuple]) -> None:
        """Find out which of the edges (u, v) are there."""
        new = sorted({p for p in pairs if p not in self.present})
        if not new:
            return
        asked = small_frame(self.spark, {"src": [a for a, _ in new], "dst": [b for _, b in new]}, {"src": self.kind, "dst": self.kind})
        found = set(self._taken(self.view.edges.select("src", "dst").join(F.broadcast(asked), ["src", "dst"], "left_semi")))
        for p in new:
            self.present[p] = p in found

    def has(self, a, b) -> bool:
        pair = (a, b) if a < b else (b, a)
        if pair not in self.present:
            self.probe([pair])
        return self.present[pair]

    def warm(self) -> None:
        """Read at once the neighbourhoods that searches and cascades pass most: vertices whose counters all but reach
        the next k, and those that would fall by losing one neighbour, if together they are within half the bound."""
        ks = F.array(*[F.lit(int(k)) for k in self.spec])
        up, down = F.get(ks, F.col("level")), F.get(ks, F.col("level") - 1)
        rises = F.coalesce((F.col("deg") >= up - 1) & (F.col("qual") >= up - 1), F.lit(False))
        falls = F.coalesce(F.col("deg") <= down, F.lit(False)) & (F.col("level") > 0)
        some = self.view.vertices.where(rises | falls).select(F.col("id").alias("src"))
        room = (self.max_edges - self.read) // 2
        near = self.view.edges.select("src", "dst").join(some, "src", "left_semi")
        size = near.limit(room + 1).count()
        self.jobs += 1
        if not size or size > room:
            return
        rows = self._taken(self._adjacent(near))
        ids = {r[0] for r in rows} - set(self.near)
        self.load(ids)
        self._keep([r for r in rows if r[0] in ids], ids)

    def prepare(self, updates: Iterable[tuple], warm: bool = True) -> None:
        """Read what a log (op, u, v) needs in any case: its pairs, their ends, and the neighbourhoods of the ends whose
        degree its operations can take over or under a threshold."""
        real = [(op, u, v) for op, u, v in updates if u != v]
        self.probe({(min(u, v), max(u, v)) for _, u, v in real})
        change = {op: Counter(x for o, *ends in real if o == op for x in ends) for op in ("I", "D")}
        ends = {*change["I"], *change["D"]}
        self.load(ends)

        def crosses(v) -> bool:
            low, high = self.deg[v] - change["D"][v], self.deg[v] + change["I"][v]
            j = self.lev(v)
            return (j < len(self.spec) and low < self.spec.ks[j] <= high) or (j > 0 and low < self.spec.ks[j - 1])

        if warm:
            self.warm()
        self.fetch([v for v in ends if crosses(v)])

    def link(self, a, b) -> None:
        self.load([a, b])
        self._lay(a, b, self.minus, self.plus)
        for v, w in ((a, b), (b, a)):
            if v in self.near:
                self.near[v].add(w)
        self._edge(a, b, 1)

    def cut(self, a, b) -> None:
        self.load([a, b])
        self._lay(a, b, self.plus, self.minus)
        for v, w in ((a, b), (b, a)):
            if v in self.near:
                self.near[v].discard(w)
        self._edge(a, b, -1)

    def _lay(self, a, b, back: dict, forth: dict) -> None:
        """Take an opposite change back, or note a new one."""
        for v, w in ((a, b), (b, a)):
            if w in back.get(v, ()):
                back[v].discard(w)
            else:
                forth.setdefault(v, set()).add(w)
        self.present[(a, b) if a < b else (b, a)] = forth is self.plus

    def flush(self) -> CoreView:
        """The view with all changes laid over it."""
        self.sync()
        changed = [v for v, was in self.first.items() if was != (self.level[v], self.deg[v], self.qual[v])]
        lost = [v for v in changed if not self.level[v] and not self.deg[v]]
        stay = [v for v in changed if self.level[v] or self.deg[v]]
        pick = lambda d: ([a for a, x in d.items() for _ in x], [b for x in d.values() for b in x])
        return self.view.overlaid(
            vertices={"id": stay, "level": [self.level[v] for v in stay], "deg": [self.deg[v] for v in stay], "qual": [self.qual[v] for v in stay]},
            gone=[v for v in [*stay, *lost] if self.first[v] is not None],
            added=pick(self.plus),
            removed=pick(self.minus),
        )


@dataclass
class UpdateStats:
    """What one update did: the reason it stopped, and its work."""

    op: str
    u: object
    v: object
    base_level: int = 0
    reason: str = "applied"
    visited: int = 0
    candidates: int = 0
    moved: int = 0


def qualifies(g: MemoryGraph, v, k: float, prune: frozenset) -> bool:
    """Whether a vertex can enter the next core at all, by its counters."""
    return ("degree" not in prune or g.deg.get(v, 0) >= k) and ("qualified" not in prune or g.qual.get(v, 0) >= k)


def find_candidates(g: MemoryGraph, seeds: Iterable, j: int, k: float, prune: frozenset) -> tuple[set, int]:
    """(vertices of level ``j`` that the seeds reach over vertices that qualify, edges looked at)."""
    found = {v for v in seeds if g.lev(v) == j and qualifies(g, v, k, prune)}
    layer, visits = list(found), 0
    while layer:
        g.fetch(layer)
        visits += sum(len(g.neighbours(v)) for v in layer)
        layer = list({w for v in layer for w in g.neighbours(v) if w not in found and g.lev(w) == j and qualifies(g, w, k, prune)})
        found.update(layer)
    return found, visits


def peel_candidates(g: MemoryGraph, found: set, j: int, k: float) -> set:
    """Candidates that keep ``k`` neighbours among themselves and the vertices further in."""
    left = set(found)
    support = {v: sum(w in left or g.lev(w) > j for w in g.neighbours(v)) for v in left}
    queue = deque(v for v in left if support[v] < k)
    while queue:
        v = queue.popleft()
        if v not in left:
            continue
        left.discard(v)
        for w in g.neighbours(v):
            if w in left:
                support[w] -= 1
                if support[w] < k:
                    queue.append(w)
    return left


def cascade(g: MemoryGraph, hit: Iterable) -> tuple[set, int, int]:
    """Lower the vertices of ``hit`` that lost their support, and whom they take with them, a level a wave:
    (vertices that fell, falls, edges looked at)."""
    fell, falls, visits = set(), 0, 0
    short = lambda v: g.lev(v) > 0 and g.deg.get(v, 0) < g.spec.ks[g.lev(v) - 1]
    wave = {v for v in hit if short(v)}
    while wave:
        fell |= wave
        falls += len(wave)
        around = g.move({v: g.lev(v) - 1 for v in wave})
        visits += sum(len(g.neighbours(v)) for v in wave)
        wave = {v for v in around | wave if short(v)}
    return fell, falls, visits


ALL = frozenset({"degree", "qualified"})


def insert_edge(g: MemoryGraph, u, v, spec: CoreSpec, *, prune: Iterable[str] = ALL, require: str = "both") -> UpdateStats:
    """Insert one edge and raise whom it raises."""
    prune = frozenset(prune)
    g.bind(spec)
    stats = UpdateStats("I", u, v)
    if u == v or g.has(u, v):
        stats.reason = "no change"
        return stats
    g.link(u, v)
    j = stats.base_level = min(g.lev(u), g.lev(v))
    if j == len(spec):
        stats.reason = "innermost"
        return stats
    k = spec.k(j + 1)
    base = [x for x in (u, v) if g.lev(x) == j]
    for test in ("degree", "qualified"):
        if test in prune:
            if test == "qualified":
                g.sync()
            enough = [qualifies(g, x, k, frozenset({test})) for x in base]
            if not (all(enough) if require == "both" else any(enough)):
                stats.reason = test
                return stats
    g.sync()
    found, stats.visited = find_candidates(g, base, j, k, prune)
    stats.candidates = len(found)
    up = peel_candidates(g, found, j, k)
    if up:
        g.move(dict.fromkeys(up, j + 1))
    stats.moved = len(up)
    stats.reason = "promoted" if up else "peeled"
    return stats


def delete_edge(g: MemoryGraph, u, v, spec: CoreSpec) -> UpdateStats:
    """Delete one edge and lower whom it lowers."""
    g.bind(spec)
    stats = UpdateStats("D", u, v)
    if not g.has(u, v):
        stats.reason = "no change"
        return stats
    j = stats.base_level = min(g.lev(u), g.lev(v))
    g.cut(u, v)
    if j == 0:
        stats.reason = "outside"
        return stats
    fell, stats.moved, stats.visited = cascade(g, (u, v))
    stats.reason = "demoted" if fell else "degree kept"
    return stats


def apply_one_by_one(view: CoreView, updates: Iterable[tuple], *, max_edges: int = REGION_EDGES, **options) -> tuple[CoreView, list[UpdateStats]]:
    """Apply (op, u, v) in order, each by itself; the log itself is what the caller holds. Neighbourhoods that the log
    needs are read together beforehand. A region beyond the bound: the whole log goes through the distributed rounds."""
    log, g = list(updates), Region(view, max_edges)
    out: list[UpdateStats] = []
    try:
        g.prepare(log)
        for op, u, v in log:
            out.append(insert_edge(g, u, v, view.spec, **options) if op == "I" else delete_edge(g, u, v, view.spec))
        return g.flush(), out
    except RegionTooLarge:
        from kshell.operators.batch import apply_batch

        out += [UpdateStats(op, u, v, reason="batched") for op, u, v in log[len(out) :]]
        types = {"seq": "bigint", "op": "string"} | dict.fromkeys(("u", "v"), g.kind.simpleString())
        rows = g.spark.createDataFrame([(i, *x) for i, x in enumerate(log)], ", ".join(f"{c} {t}" for c, t in types.items()))
        return apply_batch(g.view, rows, region_edges=0), out


def settle_batch(g: Region, net: list[tuple], *, mode: str = "exact", order: str = "delete_first") -> Counter:
    """Apply the net changes (op, u, v) of a batch within a region; returns its work."""
    work: Counter = Counter()
    for op in ("D", "I") if order == "delete_first" else ("I", "D"):
        some = [(u, v) for o, u, v in net if o == op]
        if not some:
            continue
        if op == "D":
            for u, v in some:
                g.cut(u, v)
            _, falls, visits = cascade(g, {x for e in some for x in e})
            work["demoted"] += falls
        else:
            for u, v in some:
                g.link(u, v)
            work["promoted"], visits, found = 0, 0, 0
            later: dict = {}
            for j, k in enumerate(g.spec):
                g.sync()
                seeds = {x for u, v in some if min(g.lev(u), g.lev(v)) >= j for x in (u, v)}
                region, seen = find_candidates(g, seeds, j, k, ALL)
                up = dict.fromkeys(peel_candidates(g, region, j, k), j + 1)
                visits, found = visits + seen, found + len(region)
                work["promoted"] += len(up)
                if mode == "single_pass":  # all levels on the levels as they were
                    later |= up
                elif up:
                    g.move(up)
            if later:
                g.move(later)
            work["candidates"] += found
        work["edge_visits"] += visits
    g.sync()
    return work


def maintain_each_k(views: dict[int, CoreView], updates: list[tuple]) -> tuple[dict[int, CoreView], dict[int, list[UpdateStats]]]:
    """One view a k, each kept fresh by itself (the earlier way, a baseline)."""
    done = {k: apply_one_by_one(view, updates) for k, view in views.items()}
    return {k: x[0] for k, x in done.items()}, {k: x[1] for k, x in done.items()}


def vertex_ops(edges: DataFrame, ids: DataFrame, op: str = "D") -> DataFrame:
    """(op, u, v): the edge operations of inserting or deleting whole vertices."""
    touched = edges.join(ids.select(F.col("id").alias("src")), "src", "left_semi")
    both = touched.select("src", "dst").unionByName(touched.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    return one_way(both).select(F.lit(op).alias("op"), "u", "v")

