"""Single-edge maintenance and the sequential method on thousands of small graphs."""

import pytest
from graphs import HAND, levels, random_graph

from kshell.model import CoreSpec
from kshell.operators.construct import coreness_of
from kshell.operators.maintain import ALL, MemoryGraph, delete_edge, insert_edge, settle_batch


def peel(pairs, k):
    pairs = set(pairs)
    while True:
        deg = {}
        for a, b in pairs:
            deg[a] = deg.get(a, 0) + 1
            deg[b] = deg.get(b, 0) + 1
        left = {(a, b) for a, b in pairs if deg[a] >= k and deg[b] >= k}
        if left == pairs:
            return {v for e in pairs for v in e}
        pairs = left


@pytest.mark.parametrize("name", HAND)
def test_hand_built(name):
    pairs, ks, want = HAND[name]
    assert levels(pairs, ks) == want


def test_sequential_equals_peeling():
    for seed in range(800):
        _, pairs, _ = random_graph(seed)
        core = coreness_of(pairs)
        for k in range(1, 8):
            assert {v for v, c in core.items() if c >= k} == peel(pairs, k)


@pytest.mark.parametrize("prune", [ALL, frozenset({"degree"}), frozenset()])
@pytest.mark.parametrize("require", ["both", "either"])
def test_single_updates_equal_rebuild(prune, require):
    for seed in range(600):
        r, pairs, ks = random_graph(seed)
        spec, now = CoreSpec(ks), set(pairs)
        g = MemoryGraph(now, levels(now, ks))
        for _ in range(6):
            a, b = sorted(r.sample(range(14), 2))
            before = dict(g.level)
            if (a, b) in now:
                now.discard((a, b))
                stats = delete_edge(g, a, b, spec)
                step = -1
            else:
                now.add((a, b))
                stats = insert_edge(g, a, b, spec, prune=prune, require=require)
                step = 1
            want = levels(now, ks)
            assert all(g.lev(v) == want.get(v, 0) for v in range(14)), (seed, a, b)
            # the counters kept are those counted anew
            g.sync()
            fresh = MemoryGraph(now, want, spec)
            assert all((g.deg.get(v, 0), g.qual.get(v, 0)) == (fresh.deg.get(v, 0), fresh.qual.get(v, 0)) for v in range(14)), (seed, a, b)
            # only vertices of the base level move, by one
            for v in range(14):
                old = before.get(v, 0)
                if g.lev(v) != old:
                    assert g.lev(v) == old + step and old == stats.base_level


@pytest.mark.parametrize("order", ["delete_first", "insert_first"])
def test_batches_in_memory_equal_rebuild(order):
    for seed in range(600):
        r, pairs, ks = random_graph(seed)
        spec, now = CoreSpec(ks), set(pairs)
        g = MemoryGraph(now, levels(now, ks), spec)
        net = []
        for e in {tuple(sorted(r.sample(range(14), 2))) for _ in range(r.randint(1, 12))}:
            net.append(("D" if e in now else "I", *e))
            now ^= {e}
        settle_batch(g, net, order=order)
        want = levels(now, ks)
        assert all(g.lev(v) == want.get(v, 0) for v in range(14)), seed
        fresh = MemoryGraph(now, want, spec)
        assert all((g.deg.get(v, 0), g.qual.get(v, 0)) == (fresh.deg.get(v, 0), fresh.qual.get(v, 0)) for v in range(14)), seed


def test_pruning_never_adds_candidates():
    for seed in range(300):
        r, pairs, ks = random_graph(seed)
        a, b = sorted(r.sample(range(14), 2))
        if (a, b) in pairs:
            continue
        count = {}
        for name, prune in (("all", ALL), ("none", frozenset())):
            g = MemoryGraph(pairs, levels(pairs, ks))
            count[name] = insert_edge(g, a, b, CoreSpec(ks), prune=prune).candidates
        assert count["all"] <= count["none"]


def test_worked_traces():
    g = MemoryGraph([(1, 2), (2, 3)], {})
    assert insert_edge(g, 1, 3, CoreSpec((2,))).moved == 3
    ring = HAND["cycle6"][0]
    g = MemoryGraph(ring, dict.fromkeys(range(1, 7), 2))
    assert delete_edge(g, 1, 2, CoreSpec((1, 2))).moved == 6
    assert set(g.level.values()) == {1}


def test_spec():
    assert CoreSpec([3, 1, 3]).ks == (1, 3)
    for bad in ([], [0], [-1, 2]):
        with pytest.raises(ValueError, match="thresholds"):
            CoreSpec(bad)
