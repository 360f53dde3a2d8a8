"""Hand-built and random graphs, and exact levels of them."""

import random

from kshell.operators.construct import coreness_of

CLIQUE = lambda ids: [(a, b) for a in ids for b in ids if a < b]
HAND = {
    "two_cliques_bridge": ([*CLIQUE([1, 2, 3, 4]), *CLIQUE([5, 6, 7, 8]), (4, 5)], (2, 3), dict.fromkeys(range(1, 9), 2)),
    "clique_tail": ([*CLIQUE([1, 2, 3, 4, 5]), (5, 6), (6, 7)], (1, 2, 4), {**dict.fromkeys(range(1, 6), 3), 6: 1, 7: 1}),
    "star": ([(0, i) for i in range(1, 7)], (1, 2), dict.fromkeys(range(7), 1)),
    "cycle6": ([(1, 2), (2, 3), (3, 4), (4, 5), (5, 6), (1, 6)], (1, 2), dict.fromkeys(range(1, 7), 2)),
    "k33": ([(a, b) for a in (1, 2, 3) for b in (4, 5, 6)], (2, 3, 4), dict.fromkeys(range(1, 7), 2)),
    "path_cycle": ([(1, 2), (2, 3), (3, 4), (4, 5)], (2,), dict.fromkeys(range(1, 6), 0)),
}


def levels(pairs, ks):
    core = coreness_of(pairs)
    return {v: sum(k <= c for k in ks) for v, c in core.items()}


def random_graph(seed, n=14, most=40):
    r = random.Random(seed)
    pairs = sorted({tuple(sorted(r.sample(range(n), 2))) for _ in range(r.randint(0, most))})
    ks = tuple(sorted(r.sample(range(1, 7), r.randint(1, 3))))
    return r, pairs, ks
