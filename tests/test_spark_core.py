"""Distributed construction, counters and batches against the sequential method."""

import pytest
from graphs import HAND, levels, random_graph

from kshell.model import CoreSpec, canonical, mirror
from kshell.operators import batch, certify, communities, components, construct, counters, graphs, maintain
from kshell.operators.construct import build_view, core_single


def frame(spark, pairs):
    return mirror(canonical(spark.createDataFrame(list(pairs) or [(0, 0)], "u bigint, v bigint")))


def merged(seeds):
    """Several random graphs side by side, so that one run tests many."""
    pairs = []
    for i, seed in enumerate(seeds):
        _, some, _ = random_graph(seed)
        pairs += [(100 * i + a, 100 * i + b) for a, b in some]
    return pairs


MANY = merged(range(40))
KS = (2, 3, 5)


def got(df):
    return {r["id"]: r["level"] for r in df.collect()}


@pytest.mark.parametrize("method", ["nested", "each", "fixpoint", "local"])
def test_methods(spark, method):
    assert got(build_view(frame(spark, MANY), KS, method).vertices) == levels(MANY, KS)


@pytest.mark.parametrize(("tail", "most"), [(0, 10**5), (3, 10**5), (10**4, 20)])
def test_rounds_and_their_tail_agree(spark, monkeypatch, tail, most):
    """Rounds over the whole state, over neighbourhoods alone, and both in turn, with the same rounds of removal."""
    monkeypatch.setattr(construct, "TAIL_EDGES", most)
    edges = frame(spark, MANY)
    run = lambda t: construct._peeled(edges, construct.degrees(edges).selectExpr("id", "deg", "cast(null as int) settled"), 3, 0, 99, None, "test", tail=t)
    rows = lambda df: sorted(tuple(r) for r in df.select("id", "settled", "at").collect())
    assert rows(run(tail)) == rows(run(0))
    assert got(construct.core_nested(edges, KS, residual=most).vertices) == levels(MANY, KS)
    assert got(construct.core_nested(edges, KS, residual=0).vertices) == levels(MANY, KS)


def test_hand_built(spark):
    for name, (pairs, ks, want) in HAND.items():
        assert got(build_view(frame(spark, pairs), ks).vertices) == want, name


@pytest.mark.parametrize("strategy", ["delta", "rescan"])
def test_single(spark, strategy):
    core = core_single(frame(spark, MANY), 3, strategy=strategy)
    want = {v for v, j in levels(MANY, (3,)).items() if j}
    assert {r["src"] for r in core.collect()} == want


def test_string_ids_and_dirt(spark):
    raw = spark.createDataFrame([("a", "b"), ("b", "a"), ("a", "a"), ("b", "c"), ("c", "a"), (None, "a")], "u string, v string")
    assert got(build_view(mirror(canonical(raw)), (2,)).vertices) == {"a": 1, "b": 1, "c": 1}


def test_empty(spark):
    for method in ("nested", "each", "fixpoint", "local"):
        assert got(build_view(frame(spark, []), (1, 2), method).vertices) == {}
    view = build_view(frame(spark, []), (1, 2))
    log = spark.createDataFrame([(0, "I", 1, 2), (1, "D", 3, 4)], "seq bigint, op string, u bigint, v bigint")
    for region in (0, 1000):
        assert got(batch.apply_batch(view, log, region_edges=region).vertices) == {1: 1, 2: 1}
        assert got(batch.apply_batch(view, log.limit(0), region_edges=region).vertices) == {}


def test_above_degeneracy(spark):
    assert set(got(build_view(frame(spark, MANY), (40, 50)).vertices).values()) == {0}


def test_coreness(spark):
    want = construct.coreness_of(MANY)
    assert {r["id"]: r["coreness"] for r in construct.coreness(frame(spark, MANY)).collect()} == want


def brute_counters(pairs, ks):
    lev, near = levels(pairs, ks), {}
    for a, b in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    deg = {v: [sum(lev[w] >= j for w in near[v]) for j in range(lev[v] + 1)] for v in near}
    spec = CoreSpec(ks)
    qual = {v: [sum(lev[w] >= j and deg[w][j] >= spec.k(j + 1) for w in near[v]) for j in range(lev[v] + 1)] for v in near}
    return lev, deg, qual


def test_counters(spark):
    view = build_view(frame(spark, MANY), KS)
    lev, deg, qual = brute_counters(MANY, KS)
    rows = counters.qualified_counts(view.edges, view.vertices, view.spec).collect()
    assert {r["id"]: (list(r["deg"]), list(r["qual"])) for r in rows} == {v: (deg[v], qual[v]) for v in deg}
    own = {r["id"]: (r["deg_own"], r["qual_own"]) for r in counters.own_counters(view.edges, view.vertices, view.spec).collect()}
    assert own == {v: (deg[v][lev[v]], qual[v][lev[v]]) for v in deg}


@pytest.mark.parametrize(("order", "region", "part_edges"), [("delete_first", 0, 10**6), ("insert_first", 0, 10**6), ("delete_first", 10**5, 10**6), ("insert_first", 10**5, 300), ("delete_first", 500, 300)])
def test_batches_equal_rebuild(spark, order, region, part_edges):
    pairs, log, final, seq = [], [], [], 0
    for i in range(40):
        r, some, _ = random_graph(500 + i)
        now = set(some)
        pairs += [(100 * i + a, 100 * i + b) for a, b in some]
        for _ in range(r.randint(1, 6)):
            a, b = sorted(r.sample(range(14), 2))
            op = "D" if (a, b) in now and r.random() < 0.8 else "I"
            (now.discard if op == "D" else now.add)((a, b))
            log.append((seq, op, 100 * i + b, 100 * i + a))
            seq += 1
        final += [(100 * i + a, 100 * i + b) for a, b in now]
    view = build_view(frame(spark, pairs), KS).counted(part_edges)
    assert (view.parts > 1) == (part_edges < 10**6)
    after = batch.apply_batch(view, spark.createDataFrame(log, "seq bigint, op string, u bigint, v bigint"), order=order, region_edges=region)
    own = counters.own_counters(after.edges, after.vertices, after.spec).select("id", "level", "deg_own", "qual_own")
    assert sorted(map(tuple, after.vertices.select("id", "level", "deg", "qual").collect())) == sorted(map(tuple, own.collect()))
    want = levels(final, KS)
    assert {v: x for v, x in got(after.vertices).items() if x} == {v: x for v, x in want.items() if x}
    assert {(r["u"], r["v"]) for r in after.edges.where("src < dst").selectExpr("src u", "dst v").collect()} == set(final)
    assert all(r["violations"] == 0 for r in certify.certify(after).collect())


def test_single_pass_may_stay_low(spark):
    view = build_view(frame(spark, [(10, 11)]), (1, 2))
    log = spark.createDataFrame([(0, "I", 1, 2), (1, "I", 2, 3), (2, "I", 1, 3)], "seq bigint, op string, u bigint, v bigint")
    low = got(batch.apply_batch(view, log, mode="single_pass").vertices)
    full = got(batch.apply_batch(view, log).vertices)
    assert [low[v] for v in (1, 2, 3)] == [1, 1, 1] and [full[v] for v in (1, 2, 3)] == [2, 2, 2]


def test_double_drop(spark):
    pairs = [(a, b) for a in range(1, 6) for b in range(a + 1, 6)]
    view = build_view(frame(spark, pairs), (2, 3, 4))
    log = spark.createDataFrame([(i, "D", 1, b) for i, b in enumerate((2, 3, 4))], "seq bigint, op string, u bigint, v bigint")
    assert got(batch.apply_batch(view, log).vertices) == {1: 0, 2: 2, 3: 2, 4: 2, 5: 2}


def test_one_by_one(spark):
    pairs, ks = HAND["cycle6"][0], (1, 2)
    view = build_view(frame(spark, pairs), ks)
    after, stats = maintain.apply_one_by_one(view, [("D", 1, 2), ("I", 1, 3), ("I", 1, 3), ("D", 7, 8)])
    assert [s.reason for s in stats] == ["demoted", "promoted", "no change", "no change"]
    now = (set(pairs) - {(1, 2)}) | {(1, 3)}
    assert got(after.vertices) == levels(now, ks)


def test_log_beyond_the_bound(spark):
    """A log whose region is too large goes through the rounds, with the same levels."""
    log = [("D", *e) for e in MANY[::9]] + [("I", 1, 105), ("I", 2, 105), ("I", 3, 105)]
    view = build_view(frame(spark, MANY), KS)
    after, stats = maintain.apply_one_by_one(view, log, max_edges=60)
    assert stats[-1].reason == "batched" and len(stats) == len(log)
    now = set(MANY) - set(MANY[::9]) | {(1, 105), (2, 105), (3, 105)}
    assert got(after.vertices) == levels(now, KS)


def test_views_are_written_after_some_batches(spark):
    view, now = build_view(frame(spark, MANY), KS), set(MANY)
    for i in range(9):
        gone = MANY[i * 11]
        now -= {gone}
        view = batch.apply_batch(view, spark.createDataFrame([(0, "D", *gone)], "seq bigint, op string, u bigint, v bigint"))
    assert view.overlays == 1 and len(view.changes) == 9
    assert {v: x for v, x in got(view.vertices).items()} == levels(now, KS)
    assert view.edges.count() == 2 * len(now)


def test_materialised_view_has_no_edge_outside_the_lowest_core(spark, tmp_path):
    view = build_view(frame(spark, MANY), KS)
    gone = next(e for e in MANY if min(levels(MANY, KS)[x] for x in e) == 1)
    after = batch.apply_batch(view, spark.createDataFrame([(0, "D", *gone)], "seq bigint, op string, u bigint, v bigint"))
    path = after.materialise(str(tmp_path / "view"))
    want = levels(set(MANY) - {gone}, KS)
    assert {(r["src"], r["dst"]) for r in spark.read.parquet(f"{path}/edges").collect()} == {x for a, b in set(MANY) - {gone} if want[a] and want[b] for x in ((a, b), (b, a))}


def test_hot_keys_and_blocks(spark):
    """Pairs do not depend on how the ids of a key are dealt to blocks."""
    rows = spark.createDataFrame([(k, i) for k in range(3) for i in range(12 * (k + 1))], "key int, id int")
    want = {(a, b) for a in range(36) for b in range(a + 1, 36)}
    for block in (5, 1000):
        found = [tuple(r) for r in graphs._sharing(rows, None, block).collect()]
        assert set(found) == want and len(found) == len(want)
    vectors = spark.createDataFrame([(i, [float(i % 7), 1.0, float(i % 3)]) for i in range(30)], "vec_id int, embedding array<float>")
    one, many = ({tuple(r) for r in graphs.embedding_neighbour_edges(vectors, 3, block=b).collect()} for b in (1000, 4))
    assert one == many


def test_refreshed_counters(spark):
    view = build_view(frame(spark, MANY), KS)
    before = counters.own_counters(view.edges, view.vertices, view.spec)
    gone = spark.createDataFrame([MANY[0], MANY[-1], MANY[len(MANY) // 2]], "u bigint, v bigint")
    after = batch.batch_delete(view, gone)
    ends = gone.selectExpr("u id").union(gone.selectExpr("v id"))
    moved = certify.level_mismatches(view.vertices, after.vertices).select("id").union(ends).distinct()
    want = sorted(map(tuple, counters.own_counters(after.edges, after.vertices, after.spec).collect()))
    have = counters.refresh_levels(after, moved, before.join(after.vertices.select("id"), "id", "left_semi"))
    assert sorted(map(tuple, have.collect())) == want


def test_strata_and_communities(spark):
    pairs = [*HAND["two_cliques_bridge"][0], (20, 21), (21, 22), (20, 22)]
    view = build_view(frame(spark, pairs), (2, 3))
    assert {r["id"]: r["community"] for r in communities.communities(view, 1).collect()} == {**dict.fromkeys(range(1, 9), 1), **dict.fromkeys((20, 21, 22), 20)}
    assert view.stratum_edges(2).count() == 26
    assert {r["level"] for r in view.edge_levels().collect()} == {1, 2}
    top = communities.influencers(view, 2, 1).collect()[0]
    assert (top["id"], top["deg"]) == (4, 4)


def test_few_edges_are_components_without_rounds(spark, monkeypatch):
    """Components in one task, by rounds and by union-find agree; few edges are written once, not in every round."""
    chain = [(i, i + 1) for i in range(1000, 1300)] + [(2 * i, 2 * i + 2) for i in range(200)][::-1]
    star = [(5000, i) for i in range(4000, 4400)] + [(i, 5000) for i in range(4300, 4500)]
    pairs = [*MANY, *chain, *star, (-7, 6000), (6000, -7), (9000, 9000), (None, 1)]
    up = {}

    def root(i):
        while up.setdefault(i, i) != i:
            i = up[i]
        return i

    for a, b in pairs:
        if a is not None and a != b:
            x, y = sorted((root(a), root(b)))
            up[y] = x
    written, kept = [], components.kept
    monkeypatch.setattr(components, "kept", lambda df, name: written.append(name) or kept(df, name))
    edges = spark.createDataFrame(pairs, "u bigint, v bigint")
    found = components.connected_components(edges).collect()
    assert len(written) == 1
    assert len(found) == len(up) and {r["id"]: r["component"] for r in found} == {i: root(i) for i in up}
    assert sorted(found) == sorted(components.connected_components(edges, residual=0).collect()) and len(written) > 4
    assert components.connected_components(edges.where("u is null")).count() == 0
