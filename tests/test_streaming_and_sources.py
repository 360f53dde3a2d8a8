"""Streams of updates, snapshots, deltas, and the helpers around them."""

import pytest
from graphs import levels, random_graph

from kshell.functions import levels as level_functions
from kshell.model import canonical, mirror
from kshell.operators import batch, construct, kselect, measure, workload
from kshell.sources import tables
from kshell.streaming import maintain as streams

KS = (2, 3)
SCHEMA = "seq bigint, op string, u bigint, v bigint, ts timestamp"


def view_of(spark, pairs):
    return construct.core_fixpoint(mirror(canonical(spark.createDataFrame(pairs, "u bigint, v bigint"))), KS)


def got(view):
    return {r["id"]: r["level"] for r in view.vertices.collect()}


def log_of(spark, rows):
    return spark.createDataFrame([(*r, None) for r in rows], "seq bigint, op string, u bigint, v bigint, at string").selectExpr("seq", "op", "u", "v", "timestamp '2024-01-01' + make_interval(0,0,0,0,0,0,seq) as ts")


@pytest.fixture
def stream(spark, tmp_path):
    pairs = [(1, 2), (2, 3), (3, 4), (4, 5), (1, 5)]
    tables.commit_snapshot(view_of(spark, pairs), str(tmp_path / "view"), 0)
    return pairs, tmp_path


def drain(spark, base, **options):
    source = tables.read_update_stream(spark, str(base / "updates"), max_files=1)
    streams.start_maintenance(source, str(base / "view"), str(base / "progress"), drain=True, **options).awaitTermination()


def test_replay_equals_batch_and_restarts(spark, stream):
    pairs, base = stream
    path = str(base / "updates")
    log_of(spark, [(1, "I", 1, 3), (2, "I", 2, 4)]).coalesce(1).write.mode("append").parquet(path)
    drain(spark, base)
    assert tables.versions(spark, str(base / "view")) == [0, 1]
    # later, repeated and out-of-order updates after a restart from the checkpoint
    log_of(spark, [(5, "D", 1, 2), (4, "I", 1, 4), (4, "I", 4, 1), (3, "I", 1, 2)]).coalesce(1).write.mode("append").parquet(path)
    drain(spark, base)
    now = (set(pairs) | {(1, 3), (2, 4), (1, 4)}) - {(1, 2)}
    assert got(tables.load_view(spark, str(base / "view"))) == levels(now, KS)
    # each version but the first holds its changes alone, whatever the size of the view
    last = tables.versions(spark, str(base / "view"))[-1]
    assert not (base / "view" / f"v{last}" / "edges").exists() and (base / "view" / f"v{last}" / "edge_changes").exists()


def test_flush_by_count_and_compaction(spark, stream):
    pairs, base = stream
    log = [(i, "I", 10 + i, 11 + i) for i in range(12)]
    log_of(spark, log).coalesce(1).write.parquet(str(base / "updates"))
    drain(spark, base, policy=batch.BatchPolicy(max_ops=5), keep=1)
    view = tables.load_view(spark, str(base / "view"))
    assert got(view) == levels({*pairs, *[x[2:] for x in log]}, KS)
    before = got(view)
    tables.commit_snapshot(view, str(base / "view"), 9, full_every=1)
    assert tables.drop_versions(spark, str(base / "view"), 1) == [0, 1]
    assert got(tables.load_view(spark, str(base / "view"))) == before


def test_watermark_counts_repeats_once(spark, stream):
    pairs, base = stream
    rows = [(1, "I", 1, 3), (1, "I", 1, 3), (2, "I", 2, 5)]
    log_of(spark, rows).coalesce(1).write.parquet(str(base / "updates"))
    drain(spark, base, watermark="1 hour")
    assert got(tables.load_view(spark, str(base / "view"))) == levels(set(pairs) | {(1, 3), (2, 5)}, KS)


def test_repeated_flush_is_idempotent(spark, stream):
    pairs, base = stream
    other = view_of(spark, [(7, 8)])
    tables.commit_snapshot(other, str(base / "view"), 0)
    assert got(tables.load_view(spark, str(base / "view"), 0)) == levels(pairs, KS)


def test_deltas_and_compaction(spark, stream):
    pairs, base = stream
    path = str(base / "view")
    tables.append_delta(spark.createDataFrame([("I", 1, 3), ("I", 2, 4)], "op string, u bigint, v bigint"), path, 1)
    tables.append_delta(spark.createDataFrame([("D", 2, 4)], "op string, u bigint, v bigint"), path, 2)
    assert got(tables.compact(spark, path, 0)) == levels([*pairs, (1, 3)], KS)
    assert tables.versions(spark, path) == [0, 2]


def test_edge_lists(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# a comment\n1\t2\n2\t3\n")
    (tmp_path / "e.json").write_text('{"u": 1, "v": 2}\n')
    assert {tuple(r) for r in tables.load_edge_list(spark, str(tmp_path / "e.txt")).collect()} == {(1, 2), (2, 3)}
    assert [tuple(r) for r in tables.load_edge_list(spark, str(tmp_path / "e.json"), form="json").collect()] == [(1, 2)]


def test_windows_sessions_and_degrees(spark, tmp_path):
    events = spark.createDataFrame([(1, "2024-01-01 00:00:00"), (1, "2024-01-01 00:00:30"), (1, "2024-01-01 02:00:00"), (2, "2024-01-01 00:01:00")], "user_id bigint, t string").selectExpr("user_id", "timestamp(t) ts")
    assert sorted(r["n"] for r in streams.windows(events, "1 hour").collect()) == [1, 3]
    assert sum(r["n"] for r in streams.windows(events, "1 hour", "30 minutes").collect()) == 8
    assert sorted((r["user_id"], r["n"]) for r in streams.session_bursts(events, "5 minutes").collect()) == [(1, 1), (1, 2), (2, 1)]
    log_of(spark, [(1, "I", 1, 2), (2, "I", 1, 3), (3, "D", 1, 2)]).coalesce(1).write.parquet(str(tmp_path / "u"))
    query = streams.running_degrees(tables.read_update_stream(spark, str(tmp_path / "u"))).writeStream.format("memory").queryName("degrees").outputMode("update").trigger(availableNow=True).start()
    query.awaitTermination()
    assert {r["id"]: r["degree"] for r in spark.table("degrees").collect()} == {1: 1, 2: 0, 3: 1}


def test_batches_cancel_and_split(spark):
    _, pairs, _ = random_graph(77, most=30)
    view = view_of(spark, pairs)
    log = [(i, "I" if i % 3 else "D", i % 14, (i * 5 + 3) % 14) for i in range(40)]
    log = [x for x in log if x[2] != x[3]]
    frame = lambda rows: spark.createDataFrame(rows, "seq bigint, op string, u bigint, v bigint")
    whole = got(batch.apply_batch(view, frame(log)))
    half = batch.apply_batch(batch.apply_batch(view, frame(log[:20])), frame(log[20:]))
    now = set(pairs)
    for _, op, a, b in log:
        e = (min(a, b), max(a, b))
        (now.add if op == "I" else now.discard)(e)
    want = {v: x for v, x in levels(now, KS).items() if x}
    assert {v: x for v, x in whole.items() if x} == want == {v: x for v, x in got(half).items() if x}


def test_scenarios_and_measures(spark):
    pairs = [(a, b) for a in range(30) for b in range(a + 1, min(a + 4, 30))]
    edges = canonical(spark.createDataFrame(pairs, "u bigint, v bigint"))
    for kind in workload.SCENARIOS:
        out = workload.run_scenario(edges, (2, 4), kind, 4, batch_n=6)
        assert out["mismatches"] == 0
        assert out["batch_operations"] > 0 and out["single_operations"] > 0 and out["maintenance_speedup"] > 0 and out["batch_vs_rebuild_per_batch"] > 0
    times = measure.construction_times(mirror(edges), (2, 4))
    assert times["visits_nested"] <= times["visits_each"]
    assert measure.speedup_spread([2.0, 2.0]) == 0


def test_threshold_rules(spark):
    star = [(0, i) for i in range(1, 20)]
    edges = mirror(canonical(spark.createDataFrame(star, "u bigint, v bigint")))
    assert kselect.ks_by_degree_share(edges, (1.0, 0.05)) == (1, 19)
    assert {r["k"]: round(r["share"], 3) for r in kselect.degree_share(edges, (1, 19)).collect()} == {1: 1.0, 19: 0.05}
    assert kselect.ks_by_core_fraction(construct.coreness(edges)) == (1,)
    level_functions.register(spark)
    assert spark.sql("SELECT core_level(7, array(4, 7, 9))").first()[0] == 2
