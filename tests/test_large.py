"""Paths that large tables take, on small ones."""

import numpy as np
from graphs import levels, random_graph

from kshell.model import mirror
from kshell.operators import batch, construct, graphs, kselect
from kshell.plans.rounds import Metrics


def test_nearest_vectors_meet_as_matrices(spark):
    """Ties of equal vectors, zero and null vectors, by blocks and at once; no function of a single pair in the plan."""
    r = np.random.default_rng(5)
    vectors = [[float(x) for x in r.integers(-2, 3, 3)] for _ in range(60)] + [[1.0, 1.0, 2.0]] * 20 + [[0.0, 0.0, 0.0], None]
    rows = spark.createDataFrame(list(enumerate(vectors)), "vec_id bigint, embedding array<float>")
    n, want = 4, set()

    def score(x, y):
        if x is None or y is None:
            return (0, 0)
        a, b = (sum(v * v for v in z) ** 0.5 for z in (x, y))
        return (1, round(sum(v * w for v, w in zip(x, y, strict=True)) / (a * b), 6)) if a and b else (2, 0)

    for i, x in enumerate(vectors):
        best = sorted((j for j in range(len(vectors)) if j != i), key=lambda j: ([-s for s in score(x, vectors[j])], j))[:n]
        want |= {(min(i, j), max(i, j)) for j in best}
    for block in (1000, 9):
        edges = graphs.embedding_neighbour_edges(rows, n, block=block)
        assert sorted(map(tuple, edges.collect())) == sorted(want)
        assert "zip_with" not in edges._jdf.queryExecution().executedPlan().toString()


def test_nearest_vectors_are_the_exact_ones(monkeypatch):
    """By single precision, by runs of columns with a rest, with vectors that it can't hold, and without sorting all scores."""
    import pyarrow as pa

    from kshell.functions import nearest as search

    r = np.random.default_rng(8)
    for scale, count in ((1.0, 700), (1e150, 90), (1e-120, 90)):
        x = np.round(r.normal(size=(count, 16)), 1)
        x[5:40] = x[:35] + 1e-7 * r.normal(size=(35, 16))
        x[7] = 0
        x[:50] *= scale
        table = pa.table({"id": list(range(count)), "e": pa.array([None if i == 9 else list(v) for i, v in enumerate(x)], pa.list_(pa.float64()))})
        sorted_, partition = [], np.partition
        with monkeypatch.context() as m:
            m.setattr(np, "partition", lambda a, *k, **o: sorted_.append(a.shape[1]) or partition(a, *k, **o))  # noqa: B023
            got = search.nearest(table, table.slice(0, count - 1), 3)
        with np.errstate(all="ignore"):
            norm = np.sqrt(search._in_turn(x.T.copy(), x.T.copy()))
            score = np.stack([search.micros(search._in_turn(np.repeat(v[:, None], count, 1), x.T.copy()) / (norm[i] * norm)) for i, v in enumerate(x)])
        score[9] = score[:, 9] = search._INT.min
        want = [(i, j, int(score[i, j])) for i in range(count) for j in sorted((j for j in range(count - 1) if j != i), key=lambda j: (-int(score[i, j]), j))[:3]]  # noqa: B023
        assert list(zip(*(c.to_pylist() for c in got.columns), strict=True)) == want
        assert count < 100 or max(sorted_) < 100


def _keyed(seed, keys=60, ids=90):
    """Keys of one to thirty ids, some of the same ids, and a null id."""
    r = np.random.default_rng(seed)
    rows = {(f"k{k}", int(i)) for k in range(keys) for i in r.choice(ids, r.integers(1, 5) if k % 6 else 30, replace=False)}
    rows |= {(f"twin{k}", i) for k, i in rows if k in ("k0", "k1", "k7")} | {("k0", None), ("k2", None)}
    return sorted(rows, key=str)


def _pairs(rows):
    near = {}
    for k, i in rows:
        if i is not None:
            near.setdefault(k, set()).add(i)
    return {(a, b) for x in near.values() for a in x for b in x if a < b}


def test_pairs_that_share_many_keys_are_made_once(spark):
    rows = _keyed(1)
    frame = spark.createDataFrame(rows, "key string, id bigint")
    for block in (4, 1000):
        edges = graphs._sharing_once(frame, None, block)
        assert sorted(map(tuple, edges.collect())) == sorted(_pairs(rows))
        assert "Aggregate" not in edges._jdf.queryExecution().optimizedPlan().toString().split("Join")[0]
    small = _pairs([(k, i) for k, i in rows if sum(x == k and y is not None for x, y in rows) <= 4])
    assert {tuple(r) for r in graphs._sharing_once(frame, 4).collect()} == small


def test_large_keys_settle_their_ids_without_edges(spark, monkeypatch):
    """Levels equal the sequential method's, and no edge between ids of large keys is made."""
    for seed, ks in ((2, (2, 4, 6)), (3, (3, 8, 29)), (4, (1, 40))):
        rows = _keyed(seed)
        frame, want = spark.createDataFrame(rows, "key string, id bigint"), levels(_pairs(rows), ks)
        sure, edges = graphs.settled_by_keys(frame, ks[-1])
        sure = {r["id"] for r in sure.collect()}
        assert all(want[i] == len(ks) for i in sure) and (len(sure) > 60 or ks[-1] == 40)
        assert {tuple(e) for e in edges.collect()} == {(a, b) for a, b in _pairs(rows) if not (a in sure and b in sure)}
        for method in ("nested", "each"):
            assert {r["id"]: r["level"] for r in construct.core_by_keys(frame, ks, method).collect()} == want


def test_each_k_writes_no_edges(spark, monkeypatch):
    """A run for each k keeps degrees; the edges aren't written in its rounds."""
    pairs = random_graph(77, 60, 400)[1]
    edges = mirror(spark.createDataFrame(pairs, "u bigint, v bigint"))
    written, kept = [], construct.kept
    monkeypatch.setattr(construct, "kept", lambda df, name="state", **o: written.append(set(df.columns)) or kept(df, name, **o))
    assert {r["id"]: r["level"] for r in construct.core_each(edges, (2, 3, 5)).collect()} == levels(pairs, (2, 3, 5))
    assert written and not any("src" in columns for columns in written)


def test_each_k_of_keyed_graphs_stores_no_edges(spark, monkeypatch):
    """Ids of keys are kept in groups, and edges are made for those that fall alone, in tails of rounds and in whole ones."""
    for seed, ks, tail in ((2, (2, 4, 6), 0), (3, (3, 8, 29), 5), (4, (1, 40), 10**4)):
        rows, written, kept = _keyed(seed), [], construct.kept
        frame = spark.createDataFrame(rows, "key string, id bigint")
        for module in (construct, graphs):
            monkeypatch.setattr(module, "kept", lambda df, name="state", kept=kept, written=written, **o: written.append(set(df.columns)) or kept(df, name, **o))
        monkeypatch.setattr(construct._peeled, "__defaults__", (tail,))
        assert {r["id"]: r["level"] for r in construct.core_by_keys(frame, ks, "each").collect()} == levels(_pairs(rows), ks)
        assert written and not any({"src", "u"} & columns for columns in written)
        monkeypatch.undo()


def test_keys_are_shuffled_once_and_small(spark, monkeypatch):
    """Lines go as digests; users of a key go as lists; pairs aren't shuffled again to meet the sizes of few keys. Null ids and texts,
    repeated documents and lines, and values that differ in case or blanks alone are told apart."""
    line = "a line of more than twenty characters"
    texts = [(1, f"{line}\n{line}\nshort"), (2, line), (2, line), (3, line + " "), (4, line.upper()), (5, None), (None, line)]
    docs = spark.createDataFrame(texts, "doc_id bigint, text string")
    keys = graphs.shared_line_keys(docs)
    assert keys.schema["key"].dataType.simpleString() == "binary" and keys.count() == 5
    assert [tuple(e) for e in graphs.shared_line_edges(docs).collect()] == [(1, 2)]
    events = spark.createDataFrame([(u, e, t) for u in (1, 2, 2, None) for e in ("x", None) for t in ("2024-01-01 00:01:00", None)], "user_id bigint, event_type string, ts string")
    users = graphs.user_coactivity_keys(events)
    assert sorted(r["id"] for r in users.collect()) == [1, 2]
    assert "collect_set" in users._jdf.queryExecution().optimizedPlan().toString()
    plans, kept = [], graphs.kept
    monkeypatch.setattr(graphs, "kept", lambda df, name="state", **o: plans.append((name, df._jdf.queryExecution().executedPlan().toString())) or kept(df, name, **o))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        graphs.settled_by_keys(spark.createDataFrame(_keyed(1), "key string, id bigint"), 4)
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "BroadcastHashJoin" in dict(plans)["sized"]


def test_nothing_is_peeled_where_keys_settle_all(spark, monkeypatch):
    """No rounds where each id has a large key, or none has another id; the same levels, also of no pairs at all."""
    monkeypatch.setattr(construct, "_peeled", None)
    for rows, want in (([(k, i) for k in "ab" for i in range(6)] + [("c", 7), ("d", 0), ("d", 1), ("e", None)], dict.fromkeys(range(6), 2)), ([("c", 7)], {}), ([], {})):
        for method in ("nested", "each"):
            found = construct.core_by_keys(spark.createDataFrame(rows, "key string, id bigint"), (2, 5), method)
            assert {r["id"]: r["level"] for r in found.collect()} == want and dict(found.dtypes) == {"id": "bigint", "level": "int"}


def test_words_of_documents_are_not_shuffled(spark):
    """Unless an id, or no id, stands on several rows."""
    rows = [(1, "One two one"), (2, None), (3, ""), (4, "two")]
    for more, want in (([], 0), ([(1, "TWO three"), (1, "two"), (None, "one"), (None, "one four")], 1)):
        edges = graphs.document_term_edges(spark.createDataFrame(rows + more, "doc_id bigint, text string"))
        wanted = {(None if i is None else f"d:{i}", f"t:{w.lower()}") for i, t in rows + more for w in (t or "").split()}
        found = [tuple(e) for e in edges.collect()]
        assert len(found) == len(wanted) and set(found) == wanted
        assert ("Aggregate" in edges._jdf.queryExecution().optimizedPlan().toString()) == bool(want)


def test_streams_of_many_pairs_keep_keys(spark, monkeypatch, tmp_path):
    """Beyond the bound no edge is written and none is updated; the levels are those of the streams of edges."""
    from kshell import queries

    r, day = np.random.default_rng(6), "timestamp '2024-01-01' + make_interval(0, 0, 0, d, 0, m, 0) as ts"
    rows = [(i, int(r.integers(0, 40)), f"e{r.integers(0, 2)}", int(r.integers(0, 29)), int(r.integers(0, 30)) * 10) for i in range(6000)]
    spark.createDataFrame(rows, "event_id bigint, user_id bigint, event_type string, d int, m int").selectExpr("event_id", "user_id", "event_type", day).where("user_id < 30 or d < 9").write.parquet(f"{tmp_path}/events.parquet")
    names, calls = ("stream_replay_user_coact", "stream_moving_user_coact"), []
    monkeypatch.setattr(queries, "STREAMED_PAIRS", 10**9)
    want = {n: {x["id"]: x["level"] for x in queries.QUERIES[n](spark, str(tmp_path)).collect()} for n in names}
    monkeypatch.setattr(queries, "STREAMED_PAIRS", 0)
    for f in ("user_coactivity_edges", "_sharing"):
        monkeypatch.setattr(graphs, f, lambda *a, **o: calls.append(1))
    for n in names:
        found = queries.QUERIES[n](spark, str(tmp_path)).collect()
        assert len(found) == len(want[n]) and {x["id"]: x["level"] for x in found} == want[n] and want[n]
    assert not calls and len(want[names[1]]) < len(want[names[0]])


def test_statistics_make_edges_once(spark):
    """Of canonical edges, without a union of both directions."""
    edges = spark.createDataFrame([(1, 2), (1, 3), (2, 3), (3, 4)], "u bigint, v bigint")
    found = kselect.graph_stats(edges, "g")
    assert [tuple(r) for r in found.collect()] == [("g", 4, 4, 8, 3)] == [tuple(r) for r in kselect.graph_stats(mirror(edges), "g").collect()]
    assert "Union" not in found._jdf.queryExecution().optimizedPlan().toString()
    assert [tuple(r) for r in kselect.graph_stats(edges.limit(0), "g").collect()] == [("g", 0, 0, 0, 0)]


def test_large_topics_do_not_go_to_one_task(spark, monkeypatch):
    """Graphs beyond the bound go through rounds; no task takes one of them, and the levels are the same."""
    graphs_ = {name: random_graph(seed, 30, most)[1] for name, seed, most in (("a", 1, 20), ("b", 2, 300), ("c", 3, 300))}
    rows = [(name, *e) for name, pairs in graphs_.items() for u, v in pairs for e in ((u, v), (v, u))]
    edges = spark.createDataFrame(rows, "view_key string, src bigint, dst bigint")
    want = {(name, i, level) for name, pairs in graphs_.items() for i, level in levels(pairs, (2, 4)).items()}
    calls, fixpoint = [], construct.core_fixpoint
    monkeypatch.setattr(construct, "core_fixpoint", lambda *a, **o: calls.append(1) or fixpoint(*a, **o))
    for most, rounds in ((0, 1), (60, 1), (10**6, 0)):
        calls.clear()
        found = construct.core_local(edges, (2, 4), "view_key", most).collect()
        assert len(found) == len(want) and {tuple(r) for r in found} == want and len(calls) == rounds


def test_large_keys_are_found_without_their_pairs(spark, monkeypatch):
    """Levels of repeated rows equal the sequential method's, with ids that both kinds of keys have; no pair of a large key is stored."""
    for seed, ks in ((2, (2, 4, 6)), (4, (1, 40))):
        rows, stored, kept = _keyed(seed), {}, graphs.kept
        monkeypatch.setattr(graphs, "kept", lambda df, name="state", kept=kept, stored=stored, **o: stored.setdefault(name, kept(df, name, **o)))
        found = construct.core_by_keys(spark.createDataFrame(rows + rows[::2], "key string, id bigint"), ks, "each", repeated=True).collect()
        assert len(found) == len({r["id"] for r in found}) and {r["id"]: r["level"] for r in found} == levels(_pairs(rows), ks)
        assert "pairs" not in stored and (ks[-1] == 40 or (stored["large"].count() >= 10 and stored["sized"].where("c > 6").isEmpty()))
        monkeypatch.undo()


def test_batches_of_keyed_graphs_store_few_edges(spark, monkeypatch):
    """Levels and work of a batch on a graph of keys are those on its edges, which aren't stored; edges come and go over the keys."""
    rows, ks = [r for r in _keyed(7, 50, 40) if r[1] is not None], (4, 8, 30)
    frame, pairs = spark.createDataFrame(rows + rows[:9], "key string, id bigint"), _pairs(rows)
    assert graphs.KeyedGraph.of(frame, 10**6) is None
    graph, some = graphs.KeyedGraph.of(frame, 0), sorted(pairs)[::5]
    net = lambda op, x: spark.createDataFrame([(op, *e) for e in x], "op string, u bigint, v bigint")
    for op, x, slack in (("D", some, 0.6), ("I", [*some[:20], (1, 900), (900, 901)], None), ("D", [(1, 900), *some[:5]], 2)):
        graph, pairs = graph.changed(net(op, x)), pairs - set(x) if op == "D" else pairs | set(x)
        if slack:
            view = construct.core_keyed(graph, ks, slack=slack)
            assert {r["id"]: r["level"] for r in view.vertices.collect()} == levels(pairs, ks)
            ids = spark.createDataFrame([(i,) for i in (1, 7, 900, 999)], "src bigint")
            found = [tuple(e) for e in view.edges.edges_of(ids).collect()]
            assert sorted(found) == sorted(e for a, b in pairs for e in ((a, b), (b, a)) if e[0] in (1, 7, 900, 999))
    for mode in ("exact",):
        log = [(i, *x) for i, x in enumerate([*(("I", *e) for e in some), *(("D", *e) for e in sorted(pairs)[::3]), ("I", 1, 950), ("D", 2, 999)])]
        updates = spark.createDataFrame(log, "seq bigint, op string, u bigint, v bigint")
        edges = mirror(spark.createDataFrame(sorted(pairs), "u bigint, v bigint"))
        works = []
        for view in (construct.core_fixpoint(edges, ks), construct.core_keyed(graph, ks)):
            metrics = Metrics()
            out = batch.apply_batch(view, updates, mode=mode, metrics=metrics, region_edges=0)
            works.append(({r["id"]: r["level"] for r in out.vertices.collect()}, [r[:7] for r in metrics.rows]))
        assert works[0] == works[1] and len(works[0][0]) > 30 and works[0][1]


def test_dense_queries_go_by_keys(spark, monkeypatch):
    """Beyond the bound, neither query on copurchase makes its edges."""
    from kshell import queries

    seen = []
    monkeypatch.setattr(queries, "STREAMED_PAIRS", 0)
    monkeypatch.setitem(queries.GRAPHS, "copurchase", None)
    monkeypatch.setattr(construct, "core_fixpoint", lambda *a, **o: None)
    monkeypatch.setattr(construct, "core_keyed", lambda graph, ks: spark.createDataFrame([], "id bigint, level int"))
    monkeypatch.setattr(batch, "apply_batch", lambda view, updates, **o: seen.append(view is not None) or queries.CoreView(None, view, None))
    queries.QUERIES["topology_work"](spark, "/root/testdata/sf0.001")
    queries.QUERIES["batch_copurchase"](spark, "/root/testdata/sf0.001")
    assert seen == [True, False, True]
