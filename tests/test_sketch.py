"""The sketch algebra and the decoders, against brute force on small hypergraphs."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from hgsketch import model, queries
from hgsketch.functions import hashing
from hgsketch.operators import baselines, cells, cuts, gadgets, light, local, metrics, protocol, sampler, skeleton, sparsify, spanning, vertexconn
from hgsketch.plans.spec import Spec, dimension, explain_cost, sparsifier_parameters, vertex_sample_count
from hgsketch.sources import io
from hgsketch.sources import workloads as W
from hgsketch.streaming import updates as streaming
from hgsketch.streaming import windows


def random_edges(seed, n=8, m=14, rank=3):
    r = random.Random(seed)
    return sorted({tuple(sorted(r.sample(range(1, n + 1), r.randint(2, rank)))) for _ in range(m)})


def of(edges, rank=2, copies=1, n=None, **more):
    vids = np.array(sorted({v for e in edges for v in e}))
    return local.LocalSketch.of_edges(edges, vids, Spec(n or len(vids), rank, copies, **more))


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_hashes_agree(spark):
    edges = random_edges(1, 40, 60, 4)
    df = W.fixture(spark, edges)
    base = hashing.member_hash(F.col("members"))
    got = df.select(base, hashing.level(base, 9, F.lit(3), F.lit(2), F.lit(1)), hashing.fingerprint(base, 9, 1), hashing.edge_level(F.col("members"), 9), hashing.kept_vertex(F.get("members", F.lit(0)), F.lit(5), 9, 3)).collect()
    m = local.as_rows(edges, 4)
    b = hashing.member_hash_np(m)
    assert [g[0] for g in got] == b.view(np.int64).tolist()
    assert [g[1] for g in got] == hashing.level_np(b, 9, np.full(len(m), 3), np.full(len(m), 2), np.full(len(m), 1)).tolist()
    assert [g[2] for g in got] == hashing.fingerprint_np(b, 9, 1).tolist()
    assert [g[3] for g in got] == hashing.edge_level_np(m, 9).tolist()
    assert [g[4] for g in got] == hashing.kept_vertex_np(m[:, 0], 5, 9, 3).tolist()


@pytest.mark.parametrize("rank", [2, 3, 4])
def test_cells_agree_with_numpy(spark, rank):
    edges = random_edges(rank, 9, 12, rank)
    df, spec = W.fixture(spark, edges), Spec(9, rank, 2, seed=4, limbs=2)
    spark_rows = rows(cells.sketch(df, spec))
    own = of(edges, rank, 2, 9, seed=4, limbs=2)
    mine = sorted((int(c), int(t), int(p), int(own.vids[v]), int(lv), *map(int, x)) for c, t, p, v, lv, x in zip(*own.keys, own.values, strict=True))
    assert spark_rows == mine
    assert rows(cells.sketch(df.repartition(7), spec)) == spark_rows


def test_linearity(spark):
    a, b = random_edges(5), [e for e in random_edges(6) if e not in random_edges(5)]
    spec = Spec(8, 3, 1)
    x, y = cells.sketch(W.fixture(spark, a), spec), cells.sketch(W.fixture(spark, b), spec)
    assert rows(cells.merge(spec, x, y)) == rows(cells.sketch(W.fixture(spark, a + b), spec))
    assert rows(cells.subtract(cells.merge(spec, x, y), W.fixture(spark, b), spec)) == rows(x)
    assert cells.is_zero(cells.subtract(x, W.fixture(spark, a), spec), spec)
    more = cells.apply_updates(x, spark.createDataFrame([(list(e), 1) for e in b] + [(list(a[0]), -1), (list(a[0]), 1)], "members array<long>, sign int"), spec)
    assert rows(more) == rows(cells.merge(spec, x, y))
    changed = cells.changed_vertices(x, cells.subtract(x, W.fixture(spark, a[:1]), spec))
    assert {r[0] for r in changed.collect()} == set(a[0])


def test_cancellation(spark):
    for seed in range(4):
        edges = random_edges(seed, 8, 14, 4)
        df = W.fixture(spark, edges)
        side = random.Random(seed).sample(range(1, 9), 3)
        s = spark.createDataFrame([(v,) for v in side], "vid long")
        want = sorted(e for e in edges if 0 < len(set(e) & set(side)) < len(e))
        assert sorted(tuple(r["members"]) for r in model.cut(df, s).collect()) == want
        assert sorted(tuple(r["members"]) for r in model.cut_by_incidence(df, s).collect()) == want
        assert model.cut_weight(df, F.array(*[F.lit(v).cast("long") for v in side]), F.lit(1.0)).first()[0] == len(want)


def test_model(spark):
    raw = spark.createDataFrame([([3, 1, 3],), ([2],), ([None, 5, 4],), ([1, 2, 3, 4, 5],), ([1, 3],)], "members array<long>")
    assert rows(model.as_set(raw, 4)) == [([1, 3], 1), ([4, 5], 1)]
    assert model.size_guard(raw.select(model.canonical(F.col("members")).alias("members")), 4).first().asDict() == {"too_small": 1, "within": 3, "too_large": 1}
    stream = spark.createDataFrame([(1, [1, 2], 1), (2, [1, 2], -1), (3, [1, 2], -1), (4, [2, 3], 1)], "seq long, members array<long>, sign int")
    assert rows(model.net(stream)) == [([1, 2], -1), ([2, 3], 1)]
    assert [r["seq"] for r in model.validate_stream(stream).collect()] == [3]
    assert dimension(5, 3) == 20
    with pytest.raises(ValueError):
        Spec(3, 1)
    assert Spec.from_json(Spec(9, 3, 2).to_json()) == Spec(9, 3, 2)


@pytest.mark.parametrize("rank", [2, 3, 4])
def test_spanning(rank):
    for seed in range(12):
        edges = random_edges(seed, 14, 9 + seed, rank)
        own = of(edges, rank, 2, seed=seed)
        forest, comp, _ = own.spanning()
        vids = own.vids.tolist()
        for c in (0, 1):
            assert metrics.spanning_ok(forest[c], edges, vids)
            label = cuts.components(edges, vids)
            assert len(set(comp[c])) == len(set(label.values()))
            if rank == 2:
                assert len(forest[c]) == len(vids) - len(set(label.values()))


def test_spanning_distributed(spark):
    edges = random_edges(3, 20, 22, 3)
    df = W.fixture(spark, edges).cache()
    vertices = model.vertices_of(df)
    spec = Spec(vertices.count(), 3, 2, seed=2)
    forest, labels = spanning.spanning_forest(cells.sketch(df, spec), vertices, spec)
    want = cuts.components(edges)
    for c in (0, 1):
        assert {r["vid"]: r["comp"] for r in labels.filter(F.col("copy") == c).collect()} == want
    assert {tuple(r["members"]) for r in forest.collect()} <= set(edges)
    assert {r["vid"]: r["comp"] for r in spanning.exact_components(df, vertices).collect()} == want
    _, again = spanning.spanning_forest_rescan(df, vertices)
    assert {r["vid"]: r["comp"] for r in again.collect()} == want


def test_contract_without_driver(spark, monkeypatch):
    monkeypatch.setattr(spanning, "DRIVER_PICKS", 0)
    edges = random_edges(4, 12, 8, 3)
    df = W.fixture(spark, edges).cache()
    _, labels = spanning.spanning_forest_rescan(df, model.vertices_of(df))
    assert {r["vid"]: r["comp"] for r in labels.collect()} == cuts.components(edges)


def test_sampler_failure_and_sparse(spark):
    edges = random_edges(7, 10, 20, 2)
    df = W.fixture(spark, edges)
    spec = Spec(10, 2, 1, reps=2)
    labels = model.vertices_of(df).select(F.lit(0).alias("copy"), "vid", F.col("vid").alias("comp"))
    summed = cells.aggregate_by_label(cells.sketch(df, spec), labels, spec)
    picks = sampler.sample_nonzero(summed, spec).collect()
    assert all(tuple(p["members"]) in edges and p["comp"] in p["members"] for p in picks)
    r = sampler.sampler_failure_rate(summed, spec).first()
    assert r["groups"] > 0 and r["failed"] <= 0.2 * r["groups"]
    assert {tuple(x["members"]) for x in sampler.recover_sparse(summed, spec).collect()} == set(edges)
    side = spark.createDataFrame([(e,) for e in (1, 2, 3)], "vid long")
    across = [tuple(x[0]) for x in spanning.edge_across(cells.sketch(df, Spec(10, 2, 1, reps=4)), side, Spec(10, 2, 1, reps=4)).collect()]
    assert all(0 < len(set(e) & {1, 2, 3}) < 2 for e in across)


def test_multiplicities():
    edges = [(1, 2, 3), (2, 4), (3, 4, 5), (5, 6)]
    vids = np.arange(1, 7)
    spec = Spec(6, 3, 2, semantics="multi", seed=3)
    own = local.LocalSketch.of_edges(edges, vids, spec, np.array([3, 1, 5, 2]))
    _, _, stats = own.spanning(np.array([0]))
    assert stats["mult"] == {(1, 2, 3): 3, (2, 4): 1, (3, 4, 5): 5, (5, 6): 2}
    layers = skeleton.k_skeleton_local(own, [0, 1])
    assert sorted(layers[0]) == edges and layers[1] == []


@pytest.mark.parametrize("rank", [2, 3])
def test_skeletons(rank):
    for seed in range(6):
        edges = random_edges(seed, 8, 20, rank)
        for k in (1, 2, 3):
            layers = skeleton.k_skeleton_local(of(edges, rank, k, seed=seed), list(range(k)))
            kept = [e for layer in layers for e in layer]
            assert len(set(kept)) == len(kept) and set(kept) <= set(edges)
            assert cuts.audit_skeleton(edges, kept, k) == 0
            assert cuts.audit_skeleton(edges, [e for x in skeleton.k_skeleton_exact(edges, k) for e in x], k) == 0
            small = skeleton.lambda_threshold(skeleton.k_skeleton_local(of(edges, rank, k + 1, seed=seed), list(range(k + 1))), k)
            truth = dict(zip(edges, cuts.edge_lambda_bruteforce(edges), strict=True))
            assert {e for e in edges if truth[e] <= k} == {e for e, s in small.items() if s}


def test_skeleton_and_light_distributed(spark):
    df = W.fixture(spark, [(1, 2), (2, 3), (1, 3), (3, 4), (4, 5), (5, 6), (4, 6)]).cache()
    vertices, spec = model.vertices_of(df), Spec(6, 2, 2)
    kept = [tuple(r["members"]) for r in skeleton.k_skeleton(cells.sketch(df, spec), vertices, spec, 2).collect()]
    assert cuts.audit_skeleton([(1, 2), (2, 3), (1, 3), (3, 4), (4, 5), (5, 6), (4, 6)], kept, 2) == 0
    found, rest = light.light_edges(cells.sketch(df, spec), vertices, spec, 1)
    assert [tuple(r["members"]) for r in found.collect()] == [(3, 4)] and not cells.is_zero(rest, spec)


def test_cut_kernels():
    for seed in range(8):
        edges = random_edges(seed, 8, 13, 3)
        assert cuts.edge_lambda(edges) == cuts.edge_lambda_bruteforce(edges)
        assert cuts.edge_lambda(edges, 2) == [min(2, x) for x in cuts.edge_lambda_bruteforce(edges)]
        vertices = sorted({v for e in edges for v in e})
        tree = {v: (p, x) for v, p, x in cuts.cut_tree(edges, vertices)}

        def path_min(a, b):
            up = {}
            value, v = 10**9, a
            while True:
                up[v] = value
                if v not in tree:
                    break
                value, v = min(value, tree[v][1]), tree[v][0]
            value, v = 10**9, b
            while v not in up:
                value, v = min(value, tree[v][1]), tree[v][0]
            return min(value, up[v])

        flow = cuts.Flow(edges)
        for a, b in [(vertices[0], vertices[-1]), (vertices[1], vertices[3])]:
            assert path_min(a, b) == flow.value(a, b)
    for seed in range(6):
        edges = random_edges(seed, 7, 12, 2)
        vertices = range(1, 8)
        assert cuts.vertex_connectivity(edges, vertices) == cuts.vertex_connectivity_bruteforce(edges, vertices)
        for k in (1, 2, 3):
            assert set(light.light_by_strength(edges, k)) == {e for e, _ in cuts.light_edges_exact(edges, k)} == {e for e, _ in cuts.light_edges_exact(edges, k, True)}


def test_eight_vertex_graph():
    for k, peeled in ((1, {}), (2, {1: 2, 2: 8, 3: 2}), (3, {1: 12})):
        assert metrics.peel_rounds(cuts.light_edges_exact(W.EIGHT, k)) == peeled
        found, rest = light.light_edges_local(of(W.EIGHT, 2, k + 1), k, pre_peel=False)
        assert metrics.peel_rounds(found) == peeled and rest.is_zero() == (k > 1)
    assert cuts.degeneracy(W.EIGHT) == 3 and cuts.cut_degeneracy(W.EIGHT) == 2
    assert not baselines.reconstruct_degenerate(of(W.EIGHT), 2)[1] and baselines.reconstruct_degenerate(of(W.EIGHT), 3)[1]


def test_triples():
    values = dict(zip(W.TRIPLES, cuts.edge_lambda(W.TRIPLES), strict=True))
    assert values[4, 5, 6] == 1 and values[5, 6] == 5 and sorted(values.values()) == [1] + [3] * 8 + [5]
    for k, peeled in ((1, {1: 1}), (2, {1: 1}), (3, {1: 9, 2: 1})):
        assert metrics.peel_rounds(light.light_edges_local(of(W.TRIPLES, 3, k + 1), k, pre_peel=False)[0]) == peeled


def test_reconstruct_and_too_small_d():
    for seed in range(6):
        edges = random_edges(seed, 12, 16, 3)
        d = cuts.cut_degeneracy(edges)
        found, whole = light.reconstruct_local(of(edges, 3, d + 1, seed=seed), d)
        assert whole and sorted(found) == edges
        if d > 1:
            found, whole = light.reconstruct_local(of(edges, 3, d, seed=seed), d - 1)
            assert not whole and set(found) == {e for e, _ in cuts.light_edges_exact(edges, d - 1)} < set(edges)


def test_protocol(spark):
    df = W.fixture_triples(spark)
    spec = Spec(8, 3, 4)
    got = protocol.simulate_protocol(df, model.vertices_of(df), spec, lambda own: light.reconstruct_local(own, 3))
    assert sorted(got[0]) == sorted(W.TRIPLES) and got[1]
    assert cells.player_messages(cells.sketch(df, spec), spec).count() == 8
    assert cells.max_message_bits(cells.sketch(df, spec), spec) > 0 and explain_cost(spec, 10)["rows"] > 0


def test_removal(spark):
    edges = [(1, 2), (2, 3), (1, 3), (3, 4), (4, 5), (5, 6), (4, 6), (2, 4)]
    df = W.fixture(spark, edges)
    vertices = model.vertices_of(df)
    spec = vertexconn.removal_spec(6, 2)
    found = vertexconn.removal_certificate(vertexconn.removal_sketch(df, spec, 2), vertices, spec)
    sets = [[a] for a in range(1, 7)] + [[a, b] for a in range(1, 7) for b in range(a + 1, 7)]
    assert metrics.removal_accuracy(found, edges, range(1, 7), sets) == {"right": 21, "false_alarm": 0, "missed": 0}
    with pytest.raises(ValueError):
        vertexconn.disconnects(found, range(1, 7), [1, 2, 3], 2)
    gone = spark.createDataFrame([(4,)], "vid long")
    assert vertexconn.disconnects_exact(df, vertices, gone)
    assert vertexconn.vertex_samples(vertices, 40, 1, 2).count() == vertexconn.sample_stats(np.arange(1, 7), Spec(6, 2, 40), 2)["mean_vertices"] * 40
    assert vertex_sample_count(25, 1) == vertex_sample_count(25, 2) == 207
    assert cuts.disjoint_paths(edges, 1, 6) == 1 and vertexconn.sampled_connectivity(edges, range(1, 7), 1.0) == 1
    complete = [(a, b) for a in range(1, 9) for b in range(a + 1, 9)]
    cdf = W.fixture(spark, complete)
    spec = vertexconn.removal_spec(8, 2, epsilon=1.0, factor=0.2)
    assert vertexconn.is_k_vertex_connected(vertexconn.removal_sketch(cdf, spec, 2), model.vertices_of(cdf), spec, 2, 1.0).accepted
    assert metrics.tester_accuracy(True, 7, 2, 1.0) == "right" and metrics.tester_accuracy(True, 3, 2, 1.0) == "gap" and metrics.tester_accuracy(True, 1, 2, 1.0) == "wrong"
    certificate = baselines.scan_first_certificate(complete, 3)
    assert cuts.vertex_connectivity(certificate, range(1, 9), 3) == 3 and len(certificate) <= 3 * 7


def test_sparsifiers(spark):
    complete = [(a, b) for a in range(1, 17) for b in range(a + 1, 17)]
    df = W.fixture(spark, complete)
    got = sparsify.sparsify(df, model.vertices_of(df), 6, 8, seed=3)
    assert sorted((e, w) for e, _, w in got) == sorted((e, w) for e, _, w in sparsify.sparsify_exact(complete, 6, 8, seed=3))
    assert len({e for e, _, _ in got}) == len(got) < len(complete) and {w for _, _, w in got} <= {2.0**i for i in range(9)}
    assert metrics.cut_error(complete, [(e, w) for e, _, w in got], sparsify.standard_sides(range(1, 17)))["mean"] < 0.35
    whole = sparsify.sparsify_exact(complete, 15, 8)
    assert {w for _, _, w in whole} == {1.0} and len(whole) == len(complete)
    with pytest.raises(sparsify.IncompleteError):
        sparsify.sparsify_exact(complete, 2, 0)
    assert sparsify.audit_step(complete, 20, [{1}, {2, 3}]) == 0.0
    for own in (sparsify.connectivity_sparsifier(complete, 1.0, 16), sparsify.strength_sparsifier(complete, 1.0, 16)):
        assert {e for e, _ in own} <= set(complete) and metrics.compression(complete, own)["ratio"] < 1
    p = sparsifier_parameters(1000, 2, 0.5)
    assert p["k"] > 10_000


def test_gadgets(spark):
    bits = {(r["i"], r["j"]): r["x"] for r in gadgets.bit_matrix(spark, 3, 5).collect()}
    for (i, j), x in bits.items():
        edges, vertices, gone = gadgets.removal_instance(bits, i, j, 2, 5)
        assert vertexconn.disconnects(edges, vertices, gone) == (x == 0)
    square = {(i, j): (i + 2 * j) % 2 for i in range(4) for j in range(4)}
    for i in range(4):
        edges, name = gadgets.scan_first_instance(square, 4, i)
        for root in sorted({v for e in edges for v in e}):
            tree = baselines.scan_first_tree_local(edges, root)
            assert all(gadgets.read_bit(tree, name, i, j) == bool(square[i, j]) for j in range(4))


def test_trees(spark):
    edges = [(1, 2), (1, 3), (2, 4), (3, 4), (4, 5)]
    df = W.fixture(spark, edges)
    assert rows(baselines.bfs_tree(df, 1).select("vid", "depth")) == [(1, 0), (2, 1), (3, 1), (4, 2), (5, 3)]
    assert rows(baselines.scan_first_tree(df, 1)) == sorted(baselines.scan_first_tree_local(edges, 1))


def test_streaming(spark, tmp_path):
    r = random.Random(3)
    ups = [(i, i * 3600, sorted(r.sample(range(1, 9), 2)), 1 if r.random() < 0.7 else -1) for i in range(120)]
    df = spark.createDataFrame(ups, "seq long, at long, members array<long>, sign int").select("seq", F.timestamp_seconds("at").cast("timestamp_ntz").alias("ts"), "members", "sign")
    df.repartition(4).write.parquet(str(tmp_path / "in"))
    spec = Spec(8, 2, 1, rounds=2, reps=1)
    stream = streaming.read_updates(spark, str(tmp_path / "in"))
    streaming.stream_sketch(stream, spec, str(tmp_path / "out"), str(tmp_path / "check")).awaitTermination()
    whole = cells.sketch(model.net(df), spec)
    assert rows(streaming.snapshot(spark, str(tmp_path / "out"), spec)) == rows(whole)
    assert rows(streaming.compact(spark, str(tmp_path / "out"), spec, str(tmp_path / "small"))) == rows(whole)
    panes = streaming.windowed_sketch(df, spec, "1 day").cache()
    days = sorted({x[0] for x in panes.select("pane").distinct().collect()})
    assert rows(streaming.sliding_sketch(panes, spec, days[0], days[-1])) == rows(whole)
    two = streaming.sliding_sketch(panes, spec, days[0], days[1])
    moved = streaming.slide(two, panes.filter(F.col("pane") == days[2]), panes.filter(F.col("pane") == days[0]), spec)
    assert rows(moved) == rows(streaming.sliding_sketch(panes, spec, days[1], days[2]))
    state = streaming.stream_state_sketch(streaming.read_updates(spark, str(tmp_path / "in")), spec)
    q = state.writeStream.format("memory").queryName("state_sketch").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    held = spark.table("state_sketch").filter(" or ".join(f"{v} <> 0" for v in spec.values))
    assert rows(held.select(whole.columns)) == rows(whole)
    users = df.select((F.col("seq") % 3).alias("user_id"), "ts", F.get("members", F.lit(0)).alias("vid"))
    assert streaming.session_edges(users, "2 hours").count() >= 3


def test_sketch_store(spark, tmp_path):
    df = W.fixture_eight(spark)
    spec = Spec(8, 2, 2)
    own = cells.sketch(df, spec)
    io.write_sketch(own, spec, str(tmp_path / "s"))
    back, again = io.read_sketch(spark, str(tmp_path / "s"))
    assert again == spec and rows(back.select(own.columns)) == rows(own)


def test_empty_and_single():
    spec = Spec(3, 2, 2)
    own = local.LocalSketch(spec, np.array([1, 2, 3]), [np.zeros(0, np.int64)] * 5, np.zeros((0, len(spec.values)), np.int64))
    assert own.is_zero() and light.reconstruct_local(own, 1) == ([], True)
    forest, comp, _ = own.spanning()
    assert forest == {0: [], 1: []} and len(set(comp[0])) == 3
    path = [(i, i + 1) for i in range(1, 40)]
    with pytest.raises(local.DecodeError):
        of(path, rounds=1, reps=1).spanning()
    with pytest.raises(ValueError):
        cells.parity_sketch(None, Spec(4, 3))


def test_sparsifier_of_dense_graph(spark):
    """A complete graph has larger cuts than the first k."""
    edges = [(a, b) for a in range(1, 13) for b in range(a + 1, 13)]
    df = W.fixture(spark, edges)
    found = sparsify.sparsify_whole(df, model.vertices_of(df), 2)
    assert sorted(e for e, _, _ in found) == edges and {w for _, _, w in found} == {1.0}


def test_dense_trade_graph(spark, monkeypatch):
    """The protocol and the exact sparsifiers give every edge also where the thin graph is dense."""
    edges = [(8 * a + 2, 8 * b + 2) for a in range(1, 13) for b in range(a + 1, 13)]
    monkeypatch.setattr(W, "w07", lambda spark, sf: W.fixture(spark, edges))
    want = [(a // 8 - 1, b // 8 - 1) for a, b in edges]
    assert rows(queries.QUERIES["protocol_reconstruct_w07"](spark, "")) == want
    assert rows(queries.QUERIES["sparsifier_small_exact"](spark, "")) == [(a, b, 1.0) for a, b in want]
    assert rows(queries.QUERIES["approx_cut_w07"](spark, "")) == [(v, 11.0) for v in range(12)]


def test_expected_cells(spark):
    """A sketch's size is known from the degrees before it is built."""
    edges = W.fixture(spark, random_edges(4, 30, 120, 3))
    spec = Spec(30, 3, 2)
    n = cells.sketch(edges, spec).count()
    assert abs(cells.expected_cells(edges, spec) / n - 1) < 0.05


def test_too_large_sketch_is_not_built(spark, monkeypatch):
    """Beyond the driver's bound components come from scans, and no sketch is made to find that out."""
    paths = [(8 * i + 1, 8 * i + 9) for i in range(1, 40) if i % 10]
    monkeypatch.setattr(W, "w01", lambda spark, sf: W.fixture(spark, paths))
    monkeypatch.setattr(local, "DRIVER_CELLS", 100)
    monkeypatch.setattr(cells, "sketch", lambda *a: pytest.fail("a sketch was built"))
    assert rows(queries.QUERIES["forest_components_w01"](spark, "")) == [(10, 4)]


def test_skeleton_by_scans(spark, monkeypatch):
    """Two layers by scans keep what cuts of two need; the query takes them where the sketch would not fit."""
    edges = random_edges(3, 9, 20, 2)
    df = W.fixture(spark, edges)
    kept = [tuple(r["members"]) for r in skeleton.k_skeleton_rescan(df, model.vertices_of(df), 2).collect()]
    assert set(kept) <= set(edges) and len(kept) == len(set(kept)) and cuts.audit_skeleton(edges, kept, 2) == 0
    monkeypatch.setattr(W, "w03", lambda spark, sf: df)
    monkeypatch.setattr(local, "DRIVER_CELLS", 10)
    monkeypatch.setattr(cells, "sketch", lambda *a: pytest.fail("a sketch was built"))
    assert rows(queries.QUERIES["skeleton_degree_floor_w03"](spark, "")) == [(2, len({v for e in edges for v in e}), 0)]


def test_large_stream(spark, sf, monkeypatch):
    """What is left of a stream beyond the driver's bound."""
    small = rows(queries.QUERIES["stream_components_w21"](spark, sf))
    monkeypatch.setattr(local, "DRIVER_CELLS", 100)
    assert rows(queries.QUERIES["stream_components_w21"](spark, sf)) == small


@pytest.mark.parametrize("name", ["reconstruct_w01", "reconstruct_w02", "reconstruct_w04", "reconstruct_w05", "reconstruct_w15", "reconstruct_w16", "reconstruct_w18", "degenerate_baseline_w04"])
def test_reconstruction_by_parts(spark, sf, monkeypatch, name):
    """Graphs beyond the driver's bound are whole too."""
    small = rows(queries.QUERIES[name](spark, sf))
    monkeypatch.setattr(local, "DRIVER_CELLS", 100)
    monkeypatch.setattr(light, "PART_EDGES", 50)
    assert rows(queries.QUERIES[name](spark, sf)) == small and len(small) > 50


def test_light_edges_of_large_graph(spark, monkeypatch):
    """Stars are peeled from the stored edges; no sketch of the whole is needed."""
    stars = [(8 * c + 3, 8 * (100 + 10 * c + o) + 6) for c in range(1, 9) for o in range(9)]
    monkeypatch.setattr(W, "w01", lambda spark, sf: W.fixture(spark, stars))
    monkeypatch.setattr(local, "DRIVER_CELLS", 100)
    assert rows(queries.QUERIES["light_edges_w01"](spark, "")) == [(a // 8 - 1, b // 8 - 1) for a, b in stars]


def test_light_edges_of_core_beyond_the_bound(spark, monkeypatch):
    """What peeling leaves (rings, joined by edges that alone are a cut) is decoded round by round."""
    part, supplier = (lambda i: 8 * i + 5), (lambda i: 8 * i + 4)
    rings = [e for c in range(6) for i in range(4) for e in ((part(9 * c + i + 1), supplier(9 * c + i + 1)), (part(9 * c + i + 1), supplier(9 * c + (i + 1) % 4 + 1)))]
    bridges = [(part(9 * c + 1), supplier(9 * c + 10)) for c in range(3)] + [(part(37), supplier(60)), (part(60), supplier(60)), (part(60), supplier(46))]
    tails = [(part(70 + i), supplier(70 + i)) for i in range(9)] + [(part(71 + i), supplier(70 + i)) for i in range(8)]
    edges = sorted(tuple(sorted(e)) for e in rings + bridges + tails)
    monkeypatch.setattr(W, "w05", lambda spark, sf: W.fixture(spark, edges))
    want = sorted((max(e, key=lambda v: v % 8) // 8 - 1, min(e, key=lambda v: v % 8) // 8 - 1) for e, x in zip(edges, cuts.edge_lambda(edges), strict=True) if x == 1)
    assert len(want) == len(bridges) + len(tails)
    monkeypatch.setattr(local, "DRIVER_CELLS", 100)
    monkeypatch.setattr(cells, "sketch", lambda *a: pytest.fail("a sketch was built"))
    for share in (0.0, 1.0):
        monkeypatch.setattr(queries, "PEEL_SHARE", share)
        assert rows(queries.QUERIES["light_edges_w05"](spark, "")) == want


def test_light_edges_beyond_what_the_driver_peels(spark, monkeypatch):
    """Light edges of a sketch beyond WHOLE_CELLS are not decoded on the driver, though it could hold it."""
    ring = [(8 * i + 5, 8 * j + 4) for i in range(1, 9) for j in (i, i % 8 + 1)] + [(8 * 20 + 5, 8 * 1 + 4)]
    monkeypatch.setattr(W, "w05", lambda spark, sf: W.fixture(spark, sorted(tuple(sorted(e)) for e in ring)))
    monkeypatch.setattr(queries, "WHOLE_CELLS", 100)
    monkeypatch.setattr(light, "light_edges_local", lambda *a: pytest.fail("decoded on the driver"))
    assert rows(queries.QUERIES["light_edges_w05"](spark, "")) == [(19, 0)]


def test_sketch_by_rounds(spark, monkeypatch):
    """A round of components has the cells of the whole sketch; both decoders find something in the same of them."""
    edges = random_edges(5, 14, 30, 2)
    df, spec = W.fixture(spark, edges), Spec(14, 2, 3)
    vertices = model.vertices_of(df)
    labels = vertices.select(F.lit(0).alias("copy"), "vid", (F.col("vid") % 5).alias("comp"))
    whole = cells.aggregate_by_label(cells.sketch(df, spec).filter("round = 1 and copy = 0"), labels, spec)
    one = cells.sketch_of_components(spanning.across(df.select(F.lit(0).alias("copy"), "members"), labels, 2), spec, 1)
    assert rows(one) == rows(whole) != []
    found = {r["comp"]: tuple(r["members"]) for r in sampler.sample_by_workers(one, spec, 4).collect()}
    assert set(found) == {r["comp"] for r in sampler.sample_nonzero(one, spec).collect()} and set(found.values()) <= set(edges)
    for k in (1, 2):
        got = [tuple(r["members"]) for r in light.light_edges_by_rounds(df, vertices, spec, k).collect()]
        assert sorted(got) == sorted(e for e, _ in cuts.light_edges_exact(edges, k))
    few = df.filter("false")
    assert light.light_edges_by_rounds(few, vertices, spec, 1).isEmpty()


def pair_graphs():
    for seed in range(60):
        r = random.Random(seed)
        pairs = [(3 * a + 1, 3 * b + 1) for a in range(11) for b in range(a + 1, 11)]
        yield sorted(r.sample(pairs, r.randint(1, 40)))


def test_bridges_and_components_of_pairs():
    for edges in pair_graphs():
        a, b = np.array(edges).T
        assert cuts.bridge_pairs(a, b, 34).tolist() == [x == 1 for x in cuts.edge_lambda(edges, 2)]
        least, comps = cuts.component_pairs(a, b, 34), cuts.components(edges, range(34))
        assert all((least[v] == least[w]) == (comps[v] == comps[w]) and least[v] <= v for v in range(34) for w in range(v))


def test_cut_kernels_of_pairs():
    """The array kernels against the exact ones."""
    for edges in pair_graphs():
        a, b = np.array(edges).T
        for k in range(5):
            assert {e for e, x in zip(edges, cuts.light_pairs(a, b, k), strict=True) if x} == {e for e, _ in cuts.light_edges_exact(edges, k)}
            vids = sorted({v for e in edges for v in e})
            one = len(set(cuts.components(edges, vids).values())) == 1
            assert cuts.cuts_at_least(edges, vids, k) == (k == 0 or (one and cuts.min_cut(edges, vids, k)[0] >= k))
        assert cuts.degeneracy_pairs(a, b) == cuts.degeneracy(edges)


def test_sparsifier_beyond_the_bound(spark, monkeypatch):
    """From the stored edges the chain takes the same edges, and k grows until the errors are within what is asked."""
    edges = sorted({tuple(sorted((a, b))) for a in range(1, 21) for b in range(1, 21) if a != b and (a * b) % 3})
    df, vertices = W.fixture(spark, edges), model.vertices_of(W.fixture(spark, edges))
    monkeypatch.setattr(local, "DRIVER_CELLS", 100)
    monkeypatch.setattr(sparsify, "sketch", lambda *a: pytest.fail("a sketch was built"))
    found = sparsify.sparsify_frame(df, vertices, 4, 8)
    got = [(tuple(r["members"]), r["level"], r["weight"]) for r in found.collect()]
    assert sorted(got) == sorted(sparsify.sparsify_exact(edges, 4, 8))
    error = metrics.cut_error(edges, [(e, w) for e, _, w in got], sparsify.standard_sides({v for e in edges for v in e}))
    assert sparsify.measured_errors(df, vertices, found) == pytest.approx(error)
    best, error = sparsify.sparsify_measured(df, vertices, 4, 8, 2, 1, 0, 0.01, 0.001)
    assert error["max"] <= 0.01 and best.count() == len(edges)


def test_removal_certificate_of_stored_edges(spark):
    """Forests of all vertex samples from the stored edges: what no single removal disconnects stays connected."""
    edges = sorted({tuple(sorted((8 * a + 1, 8 * b + 2))) for a in range(1, 9) for b in range(20, 40) if (a * b) % 7 < 3})
    df, vids = W.fixture(spark, edges), sorted({v for e in edges for v in e})
    found = queries.listed(vertexconn.removal_certificate_stored(df, vertexconn.removal_spec(len(vids), 1), 1))
    assert set(found) <= set(edges)
    assert all(vertexconn.disconnects(found, vids, [v], 1) == vertexconn.disconnects(edges, vids, [v], 1) for v in vids)


def test_neighbours(spark, tmp_path):
    """The nearest by cosine with ties by id, also among copies; a null vector has no neighbours of its own."""
    r = np.random.default_rng(4)
    v = np.concatenate([r.normal(size=(90, 6)), np.tile(r.normal(size=(1, 6)), (12, 1)), np.zeros((1, 6))]).astype(np.float32).astype(float)
    spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)] + [(500, None)], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    with np.errstate(invalid="ignore"):
        cos = np.nan_to_num(np.round(v @ v.T / np.sqrt((v * v).sum(1)[:, None] * (v * v).sum(1)), 9), nan=-2.0)
    want = [(i, j) for i in range(len(v)) for j in sorted(sorted((j for j in range(len(v)) if j != i), key=lambda j: (-cos[i, j], j))[:4])]
    assert rows(W.neighbours(spark, str(tmp_path))) == want


def test_connectivity_and_reconstruction_of_large_w17(spark, monkeypatch):
    ring = sorted({tuple(sorted((8 * a + 9, 8 * ((a + s) % 40) + 9))) for a in range(40) for s in (1, 2)})
    monkeypatch.setattr(W, "w17", lambda spark, sf: W.fixture(spark, ring))
    monkeypatch.setattr(local, "DRIVER_CELLS", 10)
    monkeypatch.setattr(cells, "sketch", lambda *a: pytest.fail("a sketch was built"))
    assert rows(queries.QUERIES["edge_connectivity_ge_w17"](spark, "")) == [(1, True), (2, True), (3, True)]
    assert len(rows(queries.QUERIES["reconstruct_w17"](spark, ""))) == len(ring)


def test_stream_state_over_batches(spark, tmp_path):
    """Sessions and toggles over several micro-batches in any order are those of all events; nothing goes to the memory sink."""
    r = random.Random(3)
    events = [(i, f"2024-01-{r.randint(1, 4):02d} {r.randint(0, 23):02d}:00:00", r.randint(1, 5), f'{{"k": {r.randint(0, 2)}}}') for i in range(120)]
    df = spark.createDataFrame(events, "event_id long, ts string, user_id long, props string").withColumn("ts", F.col("ts").cast("timestamp"))
    df.repartition(2).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    got = windows.run_to_table(stream, windows.fold_sessions)
    want = []
    for u in range(1, 6):
        last = None
        for t in sorted(x["ts"] for x in df.filter(F.col("user_id") == u).collect()):
            if last is None or (t - last).total_seconds() >= 6 * 3600:
                want.append([u, t, 0])
            want[-1][2] += 1
            last = t
    assert rows(got.select("user_id", "start", "n")) == sorted(map(tuple, want))
    got = windows.run_to_table(stream, windows.fold_toggles)
    assert rows(got.select("user_id", "k", (F.col("n") % 2 == 1).alias("present"))) == rows(windows.toggles(df))


def test_degeneracy_of_stored_edges(spark, monkeypatch):
    for bound in (1000, 20):
        monkeypatch.setattr(cuts, "DRIVER_EDGES", bound)
        for edges in list(pair_graphs())[:3]:
            assert cuts.degeneracy_stored(W.fixture(spark, edges)) == cuts.degeneracy(edges)


def test_bits_come_from_orders(spark, tmp_path):
    spark.createDataFrame([(1, 2), (4, 8), (7, 14), (2, 3)], "o_orderkey long, o_custkey long").write.parquet(f"{tmp_path}/orders.parquet")
    bits = queries._bits(spark, str(tmp_path), 3, 6)
    assert {at for at, x in bits.items() if x} == {(1, 2), (2, 3)}
    got = rows(queries.QUERIES["gadget_removal"](spark, str(tmp_path)))
    assert {(i, j) for i, j, bit in got if bit} == {(1, 2), (2, 3)}


def test_classes_of_nations(spark, sf):
    """The graph and the hypergraph that replace fixed ones come from customer and nation."""
    graph, triples = (queries.listed(W.build(x, spark, sf)) for x in ("w25", "w24"))
    assert all(a % 8 == 1 and b % 8 == 2 for a, b in (sorted(e, key=lambda v: v % 8) for e in graph))
    assert len(triples) <= 25 and all(len(e) == 3 for e in triples)
    want = [(d, cuts.degeneracy(graph) <= d) for d in (2, 3)]
    assert [(d, c) for _, d, c in rows(queries.QUERIES["degenerate_baseline"](spark, sf))] == want
