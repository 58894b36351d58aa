"""Worked examples and invariants of the stream-classification method."""

import numpy as np
import pandas as pd
import pytest

from faintlabel.functions.portable import py_int, py_uniform
from faintlabel.plans import engine as E
from faintlabel.plans import horizon as H


def model(n, y, mu, target=3, n_lab=None):
    n = np.array(n)
    z = np.zeros(len(n), int)
    return E.Model(0, n, np.array(n_lab if n_lab is not None else n), np.array(y), np.array(mu, float), z, z.copy(), frozenset(np.array(y)[np.array(y) > 0].tolist()), target)


def test_impurity_example():
    c = np.array([2, 3, 1])
    assert E._entropy(c) == pytest.approx(1.011404, abs=1e-6)
    assert 36 - (c**2).sum() == 22
    assert 22 * E._entropy(c) == pytest.approx(22.250894, abs=1e-6)


def test_quotas():
    assert E.quotas({1: 60, 2: 30, 3: 10}, 50) == {1: 30, 2: 15, 3: 5}
    assert E.quotas({1: 7, 2: 2, 3: 1}, 5) == {1: 3, 2: 1, 3: 1}
    assert E.quotas({1: 9, 2: 1}, 6, "equal") == {1: 3, 2: 3}
    assert E.quotas({1: 1, 2: 1, 3: 1, 4: 97}, 5) == {1: 1, 2: 1, 3: 1, 4: 2}


def test_farthest_first():
    assert E.farthest_first(np.array([[0.0], [1], [2], [10]]), 3, 0) == [0, 3, 2]


S = E.Settings()


@pytest.mark.parametrize("kernel, limit", [("distance", [(0.498045, 0.034498), (0.068996, 0.014861), (0.404187, 0.028522)]), ("squared", [(0.498044, 0.033359), (0.066719, 0.014557), (0.404313, 0.027625)])])
def test_spread_limit(kernel, limit):
    from dataclasses import replace

    w = E.affinity(np.array([2, 1, 3]), np.array([[0.0], [1.0], [0.25]]), replace(S, kernel=kernel))
    got = E.spread(w, np.array([[1.0, 0], [0, 1], [0, 0]]), 0.99)
    assert np.allclose(got, limit, atol=2e-6)


def test_vote_example():
    from dataclasses import replace

    m = model([2, 1, 3], [1, 2, 1], [[0.0], [1.0], [0.25]])
    got = E.model_scores(np.array([[0.4]]), m, np.array([1, 2]), replace(S, epsilon=0.0))
    assert np.allclose(got, [[0.991715, 0.008285]], atol=1e-6)


def test_merge_and_inject():
    m = model([2, 1, 1], [1, 1, 2], [[0, 0], [3, 0], [9, 9]])
    merged = E.merge_closest(m)
    assert merged.n.tolist() == [3, 1] and np.allclose(merged.mu[0], [1, 0])
    new = model([4], [3], [[5, 5]])
    (full,), fresh = E.refine([m], new)
    assert fresh == {3} and len(full.n) == 3 and 3 in full.known
    (grown,), _ = E.refine([model([1, 1, 1], [1, 2, 4], [[0], [1], [2]])], model([4], [3], [[5]]))
    assert len(grown.n) == 4 and grown.target == 4


def test_no_evolved_class_remains():
    out, _ = E.refine([model([1], [1], [[0]]), model([1, 1], [1, 3], [[0], [1]])], model([1, 1], [2, 4], [[7], [8]]))
    assert all({2, 4} <= m.known for m in out)


def test_delete_keeps_seventy_percent():
    m = model([1, 1, 1], [1, 1, 1], [[0.0], [10.0], [100.0]])
    x = np.array([[0.0]] * 10 + [[10.0]] * 10)
    y = np.array([1] * 6 + [2] * 4 + [1] * 7 + [2] * 3)
    assert E.delete_poor(m, x, y, 0.7).mu.ravel().tolist() == [10.0, 100.0]


def test_majority_against_sum():
    a, b = (model([1], [1], [[0.0]]) for _ in range(2))
    scores = [np.array([[0.51, 0.49]])] * 2 + [np.array([[0.02, 0.98]])]
    assert sum(scores)[0].argmax() == 1 and sum(s.argmax() == 0 for s in scores) == 2
    assert E.vote(np.array([[0.0]]), [a, b], S)[0].tolist() == [1]


def test_frames():
    assert [H.frame_of(t) for t in range(1, 9)] == [0, 1, 0, 2, 0, 1, 0, 3]
    assert len(H.retained(list(range(1, 1001)))) <= 3 * 11


def test_portable_random():
    assert py_int(7, 3) == 3108719801 and py_uniform(7, 3) == 0.7238052322063595


def test_clustering_invariants():
    rng = np.random.default_rng(0)
    x = np.concatenate([rng.normal(c, 0.1, (40, 2)) for c in (0, 1, 2)])
    y = np.repeat([1, 2, 3], 40)
    obs = np.where(rng.random(120) < 0.3, y, 0)
    s = E.Settings(clusters=9)
    at, trace = E.cluster_chunk(x, obs, np.arange(120), s)
    m = E.summarise(x, obs, at, None, 0, s)
    assert m.n.sum() == 120 and m.n_lab.sum() == (obs > 0).sum()
    assert np.allclose((m.n[:, None] * m.mu).sum(0), x.sum(0))
    again, _ = E.cluster_chunk(x, obs, np.arange(120), s)
    assert (again == at).all() and trace[-1][2] == 0


def test_labels_do_not_leak():
    """Hidden truths must not change predictions."""
    rng = np.random.default_rng(1)

    def chunks(flip):
        r = np.random.default_rng(2)
        for k in range(6):
            x = r.random((60, 3))
            y = (x[:, 0] > 0.5).astype(int) + 1
            obs = np.where(r.random(60) < 0.3, y, 0)
            yield x, np.where((obs == 0) & flip, 3 - y, y), obs, np.arange(60) + 60 * k

    del rng
    a, b = ([classify()[0].tolist() for *_, classify in E.run_stream(((k, *c, None) for k, c in enumerate(chunks(f))), E.Settings(clusters=8, members=3, warmup=1))] for f in (False, True))
    assert a == b and a


def test_no_labels_at_all():
    x = np.random.default_rng(0).random((20, 2))
    got = list(E.run_stream([(k, x, np.ones(20, int), np.zeros(20, int), np.arange(20), None) for k in range(4)], E.Settings(clusters=4, warmup=0)))
    assert got == []


def blobs(rng, n, classes=3, dims=2):
    y = rng.integers(1, classes + 1, n)
    return y[:, None] * 2.0 + rng.normal(0, 0.3, (n, dims)), y


@pytest.mark.parametrize("kind", ["compound", "entropy", "gini"])
@pytest.mark.parametrize("unlabelled", [1.0, 0.0])
def test_visits_are_one_after_the_other(kind, unlabelled):
    rng = np.random.default_rng(4)
    x, y = blobs(rng, 300, classes=9)
    yc, mu = np.where(rng.random(300) < 0.5, y, 0), x[:20]
    dist, order = E._d2(x, mu), rng.permutation(300)
    rows = E.Assignment(dist.argmin(1), yc, np.where(np.arange(10) > 0, 1.0, unlabelled), 20, kind)
    at, calls = rows.at.copy(), []

    def alone(i):
        """The cheapest cluster by counts without the row itself."""
        counts = np.zeros((20, 10))
        others = np.arange(300) != i
        np.add.at(counts, (at[others], yc[others]), rows.weight[yc[others]])
        spread = E._spread(counts, kind)
        mixed = spread if kind == "entropy" else spread * (counts.sum(1) - counts[:, yc[i]]) * (rows.weight[yc[i]] > 0)
        return int((dist[i] * (1 + mixed)).argmin())

    costs = rows.costs
    rows.costs = lambda *a: calls.append(1) or costs(*a)
    for _ in range(3):
        moved, calls[:] = rows.visit(order, dist), []
        want = at.copy()
        for i in order:
            at[i] = alone(i)
        assert (rows.at == at).all() and moved == (at != want).sum()
    while rows.visit(order, dist):
        pass
    calls.clear()
    assert rows.visit(order, dist) == 0 and len(calls) < 10  # rows that stay are looked at together


@pytest.mark.parametrize("form", ["sequential", "block", "synchronous"])
def test_sweep_forms_end_pure(form):
    rng = np.random.default_rng(3)
    x, y = blobs(rng, 90)
    at, trace = E.cluster_chunk(x, y, np.arange(90), E.Settings(clusters=6, sweep=form))
    assert all(len(set(y[at == g])) == 1 for g in np.unique(at)) and trace[-1][3] == pytest.approx(trace[-1][4])


def test_objective_follows_the_impurity():
    per, counts = np.array([1.0, 2.0]), np.array([[1.0, 1.0], [2.0, 0.0]])
    assert E.penalised_distance(per, counts, "gini") == pytest.approx(1 * (1 + 2) + 2)
    assert E.penalised_distance(per, counts, "entropy") == pytest.approx(1 + np.log(2) + 2)
    assert E.penalised_distance(per, counts, "compound") == pytest.approx(1 + 2 * np.log(2) + 2)


def test_binary_coding_labels_as_vectors_do():
    rng = np.random.default_rng(4)
    x, y = blobs(rng, 80, 2)
    obs = np.where(rng.random(80) < 0.2, y, 0)
    s = E.Settings(clusters=8)
    at, _ = E.cluster_chunk(x, obs, np.arange(80), s)
    raw = E.summarise(x, obs, at, None, 0, s)
    from dataclasses import replace

    one, other = (E.propagate(raw, [], replace(s, coding=c, spread="closed")) for c in ("binary", "vector"))
    assert one.y.tolist() == other.y.tolist()


def test_soft_labels_sum_to_one():
    rng = np.random.default_rng(5)
    x, y = blobs(rng, 80)
    obs = np.where(rng.random(80) < 0.3, y, 0)
    s = E.Settings(clusters=9, labels="soft")
    m = E.propagate(E.summarise(x, obs, E.cluster_chunk(x, obs, np.arange(80), s)[0], None, 0, s), [], s)
    assert np.allclose(m.soft.sum(1), 1) and (E.vote(x, [m], s)[0] == y).mean() > 0.9
    assert E.merge_closest(m).soft.shape[0] == len(m.n) - 1


def test_classwise_clusters_are_pure():
    rng = np.random.default_rng(6)
    x, y = blobs(rng, 90)
    at, _ = E.cluster_chunk(x, y, np.arange(90), E.Settings(clusters=9, split="classes"))
    assert all(len(set(y[at == g])) == 1 for g in np.unique(at))


def test_horizon_upkeep():
    rng = np.random.default_rng(7)
    h = H.Horizon(per_class=3)
    x = np.concatenate([rng.normal(0, 0.1, (30, 2)), rng.normal(5, 0.1, (30, 2))])
    y = np.repeat([1, 2], 30)
    h.learn(x, y, np.arange(60))
    before = len(h.parts)
    h.learn(np.array([[50.0, 50.0]]), np.array([1]), np.array([60]))
    assert any(np.allclose(p.mu, 50) for p in h.parts) and sum(p.y == 1 for p in h.parts) <= 3 and len(h.parts) <= before + 1
    assert sum(p.n for p in h.parts) == 61
    y1, mu1 = h.since(1)
    assert y1.tolist() == [1] and np.allclose(mu1, 50)
    assert H.nearest(np.array([[0.1, 0], [5, 5.1]]), *h.since(0))[0].tolist() == [1, 2]
    assert H.ticks_per_buffer(1600, 80) == 20 and H.ticks_per_buffer(1000, 200) == 5


def test_audit_yields_bounds():
    rng = np.random.default_rng(8)

    def chunks():
        for k in range(8):
            x, y = blobs(rng, 60, 2 if k < 4 else 3)
            yield k, x, y, np.where(rng.random(60) < 0.5, y, 0), np.arange(60) + 60 * k, None

    rows = list(E.audit(chunks(), E.Settings(clusters=6, members=3, warmup=1)))
    assert rows and all(r[1] == 3 and 0 < r[7] <= 1 for r in rows) and rows[0][6] <= rows[0][5]


def test_engine_and_dataframe_operators_agree(spark):
    """One chunk through the numpy engine and the DataFrame operators that SQL checks."""
    from pyspark.sql import functions as F

    from faintlabel.operators import clusters as C
    from faintlabel.operators import models as M
    from faintlabel.plans import registry as R

    rng = np.random.default_rng(9)
    x, y = blobs(rng, 200)
    x = (x - x.min(0)) / (x.max(0) - x.min(0))
    obs = np.where(rng.random(200) < 0.3, y, 0)
    rows = spark.createDataFrame([(int(p >= 100), p + 1, x[p].tolist(), int(y[p]), int(obs[p])) for p in range(200)], "chunk_id long, pos long, f array<double>, y int, y_obs int")
    df = C.grid_clusters(rows).cache()
    s = E.Settings()
    part = {r.pos: r.cluster_id for r in df.collect()}
    mc = C.summarise(C.split_pure(df), 2).cache()
    first = [m for m in mc.where("chunk_id = 0").orderBy("mc_id").collect()]
    own = np.arange(100)
    raw = E.summarise(x[own], obs[own], np.array([part[p + 1] for p in own]), None, 0, s)
    assert raw.n.tolist() == [m.n for m in first] and np.allclose(raw.mu, [m.mu for m in first]) and raw.y.tolist() == [m.y for m in first]
    ent = {(r.cluster_id): r.entropy for r in C.impurity(df).where("chunk_id = 0").collect()}
    for g in np.unique([part[p + 1] for p in own]):
        at = [p for p in own if part[p + 1] == g]
        assert E._entropy(np.unique(obs[at], return_counts=True)[1]) == pytest.approx(ent[g])
    edges = M.normalise(M.affinity(mc, 2, s.sigma)).cache()
    w = E.affinity(raw.n, raw.mu, s)
    for r in edges.where("chunk_id = 0").collect():
        assert w[r.i - 1, r.j - 1] == pytest.approx(r.s, rel=1e-6, abs=1e-12)
    classes = np.unique(raw.y[raw.y > 0])
    start = (raw.y[:, None] == classes[None]).astype(float)
    score = start
    for _ in range(2):
        score = s.alpha * w @ score + (1 - s.alpha) * start
    for r in M.spread(mc, edges, s.alpha, 2).where("chunk_id = 0").collect():
        assert score[r.mc_id - 1, classes.tolist().index(r["class"])] == pytest.approx(r.score, rel=1e-6, abs=1e-12)
    m = raw.take(raw.y > 0)
    later = np.arange(100, 200)
    guess = E.vote(x[later], [m], s)[0]
    models = mc.where("y > 0").select(F.col("chunk_id").alias("model_id"), "y", "n", "mu")
    got = {r.pos: r.y_hat for r in M.vote(M.score_rows(rows, models, 2, s.sigma)).collect()}
    assert [got[p + 1] for p in later] == guess.tolist()
    lab = later[obs[later] > 0]
    seen = E.delete_poor(raw, x[lab], obs[lab], 0.0)
    near = {r.mc_id: (r.nn_seen, r.nn_hit) for r in M.nn_accuracy(rows, mc, 2).collect()}
    assert [(int(a), int(b)) for a, b in zip(seen.seen, seen.hit, strict=True)] == [near.get(i + 1, (0, 0)) for i in range(len(first))]
    merged = E.merge_closest(m)
    pair = M.closest_pair(mc.where("chunk_id = 0 and y > 0"), 2)
    want = M.merge_pairs(mc.where("chunk_id = 0 and y > 0"), pair, 2).collect()
    assert sorted(merged.n.tolist()) == sorted(r.n for r in want) and np.allclose(sorted(merged.mu[:, 0]), sorted(r.mu[0] for r in want))
    quota = {r.y_obs: r.k_c for r in C.seed_quota(rows, 7).where("chunk_id = 0").collect()}
    assert quota == E.quotas({int(c): int((obs[own] == c).sum()) for c in classes}, 7)
    skew = spark.createDataFrame([(0, c) for c, n in ((1, 1), (2, 1), (3, 1), (4, 97)) for _ in range(n)], "chunk_id long, y_obs int")
    assert {r.y_obs: r.k_c for r in C.seed_quota(skew, 5).collect()} == E.quotas({1: 1, 2: 1, 3: 1, 4: 97}, 5)
    assert R.DIMS == 4


def test_batch_run_equals_engine_and_streaming_equals_batch(spark):
    from faintlabel.plans import batch
    from faintlabel.streaming import prequential

    rng = np.random.default_rng(10)
    x, y = blobs(rng, 240)
    obs = np.where(rng.random(240) < 0.4, y, 0)
    df = spark.createDataFrame([("a", p // 40, p + 1, x[p].tolist(), int(y[p]), int(obs[p])) for p in range(240)], "stream_key string, chunk_id long, pos long, f array<double>, y int, y_obs int")
    for protocol in ("single", "two"):
        s = E.Settings(clusters=6, members=2, size=40, warmup=2, protocol=protocol)
        want = {int(p): int(g) for _, pos, _, classify in E.run_stream(((k, x[k * 40 : k * 40 + 40], y[k * 40 : k * 40 + 40], obs[k * 40 : k * 40 + 40], np.arange(k * 40, k * 40 + 40) + 1, None) for k in range(6)), s) for p, g in zip(pos, classify()[0], strict=True)}
        got = {r.pos: r.y_hat for r in batch.run(df, {"a": s}).collect()}
        assert got == want and want
        assert {r.pos: r.y_hat for r in prequential.replay(df, s, files=5, at_once=2).collect()} == want
    every = batch.compare(df, {"a": s}, list(batch.METHODS)).groupBy("method").count().collect()
    assert {r.method for r in every} == set(batch.METHODS) - ({"waiting"} if len(every) < len(batch.METHODS) else set())
    t = batch.times(df, {"a": s}).collect()
    assert t[0].rows == 240 and t[0].train_s > 0 and t[0].test_s > 0


def test_clusters_are_made_in_parallel_and_timed(spark):
    """What the fold gets made ahead is what it would make itself: windows of a key's own members, streams with a chunk missing."""
    from faintlabel.plans import batch

    rng = np.random.default_rng(12)
    x, y = blobs(rng, 280)
    obs = np.where((rng.random(280) < 0.4) & (np.arange(280) // 40 != 2), y, 0)
    chunks = [k for k in range(7) if k != 4]
    rows = [(key, k, p + 1, x[p].tolist(), int(y[p]), int(obs[p])) for key in "ab" for k in chunks for p in range(k * 40, k * 40 + 40)]
    df = spark.createDataFrame(rows, "stream_key string, chunk_id long, pos long, f array<double>, y int, y_obs int")

    def all_made(key, s, chunks):
        for *_, y_obs, _, made, took in chunks:
            assert took > 0 and (made is not None or not y_obs.any())
        yield pd.DataFrame({"stream_key": [key]})

    keys = {"a": E.Settings(clusters=6, members=3, size=40, warmup=1), "b": E.Settings(clusters=6, members=1, size=40, warmup=1, protocol="two")}
    for method in ("long_window", "ensemble"):
        got = {(r.stream_key, r.pos): (r.y_hat, round(r.score, 9)) for r in batch.run(df, keys, method).collect()}
        made = {r.stream_key for r in batch._folded(df, keys, batch.CLUSTERED[method], all_made, "stream_key string").collect()}
        want = {}
        for key, s in keys.items():
            plain = ((k, x[k * 40 : k * 40 + 40], y[k * 40 : k * 40 + 40], obs[k * 40 : k * 40 + 40], np.arange(k * 40, k * 40 + 40) + 1, None) for k in chunks)
            for _, pos, _, classify in batch.METHODS[method](plain, s):
                guess, scores, _ = classify()
                share = (scores / np.maximum(scores.sum(1, keepdims=True), 1e-300)).max(1)
                want |= {(key, int(p)): (int(g), round(float(v), 9)) for p, g, v in zip(pos, guess, share, strict=True)}
        assert got == want and want and made == {"a", "b"}
    for method in ("long_window", "ensemble"):
        assert all(t.train_s > 0 and t.rows == 240 for t in batch.times(df, keys, method).collect())


def test_long_window_run_has_all_seeds_and_chunks(spark, monkeypatch):
    from faintlabel.plans import batch
    from faintlabel.plans import registry as R

    seen = {}
    monkeypatch.setattr(R, "unscaled", lambda s, d: None)
    monkeypatch.setattr(R.P, "assign_chunks", lambda df, size: df)
    monkeypatch.setattr(R, "seeded", lambda df, percent, seeds: seen.update(seeds=seeds))
    monkeypatch.setattr(batch, "run", lambda df, settings, method: seen.update(settings=settings, method=method))
    monkeypatch.setattr(R, "measured", lambda pred: pred)
    monkeypatch.setattr(R, "averaged", lambda each, by: each)
    R.queries()["long_window_run"](spark, None)
    assert seen["seeds"] == R.SEEDS and seen["method"] == "long_window"
    assert set(seen["settings"]) == {f"seed{i}" for i in R.SEEDS} and {s.members for s in seen["settings"].values()} == {E.Settings().members}


def test_unknown_classes_are_learnt_from_but_not_predicted(spark):
    from faintlabel.plans import batch

    rng = np.random.default_rng(11)
    x, y = blobs(rng, 120)
    y[::3] = 0
    df = spark.createDataFrame([("a", p // 40, p + 1, x[p].tolist(), int(y[p]), int(y[p])) for p in range(120)], "stream_key string, chunk_id long, pos long, f array<double>, y int, y_obs int")
    got = batch.run(df, {"a": E.Settings(clusters=6, warmup=1)}).collect()
    assert len(got) == int((y[40:] > 0).sum()) and all(r.y > 0 for r in got)


def test_late_labels(spark, tmp_path):
    import datetime as dt

    from faintlabel.streaming import prequential

    t = dt.datetime(2024, 1, 1)
    rows = spark.createDataFrame([(i, t + dt.timedelta(seconds=i)) for i in range(20)] + [(99, t + dt.timedelta(hours=2))], "pos long, at timestamp")
    labels = spark.createDataFrame([(3, 1, t + dt.timedelta(seconds=10)), (4, 2, t + dt.timedelta(minutes=30)), (98, 1, t + dt.timedelta(hours=2))], "label_pos long, y_label int, labelled_at timestamp")
    for name, df in (("rows", rows), ("labels", labels)):
        df.coalesce(1).write.parquet(f"{tmp_path}/{name}")
    live = [spark.readStream.schema(df.schema).parquet(f"{tmp_path}/{n}") for n, df in (("rows", rows), ("labels", labels))]
    q = prequential.late_labels(*live, "5 minutes").writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r.pos: r.y_obs for r in spark.read.parquet(f"{tmp_path}/out").collect()}
    assert got[3] == 1 and got[4] == 0 and got[5] == 0


def test_result_parts_are_replaced_one_by_one(spark, tmp_path):
    from faintlabel.operators import results as X

    X.write_results(spark.createDataFrame([("a", 1, 0.5), ("a", 2, 0.6)], "stream_key string, chunk_id int, accuracy double"), f"{tmp_path}/r")
    X.write_results(spark.createDataFrame([("a", 2, 0.9)], "stream_key string, chunk_id int, accuracy double"), f"{tmp_path}/r")
    assert {(r.chunk_id, r.accuracy) for r in spark.read.parquet(f"{tmp_path}/r").collect()} == {(1, 0.5), (2, 0.9)}
    df = spark.createDataFrame([(1, [1.0, None]), (2, [3.0, 4.0]), (3, None)], "pos long, f array<double>")
    assert {r.pos: r.f for r in X.imputed(df, 2).collect()} == {1: [1.0, 4.0], 2: [3.0, 4.0]}
    spark.createDataFrame([(1, 2.5)], "pos long, v double").write.json(f"{tmp_path}/j")
    assert X.read_rows(spark, f"{tmp_path}/j", "json", "pos long, v double").collect()[0].v == 2.5


def test_numbering_matches_any_partitioning(spark):
    from faintlabel.operators.protocol import number_rows

    df = spark.range(997).selectExpr("id * 37 % 997 as k").repartition(7)
    got = number_rows(df, ["k"]).orderBy("pos").collect()
    assert [r.pos for r in got] == list(range(1, 998)) and [r.k for r in got] == list(range(997))


def test_prefix_sums_match_any_partitioning(spark):
    from faintlabel.operators.protocol import prefix_sums

    df = spark.range(500).selectExpr("id * 37 % 500 as k", "id % 7 as v").repartition(6)
    rows = prefix_sums(df, ["k"], {"total": "v"}).orderBy("k").collect()
    assert [r.total for r in rows] == np.cumsum([r.v for r in rows]).tolist()


def test_spark_operators_agree_with_numpy(spark):
    from faintlabel.operators import models as M

    mc = spark.createDataFrame([(0, 1, 1, 2, 2, [0.0]), (0, 2, 2, 1, 1, [1.0]), (0, 3, 0, 3, 0, [0.25])], "chunk_id long, mc_id long, y int, n long, n_lab long, mu array<double>")
    w = {(r.i, r.j): r.w for r in M.affinity(mc, 1, 0.25).collect()}
    assert w[1, 3] == pytest.approx(0.406006, abs=1e-6) and w[2, 1] == pytest.approx(0.000671, abs=1e-6)
    got = {(r["mc_id"], r["class"]): r["score"] for r in M.spread(mc, M.normalise(M.affinity(mc, 1, 0.25)), 0.99, 1).collect()}
    assert got[3, 1] == pytest.approx(0.804323, abs=1e-6) and got[3, 2] == pytest.approx(0.052147, abs=1e-6)


def test_entry_imports():
    import __spark_entry__

    q = __spark_entry__.queries()
    assert set(__spark_entry__.oracle_sql()) <= set(q) and "ensemble_run" in q
