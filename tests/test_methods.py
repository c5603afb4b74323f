"""The hand-checked example, the local twin, and invariants."""

import random

import numpy as np
import pytest

from graphalign.functions.columns import factor
from graphalign.operators import baselines, bp, embed, matching, overlap, score, skew, sparsify
from graphalign.sources import tables as S

A = [(0, 1), (1, 2), (0, 2), (2, 3)]
B = [(0, 2), (0, 3), (1, 3), (2, 3)]
CAND = [(0, 0, 2, 0.9), (1, 0, 0, 0.8), (2, 1, 0, 0.7), (3, 1, 2, 0.95), (4, 2, 3, 0.6), (5, 2, 1, 0.65), (6, 3, 1, 0.5), (7, 3, 3, 0.55)]
SQUARES = {(0, 2), (0, 4), (1, 3), (1, 4), (2, 4), (3, 4), (4, 6), (5, 7)}
Y2 = [0.1975, 0.335, 0.14, 0.295, 8.1775, 0.275, -0.0175, -7.52]
Z3 = [2.153062, 2.167894, 1.975269, 2.388312, 0.106356, -7.712019, 9.050606, 0.334231]


@pytest.fixture(scope="module")
def tiny(spark):
    edges = "src long, dst long"
    return spark.createDataFrame(A, edges), spark.createDataFrame(B, edges), spark.createDataFrame(CAND, "eid long, u long, v long, w double")


def by_id(df, *cols):
    return [tuple(r[c] for c in cols) for r in df.orderBy("eid").collect()]


@pytest.mark.parametrize("plan", ["auto", "two_sided", "via_a", "via_b"])
def test_squares_by_every_plan(tiny, plan):
    assert {(r.e, r.f) for r in overlap.squares(*tiny, plan).collect()} == SQUARES


def test_dominant_matching_and_objective(spark, tiny):
    for finish in (0, 100):
        m = matching.dominant(tiny[2], finish=finish)
        assert {r.eid for r in m.collect()} == {1, 3, 5, 7}
    pairs = spark.createDataFrame(sorted(SQUARES), "e long, f long")
    row = score.objective(m, tiny[2], pairs).first()
    assert (round(row.weight, 9), row.overlaps, round(row.objective, 9)) == (2.95, 2, 6.95)


def test_messages_of_three_iterations(spark, tiny):
    pairs = spark.createDataFrame(sorted(SQUARES), "e long, f long")
    edges, squares = bp.start(tiny[2], pairs)
    twin = baselines.Local(CAND, sorted(SQUARES))
    for p in (1, 2, 3):
        edges, squares = bp.step(edges.select("eid", "u", "v", "w", "y", "z"), squares, 1.0, 2.0, 0.95**p, False)
        d, y, z = twin.step(0.95**p)
        got = by_id(edges, "d", "yc", "zc")
        assert np.allclose(got, np.stack([d, y, z], 1), atol=1e-12)
        if p == 2:
            assert np.allclose([g[1] for g in got], Y2, atol=1e-6)
        if p == 3:
            assert np.allclose([g[2] for g in got], Z3, atol=1e-6)


def test_alignment_reaches_the_optimum(spark, tiny):
    pairs = spark.createDataFrame(sorted(SQUARES), "e long, f long")
    got = bp.align(tiny[2], pairs, gamma=0.95, iterations=2, floor_zero=False, engine="tables")
    other = bp.align(tiny[2], pairs, gamma=0.95, iterations=2, floor_zero=False)
    assert [(*h[:2], round(h[4], 9)) for h in got.history] == [(*h[:2], round(h[4], 9)) for h in other.history]
    assert {r.eid for r in other.mapping.collect()} == {r.eid for r in got.mapping.collect()}
    best, ids = baselines.Local(CAND, sorted(SQUARES)).brute_force()
    assert round(got.best, 9) == round(best, 9) == 10.85
    assert {r.eid for r in got.mapping.collect()} == set(ids) == {1, 3, 4, 6}
    assert max(h[4] for h in got.history) == got.best
    for engine in ("tables", "task"):
        none = bp.align(tiny[2], pairs, beta=0, engine=engine)
        assert {r.eid for r in none.mapping.collect()} == {1, 3, 5, 7}


def test_one_task_follows_the_twin():
    import pandas as pd

    from graphalign.operators import bounded

    rng = random.Random(9)
    for floor_zero in (False, True):
        cand = sorted({(u * 20 + v, u, v, rng.choice([0.25, 0.5, 0.75, 1.0])) for u, v in ((rng.randrange(20), rng.randrange(20)) for _ in range(90))})
        cand = list({c[0]: c for c in cand}.values())
        ids = [c[0] for c in cand]
        pairs = sorted({tuple(sorted(rng.sample(ids, 2))) for _ in range(150)})
        got = bounded.solve(pd.DataFrame(cand, columns=["eid", "u", "v", "w"]), pd.DataFrame(pairs, columns=["e", "f"]), 1.0, 2.0, [0.5**p for p in range(1, 7)], floor_zero, False, False, None)
        best, m = baselines.Local(cand, pairs).align(0.5, 6, floor_zero)
        assert got[got.kind == "h"].objective.max() == best
        assert set(got[got.kind == "m"].eid) == set(m)


def test_matching_equals_greedy_and_is_half_of_the_optimum(spark):
    rng = random.Random(4)
    for _ in range(2):
        seen = {(rng.randrange(12), rng.randrange(12)): rng.choice([1.0, 2.0, 2.5, 3.0]) for _ in range(50)}
        rows = [(i, u, v, w) for i, ((u, v), w) in enumerate(sorted(seen.items()))]
        m = matching.dominant(spark.createDataFrame(rows, "eid long, u long, v long, w double"), finish=5).collect()
        eid, u, v, w = (list(x) for x in zip(*rows))
        assert {r.eid for r in m} == {eid[i] for i in matching.greedy(eid, u, v, w)}
        assert 0.5 <= score.approx_ratio([r[1:] for r in rows]) <= 1 + 1e-9


def test_edge_cases(spark):
    empty = spark.createDataFrame([], "eid long, u long, v long, w double")
    none = spark.createDataFrame([], "e long, f long")
    assert matching.dominant(empty).count() == 0
    assert bp.align(empty, none, iterations=1).mapping.count() == 0
    star = spark.createDataFrame([(i, 0, i, 1.0) for i in range(4)], "eid long, u long, v long, w double")
    assert [r.eid for r in matching.dominant(star).collect()] == [0]
    assert [r.om for r in bp.other_max(star, "w", "v", "om").collect()] == [0.0] * 4
    assert [r.om for r in bp.other_max(star, "w", "u", "om").collect()] == [1.0] * 4
    negative = spark.createDataFrame([(0, 0, 0, -1.0)], "eid long, u long, v long, w double")
    assert matching.dominant(negative).count() == 0
    raw = spark.createDataFrame([(1, 2), (2, 1), (3, 3), (None, 4)], "src long, dst long")
    assert [tuple(r) for r in S.canonical(raw).collect()] == [(1, 2)]
    assert tuple(S.report(raw).first()) == (4, 1, 1)


def test_fused_equals_unfused(spark, tiny):
    pairs = spark.createDataFrame(sorted(SQUARES), "e long, f long")
    edges, squares = bp.start(tiny[2], pairs)
    assert by_id(bp.strengths(edges, squares, 1, 2), "d") == by_id(bp.strengths(edges, squares, 1, 2, fused=False), "d")


def test_nearest_sides_metrics_and_hashing(spark):
    rng = np.random.default_rng(0)
    x = rng.normal(size=(60, 8))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    y = spark.createDataFrame([(i, [float(t) for t in r]) for i, r in enumerate(x)], "id long, vec array<double>")
    full = {(r.u, r.v) for r in sparsify.nearest(y, y, 3, block=17).collect()}
    sims = np.round(x @ x.T, 6)
    top = {(i, int(j)) for i in range(60) for j in np.lexsort((np.arange(60), -sims[i]))[:3]}
    assert full == top | {(b, a) for a, b in top}
    mutual = {(r.u, r.v) for r in sparsify.nearest(y, y, 3, side="mutual").collect()}
    assert mutual == top & {(b, a) for a, b in top}
    euclid = {(r.u, r.v) for r in sparsify.nearest(y, y, 3, metric="euclidean").collect()}
    assert len(euclid ^ full) <= 4  # the order is the same on unit vectors but for rounding
    found = {(r.u, r.v) for r in sparsify.nearest(y, y, 3, side="left", plan="lsh", tables=24, bits=4).collect()}
    assert len(found & top) / len(top) > 0.9
    right = {(r.u, r.v) for r in sparsify.nearest(y, y, 3, side="right").collect()}
    assert right == {(b, a) for a, b in top}
    few = sparsify.by_density(y, y, 0.02, per_vertex=False).collect()
    order = sorted(((-sims[i, j], i, j) for i in range(60) for j in range(60)))[:72]
    assert {(r.u, r.v) for r in few} == {(i, j) for _, i, j in order}
    with pytest.raises(ValueError):
        sparsify.complete(y, y, most=10)


def test_rotation_and_transport(spark):
    rng = np.random.default_rng(1)
    x, q0 = rng.normal(size=(80, 6)), embed.orthogonal_polar(rng.normal(size=(6, 6)))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    p = rng.permutation(80)
    q, t, history = embed.fit_rotation(x, (x @ q0)[p], np.sort(np.abs(x @ x.T), 1)[:, -9:], np.sort(np.abs(x @ x.T), 1)[p][:, -9:], outer=15)
    assert np.abs(q.T @ q - np.eye(6)).max() < 1e-9
    assert np.allclose(t.sum(0), 1, atol=1e-6) and history[-1] <= 1.001 * history[0]  # the transport is smoothed, so steps need not be exact
    assert (t.argmax(1) == np.argsort(p)).mean() > 0.9
    cost = spark.createDataFrame([(i, j, float(abs(i - j))) for i in range(4) for j in range(4)], "u long, v long, cost double")
    rows = embed.sinkhorn(cost, 0.5, 30).collect()
    assert all(abs(sum(r.p for r in rows if r[k] == i) - 1) < 1e-6 for k in (0, 1) for i in range(4))


def test_embedding_spaces_keep_neighbours_near(spark, smallest):
    g = S.emb_knn(spark, smallest)
    v = S.vectors(spark, smallest).select("id")
    y = {r.id: np.array(r.vec) for r in embed.proximity(g, v, dim=16).collect()}
    near = np.mean([y[r.src] @ y[r.dst] for r in g.collect()])
    assert near > 0.3 + np.mean([y[i] @ y[(i + 250) % 500] for i in range(500)])


def test_permutation_noise_and_attachment(spark):
    assert factor(500) == 309
    g = S.attachment(spark, 400, 3)
    d = {r.id: r.degree for r in S.degrees(g).collect()}
    assert len(d) == 400 and max(d.values()) > 20 and 2.0 < g.count() / 400 <= 3.0
    p = S.permuted(g, 400)
    assert p.count() == g.count()
    assert sorted(r.degree for r in S.degrees(p).collect()) == sorted(d.values())
    assert 0.7 < S.thinned(g, 20).count() / g.count() < 0.9


def test_bins_salting_and_plans(spark):
    d = spark.createDataFrame([(1, 3), (2, 8), (3, 17), (4, 600)], "id long, degree long")
    assert [(r.width, r.lanes) for r in skew.bins(d).orderBy("id").collect()] == [(8, "split"), (8, "split"), (32, "whole"), (512, "whole")]
    rows = spark.range(1000).selectExpr("id % 3 as k", "id as x")
    heavy = spark.createDataFrame([(0,)], "k long")
    assert {tuple(r) for r in skew.salted_sum(rows, "k", "x", heavy).collect()} == {tuple(r) for r in rows.groupBy("k").sum("x").collect()}
    for strategy in ("none", "row", "binned"):
        assert skew.plan(rows, "k", 5, strategy).count() == 1000
    assert skew.utilisation(d, "row").count() == 1 and skew.utilisation(d, "none").count() == 1


def test_plans_have_no_cross_join_and_prune_columns(spark, smallest, tiny):
    plan = overlap.squares(*tiny, "via_a")._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    scan = S.part_copurchase(spark, smallest)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint>" in scan


def test_scores_of_the_truth_are_perfect(spark, tiny):
    truth = spark.createDataFrame([(0, 2), (1, 0), (2, 3), (3, 1)], "u long, v long")
    row = score.scores(tiny[0], tiny[1], truth, 4, 4).first()
    assert row.ncv_gs3 == row.ec == row.ics == row.s3 == 1.0
    assert score.node_accuracy(truth, truth).first()[0] == 1.0
    assert all(r.mnc == 1.0 for r in score.neighbourhood(tiny[0], tiny[1], truth).collect())
    assert score.is_matching(truth).first()[0]
    assert not score.is_matching(truth.union(truth.limit(1))).first()[0]


@pytest.mark.parametrize("conf", [{}, {"spark.sql.adaptive.enabled": "false"}, {"spark.sql.adaptive.coalescePartitions.enabled": "false"}])
def test_nearest_loses_no_pair_of_blocks(spark, conf):
    import pandas as pd

    x = np.random.default_rng(6).normal(size=(5000, 6))
    rows = pd.DataFrame({"id": np.arange(5000) * 6, "vec": x.tolist()})  # ids with a common factor
    y = spark.createDataFrame(rows, "id long, vec array<double>")
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    top = np.argsort(-np.round(x @ x.T, 6), axis=1, kind="stable")[:, :2]
    want = {(i * 6, int(j) * 6) for i in range(5000) for j in top[i]}
    try:
        for k, v in conf.items():
            spark.conf.set(k, v)
        assert {(r.u, r.v) for r in sparsify.nearest(y, y, 2, side="left").collect()} == want
    finally:
        for k in conf:
            spark.conf.unset(k)


def test_candidates_are_whole_without_adaptive_execution(spark, smallest):
    from graphalign.plans import catalog

    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        assert catalog.knn_candidates(spark, smallest).count() >= 5_000
        assert S.emb_knn(spark, smallest).count() == 1_260
        assert catalog.align_given(spark, smallest).count() > 450
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_rotation_reads_every_row(spark, tmp_path):
    from graphalign.plans import catalog

    rng = np.random.default_rng(2)
    # the first 300 vectors span one direction, so that a rotation cannot be had from them
    rows = [(i, [1.0] + [0.0] * 5 if i < 300 else [float(t) for t in rng.normal(size=6)]) for i in range(400)]
    spark.createDataFrame(rows, "vec_id long, embedding array<double>").write.parquet(str(tmp_path / "embeddings.parquet"))
    row = catalog.procrustes_residual(spark, str(tmp_path)).first()
    assert row.orthogonal < 1e-9 and row.recovered < 1e-6


def test_exact_matching_against_all_subsets(spark):
    from itertools import permutations

    rng = random.Random(8)
    for _ in range(20):
        w = {(u, v): rng.choice([0.5, 1.0, 1.25, 2.0]) for u in range(4) for v in range(5) if rng.random() < 0.7}
        best = max(sum(w.get((u, p[u]), 0) for u in range(4)) for p in permutations(range(5), 4))
        assert matching.exact([(u, v, x) for (u, v), x in w.items()])[0] == pytest.approx(best)
    rows = [(u * 5 + v, u, v, x) for (u, v), x in w.items()]
    got = score.approximation(spark.createDataFrame(rows, "eid long, u long, v long, w double")).first()
    assert got.exact == pytest.approx(best) and 0.5 <= got.ratio <= 1


def test_exact_matching_by_component(spark):
    rng = random.Random(15)
    chain = [(i, i, 1.0 + i % 3) for i in range(30)] + [(i + 1, i, 2.0) for i in range(30)]
    apart = [(100 + 5 * c + i, 100 + 4 * c + j, rng.choice([0.5, 1.0, 2.0])) for c in range(8) for i in range(4) for j in range(4) if rng.random() < 0.6]
    rows = chain + apart + apart[:3]
    df = spark.createDataFrame(rows, "u long, v long, w double").union(spark.createDataFrame([(None, 1, 9.0), (1, None, 9.0)], "u long, v long, w double"))
    root = {r.node: r.c for r in matching.components(df).collect()}
    assert {root[2 * u] for u, _, _ in chain} == {0} and all(root[2 * u] == root[2 * v + 1] for u, v, _ in rows)
    got = matching.exact_matching(df).collect()
    assert sum(r.w for r in got) == pytest.approx(matching.exact(rows)[0])
    assert len({r.u for r in got}) == len(got) == len({r.v for r in got})
    with pytest.raises(ValueError):
        matching.exact_matching(df, most=10)
    assert score.approximation(spark.createDataFrame([], "eid long, u long, v long, w double")).first().ratio == 1.0


def test_exact_matching_of_a_large_component(spark):
    rng = random.Random(21)
    for _ in range(30):  # the weight is the least sum of prices, by all subsets of a few edges
        edges = [(rng.randrange(5), rng.randrange(5), rng.choice([-1.0, 0.25, 0.5, 0.75, 1.0])) for _ in range(rng.randrange(1, 13))]
        local = baselines.Local([(i, *e) for i, e in enumerate(edges)], [], 1.0, 0.0)
        got, pairs = matching.exact(edges)
        assert got == local.brute_force()[0] and len({u for u, _ in pairs}) == len(pairs) == len({v for _, v in pairs})
    w = [rng.randrange(1, 1 << 10) / (1 << 10) for _ in range(9_999)]  # one path of 10,000 vertices, whose optimum two sums give
    rows = [(k, (k + 1) // 2, k // 2, x) for k, x in enumerate(w)]
    take, skip = 0.0, 0.0
    for x in w:
        take, skip = skip + x, max(skip, take)
    row = score.approximation(spark.createDataFrame(rows, "eid long, u long, v long, w double")).first()
    assert row.exact == max(take, skip) and 0.5 <= row.ratio <= 1


def test_vector_sums_and_names(spark):
    rows = [(k % 3 if k < 50 else None, [float(k), 1.0]) for k in range(60)] + [(0, None)]
    df = spark.createDataFrame(rows, "k int, vec array<double>")
    want = {k: (len(x), [float(sum(x)), float(len(x))]) for k in range(3) for x in [[i for i in range(50) if i % 3 == k]]}
    for most in (4, 1_000):
        assert {r.k: (r.n, r.vec) for r in embed.vector_sums(df, "k", most).collect()} == want
    names = spark.createDataFrame([(1, "abcd"), (2, "abxd"), (3, ""), (4, None)], "id long, name string")
    pairs = spark.createDataFrame([(1, 2), (1, 1), (3, 3), (1, 3), (1, 4), (1, 9)], "u long, v long")
    got = {(r.u, r.v): r.sim for r in sparsify.weighed_by_name(pairs, names, names).collect()}
    assert got == {(1, 2): 0.75, (1, 1): 1.0, (3, 3): 1.0, (1, 3): 0.0, (1, 4): 0.0, (1, 9): 0.0}


def test_rounds_point_anew_only_where_an_edge_was_lost(spark):
    rng = random.Random(12)
    seen = {(rng.randrange(40), rng.randrange(40)): rng.random() for _ in range(300)}
    rows = [(i, u, v, w) for i, ((u, v), w) in enumerate(sorted(seen.items()))]
    history = []
    m = matching.dominant(spark.createDataFrame(rows, "eid long, u long, v long, w double"), finish=0, history=history).collect()
    eid, u, v, w = (list(x) for x in zip(*rows))
    assert {r.eid for r in m} == {eid[i] for i in matching.greedy(eid, u, v, w)}
    assert history[0][2] == len(set(u)) + len(set(v)) and all(b[1] < a[1] for a, b in zip(history, history[1:]))
    assert all(b[2] < a[2] for a, b in zip(history, history[1:-1])) and history[-1][1] == 0


def test_hubs_and_frequent_groups_give_the_same_rows(spark):
    left = spark.range(5_000).selectExpr("if(id < 4000, 0, id) AS k", "id AS x")
    right = spark.createDataFrame([(0, 1), (0, 2), (4_500, 3)], "k long, y long")
    got = skew.split_join(left, right, "k", most=100)
    assert got.count() == 8_001 == got.distinct().count()
    rng = random.Random(3)
    items = [(g, i) for g in range(30) for i in range(25) if rng.random() < (0.9 if g < 2 else 0.2)]
    df = spark.createDataFrame(items, "g long, i long")
    for least in (1, 2, 3):
        pairs = [{tuple(r) for r in S._co_occurring(df, "g", "i", least, f).collect()} for f in (False, True)]
        assert pairs[0] == pairs[1]


def test_variants_of_the_iteration(spark, tiny):
    pairs = spark.createDataFrame(sorted(SQUARES), "e long, f long")
    for kw in ({"alpha": 0.0}, {"damping_kind": "constant", "gamma": 0.5}, {"damping_kind": "none"}, {"overlap_only": True}, {"patience": 1}, {"score_initial": True}):
        a, b = (bp.align(tiny[2], pairs, iterations=4, engine=e, **kw) for e in ("tables", "task"))
        assert [(*h[:2], round(h[4], 9)) for h in a.history] == [(*h[:2], round(h[4], 9)) for h in b.history], kw
        assert {r.eid for r in a.mapping.collect()} == {r.eid for r in b.mapping.collect()}
    assert len(a.rounds) >= 4
    short = bp.align(tiny[2], pairs, iterations=50, engine="tables", seconds=0.0)
    assert {h[0] for h in short.history} == {1}
    with pytest.raises(ValueError):
        bp.align(tiny[2], pairs, engine="task", seconds=1.0)


def test_old_generations_are_deleted(spark, tiny):
    import os

    from graphalign.session import checkpointed, forget, shared_folder

    df = checkpointed(tiny[2])
    folder = shared_folder(spark).replace("file:", "")
    before = set(os.listdir(folder))
    forget(df)
    assert len(before - set(os.listdir(folder))) == 1


def test_squares_counted_without_rows(spark, monkeypatch):
    monkeypatch.setattr(overlap, "CELLS", 200)
    rng = np.random.default_rng(12)
    y = [[float(t) for t in r] for r in rng.integers(-1, 2, (50, 3))]  # many equal vectors, and ties
    ya, yb = (spark.createDataFrame([(2 * k, v) for k, v in enumerate(y)], "id long, vec array<double>") for _ in "ab")
    a, b = (S.canonical(spark.createDataFrame([tuple(int(2 * t) for t in r) for r in rng.integers(0, 50, (n, 2))], "src long, dst long")).localCheckpoint() for n in (90, 120))
    truth = spark.createDataFrame([(2 * k, 2 * k) for k in range(50)], "u long, v long")
    sizes = [1, 4, 4, 13, 50]
    got = {r.place: r for r in overlap.counted(a, b, ya, yb, truth, sizes).collect()}
    for p, k in enumerate(sizes):
        c = sparsify.finalise(sparsify.nearest(ya, yb, k, side="left"), 100).localCheckpoint()
        want = (c.count(), overlap.squares(a, b, c, "via_a").count(), score.candidate_recall(c, truth).first()[0])
        assert (got[p].candidates, got[p].squares, got[p].recall) == want
    none = overlap.counted(a, b, ya.limit(0), yb.limit(0), truth.limit(0), sizes).collect()
    assert [(r.candidates, r.squares, r.recall) for r in none] == [(0, 0, None)] * 5


def test_walk_factors_of_any_size(spark, monkeypatch):
    g = S.attachment(spark, 300, 2).selectExpr("3 * src as src", "3 * dst as dst")
    v = spark.range(305).selectExpr("3 * id as id")  # the last ones have no edges
    full = {r.id: r.vec for r in embed.proximity(g, v, dim=6).collect()}
    monkeypatch.setattr(embed, "DENSE", 100)
    monkeypatch.setattr(embed, "EXPANDED", 2_000)
    part = {r.id: r.vec for r in embed.proximity(g, v, dim=6).collect()}
    assert set(full) == set(part) and not any(any(part[3 * k]) for k in range(300, 305))
    x, y = (np.array([m[k] for k in sorted(m)]) for m in (full, part))
    x, y = x[:300], y[:300]
    assert np.allclose(x * np.sign((x * y).sum(0)), y, atol=1e-4)
    rng = np.random.default_rng(2)
    for n, dim in ((5, 3), (60, 8), (900, 8)):
        a = rng.normal(size=(n, n))
        a = a + a.T if n < 900 else np.diag(np.r_[np.arange(20.0), np.zeros(n - 20)])
        w, z = embed.top_eigen(lambda q: a @ q, n, dim)
        true = np.linalg.eigvalsh(a)
        assert np.allclose(w, true[np.argsort(-np.abs(true))][:dim], atol=1e-6) and np.allclose(a @ z, z * w, atol=1e-4)


def test_embeddings_do_not_depend_on_names_at_any_size(spark):
    from graphalign.plans import alignment
    from graphalign.session import checkpointed

    n = 4_200
    g = checkpointed(S.attachment(spark, n, 3))
    v = spark.range(n)
    assert alignment.embedding_of("auto", v, v) == "subspace_iter"
    assert alignment.embedding_of("auto", v.limit(50), v.limit(50)) == "walk_factor"
    h = checkpointed(S.permuted(g, n))
    cfg = alignment.AlignConfig(init="identity", refine=0, dim=8)
    ya, yb = alignment.embedded(g, h, cfg, v, v)
    one, two = ({r.id: np.array(r.vec) for r in y.collect()} for y in (ya, yb))
    assert max(np.abs(one[i] - two[(i * factor(n) + 7) % n]).max() for i in range(n)) < 1e-6


def test_rotation_from_anchors_and_from_landmarks(spark):
    n, dim = 900, 6
    rng = np.random.default_rng(3)
    x, q0 = rng.normal(size=(n, dim)), embed.orthogonal_polar(rng.normal(size=(dim, dim)))
    f = rng.normal(size=(n, 4))
    move = lambda i: (i * factor(n) + 7) % n
    of = lambda rows: spark.createDataFrame([(i, [float(t) for t in r]) for i, r in rows], "id long, vec array<double>")
    ya, yb = of(enumerate(x)), of((move(i), x[i] @ q0) for i in range(n))
    fa, fb = of(enumerate(f)), of((move(i), f[i] + 0.05 * rng.normal(size=4)) for i in range(n))
    for how in ({"init": "anchors"}, {"init": "structural", "landmarks": 200}, {"init": "structural", "landmarks": 1_000}):
        q = embed.subspace_align(ya, yb, f1=fa, f2=fb, refine=1, **how)[2]
        assert np.abs(q - q0).max() < 1e-3, how
    known = spark.createDataFrame([(i, move(i)) for i in range(0, n, 9)], "u long, v long")
    assert np.abs(embed.subspace_align(ya, yb, refine=0, known=known)[2] - q0).max() < 1e-6


def test_message_passing_beats_the_nearest_vector_on_a_noisy_copy(spark):
    from graphalign.plans import alignment
    from graphalign.session import checkpointed

    n = 400
    a = checkpointed(S.attachment(spark, n, 3))
    b = checkpointed(S.permuted(S.thinned(a, 10), n))
    v = spark.range(n)
    truth = v.selectExpr("id AS u", f"pmod(id * {factor(n)} + 7, {n}) AS v")
    r = alignment.align(a, b, alignment.AlignConfig(embedding="propagated", score_initial=False), v, v)
    base = baselines.embedding_only(r.candidates)
    new, old = (score.scores(a, b, m, n, n).first().ncv_gs3 for m in (r.mapping, base))
    assert new > 1.1 * old
    assert score.node_accuracy(r.mapping, truth).first()[0] > score.node_accuracy(base, truth).first()[0]
    cand = [(x.eid, x.u, x.v, x.w) for x in r.candidates.collect()]
    assert baselines.Local(cand, [(x.e, x.f) for x in r.squares.collect()]).align()[0] == pytest.approx(r.best)


def test_a_graph_without_edges_is_aligned_and_scored(spark, tmp_path):
    from graphalign.plans.catalog import QUERIES

    spark.createDataFrame([(k, k) for k in range(5)], "l_orderkey long, l_suppkey long").write.parquet(str(tmp_path / "lineitem.parquet"))
    rows = {r.candidates_of: tuple(r)[1:] for r in QUERIES["align_complete"](spark, str(tmp_path)).collect()}
    assert rows == {"complete": (0, 0, 0.0, None), "sparse": (0, 0, 0.0, None)}
    none = spark.createDataFrame([], "u long, v long")
    assert score.candidate_recall(none, none).first().recall is None


def test_exact_search_moves_no_pairs_of_blocks(spark, monkeypatch):
    """Strips of several blocks, with ties, equal brute force on every side; no join multiplies blocks before the comparison."""
    rng = np.random.default_rng(4)
    x = rng.integers(-1, 2, (70, 3)).astype(float) + [0.25, 0.1, 0]
    y = spark.createDataFrame([(3 * i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")
    s = sparsify.similarities(x, x, "cosine")
    left = {(3 * int(u), 3 * int(v)) for u in range(70) for v in sorted(range(70), key=lambda v: (-s[u, v], v))[:4]}
    right = {(v, u) for u, v in left}
    for side, want in (("left", left), ("right", right), ("union", left | right), ("mutual", left & right)):
        got = sparsify.nearest(y, y, 4, side=side, block=8)
        assert sorted((r.u, r.v) for r in got.collect()) == sorted(want)
        assert "Join" not in got._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(sparsify, "CELLS", 70 * 9)  # columns go on from one piece of rows to the next
    strip = np.arange(70) * 3, x
    found = [b.to_pydict() for b in sparsify._tile(strip, strip, 4, "cosine", False, "union")]
    pairs = [p for b in found for p in zip(b["right"], b["key"], b["other"], strict=True)]
    assert sorted(pairs) == sorted([(False, *p) for p in left] + [(True, *p) for p in left])


def test_grown_graph_has_a_vertex_for_each_part(spark, tmp_path):
    from graphalign.plans.catalog import QUERIES

    keys = [*range(10, 300), *range(50_000, 50_110)]
    spark.createDataFrame([(k,) for k in keys[::-1]], "p_partkey long").write.parquet(str(tmp_path / "part.parquet"))
    got = {tuple(r) for r in QUERIES["graph_attachment"](spark, str(tmp_path)).collect()}
    assert got == {tuple(r) for r in S.attachment(spark, len(keys), 3).collect()} and len(got) > 2 * len(keys)
    assert [r.id for r in S.numbered(spark.createDataFrame([(k,) for k in keys], "k long"), "k").orderBy("k").collect()] == list(range(len(keys)))


def test_complete_candidates_has_no_bound(spark, tmp_path):
    from graphalign.plans.catalog import QUERIES

    rng = np.random.default_rng(2)
    spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(rng.normal(size=(2_300, 4)))], "vec_id long, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    got = QUERIES["complete_candidates"](spark, str(tmp_path)).collect()
    assert len(got) == 2_300 and {r.n for r in got} == {2_300}


def test_equal_vectors_are_compared_once(monkeypatch):
    """Tiles of strips with many equal vectors equal brute force, and work a pair of vectors only once."""
    rng = np.random.default_rng(6)
    x, y = (rng.integers(-1, 2, (n, 2)) + [0.25, 0.1] for n in (150, 110))
    u, v = np.sort(rng.choice(400, 150, False)), np.sort(rng.choice(400, 110, False))
    real, cells = sparsify.similarities, []
    monkeypatch.setattr(sparsify, "similarities", lambda a, b, metric: cells.append(len(a) * len(b)) or real(a, b, metric))
    for a, b, itself in (((u, x), (v, y), False), ((u, x), (u, x), True)):
        s, want = real(a[1], b[1], "cosine"), set()
        for right, keys, others, sims in ((False, a[0], b[0], s), (True, b[0], a[0], s.T)):
            for i, q in enumerate(keys):
                places = [j for j in range(len(others)) if not itself or others[j] != q]
                want |= {(int(q), int(others[j]), float(sims[i, j]), right) for j in sorted(places, key=lambda j: (-sims[i, j], others[j]))[:4]}
        for size in (1 << 22, 50):
            monkeypatch.setattr(sparsify, "CELLS", size)
            cells.clear()
            got = [r for p in sparsify._tile(a, b, 4, "cosine", itself, "union") for r in zip(*p.to_pydict().values(), strict=True)]
            assert len(got) == len(want) and set(got) == want
            assert sum(cells) <= 81


def test_one_task_has_room_for_either(spark, monkeypatch):
    """Candidates may take the room of squares that are not there, and the other way round."""
    from graphalign.operators import bounded

    monkeypatch.setattr(bounded, "CANDIDATES", 4)
    monkeypatch.setattr(bounded, "SQUARES", 40)
    fits = lambda c, p: bounded.fits(spark.range(c), spark.range(p))
    assert fits(4, 40) and fits(20, 8) and fits(0, 48) and fits(24, 0)
    assert not fits(5, 40) and not fits(20, 9) and not fits(0, 49) and not fits(25, 0)


def test_few_places_of_many_are_found_by_bounds(monkeypatch):
    """All of a tile's similarities are put in order no more: only those that reach a bound of the last place are."""

    def never(s, k):
        raise AssertionError("every similarity was ranked")

    rng = np.random.default_rng(4)
    draws = {
        "spread": (rng.normal(size=(600, 8)), rng.normal(size=(2_500, 8))),
        "ties": (rng.integers(-2, 3, (600, 3)).astype(float), rng.integers(-2, 3, (2_500, 3)).astype(float)),
        "rising": (np.sort(rng.normal(size=(600, 2)), 0), np.sort(rng.normal(size=(2_500, 2)), 0)),
    }
    monkeypatch.setattr(sparsify, "top_places", never)
    monkeypatch.setattr(sparsify, "CELLS", 1 << 14)
    u, v = np.arange(600) * 2, np.arange(2_500) * 2
    for x, y in draws.values():
        s = sparsify.similarities(x, y, "cosine")
        for itself in (False, True):
            if itself:
                s[np.arange(600), np.arange(600)] = -np.inf
            want = {(2 * r, 2 * c, s[r, c], False) for r in range(600) for c in np.lexsort((np.arange(2_500), -s[r]))[:3]}
            right = {(2 * c, 2 * r, s[r, c], True) for c in range(2_500) for r in np.lexsort((np.arange(600), -s[:, c]))[:3]}
            for side, rows in (("left", want), ("right", right), ("union", want | right)):
                got = [z for b in sparsify._tile((u, x), (v, y), 3, "cosine", itself, side) for z in zip(*(b.column(c).to_pylist() for c in range(4)), strict=True)]
                assert len(got) == len(rows) and set(got) == rows


def test_places_kept_by_bounds_found_once(monkeypatch):
    """Bounds and levels of several sizes against an ordering of all, with ties and with vectors that are not finite."""
    rng = np.random.default_rng(5)
    for draw in (rng.normal(size=(700, 16)), rng.integers(-1, 2, (700, 3)).astype(float)):
        draw[5] = 0
        draw[9, 0] = np.nan
        sizes = [1, 7, 7, 70, 699, 700]
        kept = overlap.Kept(np.arange(700) * 3, draw, sizes)
        x = sparsify.normed(draw[:40])
        s = sparsify.similarities(draw[:40], draw, "cosine")
        order = np.argsort(np.argsort(np.where(np.isfinite(s), -s, np.inf), axis=1, kind="stable"), axis=1)
        want = sum((order < k) & np.isfinite(s) for k in sizes)
        cuts, every = kept.bounds(x)
        assert (sum(every >= cuts[:, q, None] for q in range(len(sizes))) == want).all()
        assert (kept.levels(x, cuts).T == want).all()
