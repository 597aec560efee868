"""Grid, boxes, kernel, cost model, packing, applications and streaming, by worked examples and properties."""

import math

import numpy as np
import pytest

from gridknn import apps, cost
from gridknn.functions.metric import Metric
from gridknn.grid import GridSpec, active_dimension, box_from_ends, box_max_dist, box_min_dist, compare, equal_grid
from gridknn.kernel import COUNTERS, Block, Candidates, Rules, _points, join_blocks, mbr_boxes, sub_blocks
from gridknn.packing import bucket_order, build_tree

L2 = Metric(2)


def test_boxes_of_runs_by_hand():
    g = equal_grid(np.ones(2), 4)
    cell = lambda *c: np.array(c) - 1
    a, b, c = box_from_ends(cell(2, 1), cell(2, 3), g), box_from_ends(cell(4, 1), cell(4, 4), g), box_from_ends(cell(3, 4), cell(4, 2), g)
    assert (a[0].tolist(), a[1].tolist(), a[2]) == ([0.25, 0], [0.5, 0.75], 2)
    assert (b[0].tolist(), b[1].tolist(), b[2]) == ([0.75, 0], [1, 1], 2)
    assert (c[0].tolist(), c[1].tolist(), c[2]) == ([0.5, 0], [1, 1], 1)
    assert box_min_dist(a, b, L2) == 0.0625 and box_max_dist(a, b, L2) == 1.5625
    assert box_min_dist(a, c, L2) == 0 == box_min_dist(a, c, L2, 1)
    assert box_max_dist(a, c, L2) == 1.5625 == box_max_dist(a, c, L2, 1)


@pytest.mark.parametrize(("gap", "dropped"), [((3000, 2000, 0), "n_drop_bound"), ((3200, 1000, 0), "n_drop_exact"), ((3000, 1000, 0), "n_full")])
def test_reduced_distance_by_hand(gap, dropped):
    p, q = np.array([gap], float), np.zeros((1, 3))
    one = lambda x: Block(np.array([0]), x, x, np.array([0, 1]), x, x, np.array([2]))
    state, count = Candidates(1, 1), dict.fromkeys(COUNTERS, 0)
    state.dist[0, 0] = 10_000_000
    _points(one(p), one(q), np.array([0]), np.array([0]), 1, np.array([6_250_000.0]), state, Rules(), L2, count)
    assert count[dropped] == 1 and count["n_dist"] == 1


def test_bounds_hold_and_runs_lie_in_their_boxes():
    rng = np.random.default_rng(0)
    for trial in range(20):
        d = int(rng.integers(1, 6))
        x = np.round(rng.random((80, d)), 2)
        g = equal_grid(x.max(0), 5) if trial % 2 else GridSpec(tuple(np.concatenate(([0.0], np.unique(x[:, k])[::9][1:], [x[:, k].max()])) for k in range(d)))
        cells = g.cells(x)
        order = np.lexsort(cells.T[::-1])
        x, cells = x[order], cells[order]
        key = g.key(cells)
        assert key == sorted(key)
        runs = [slice(0, 25), slice(25, 60), slice(60, 80)]
        boxes = [box_from_ends(cells[s.start], cells[s.stop - 1], g) for s in runs]
        for s, (lo, hi, alpha) in zip(runs, boxes, strict=True):
            assert (x[s] >= lo).all() and (x[s] <= hi).all()
            assert all(len(set(cells[s, k])) == 1 for k in range(alpha - 1))
        for p in (1, 2, 3, math.inf):
            m = Metric(p)
            for i, s in enumerate(runs):
                for j, t in enumerate(runs):
                    dist = m.total(m.terms(x[s][:, None] - x[t][None]))
                    assert box_min_dist(boxes[i], boxes[j], m) <= dist.min() + 1e-12 and box_max_dist(boxes[i], boxes[j], m) >= dist.max() - 1e-12


def test_grid_order():
    assert compare([1, 2], [1, 3]) == -1 and compare([2, 0], [1, 9]) == 1 and compare([1, 1], [1, 1]) == 0
    assert active_dimension([1, 1], [1, 1]) == 2 and active_dimension([0, 1], [2, 1]) == 1


def test_cost_by_hand():
    assert round(cost.expected_radius(1, 10, 1000), 6) == 0.005 and round(cost.gamma_cube(1, 10, 1000, 1000, 10, 10), 6) == 0.03
    assert round(cost.expected_radius(2, 10, 100), 6) == 0.178412 and round(cost.gamma_cube(2, 10, 100, 100, 1, 1), 5) == 0.28273
    assert round(cost.gamma_cube(2, 10, 10_000, 10_000, 30, 30), 7) == 0.0208176
    assert abs(cost.gamma_cube(10, 10, 580_000, 580_000, 30, 30) - 6.18196) < 1e-4
    assert cost.pca_pages(1000, 1000) == 4000 and cost.sort_pages(1000, 101) * 2 == 8000 and cost.sort_pages(50, 101) == 100
    assert cost.join_pages(1000, 1000, 20, 0.3) == 16_000 and cost.total_pages(1000, 1000, 101, 20, 0.3) == 28_000
    a, eps = 0.3, 0.1  # general form by subsets against the recurrence
    want = sum(math.comb(4, j) * a**j * cost.sphere_volume(4 - j, eps) for j in range(5))
    assert abs(cost.gamma_general([a] * 4, eps) - want) < 1e-12


@pytest.mark.parametrize("packing", ["longest_axis", "str"])
def test_packing_covers_all_rows(packing):
    x = np.random.default_rng(1).random((500, 4))
    x[:100] = 0.5
    leaf = build_tree(x, 16, packing).route(x)
    assert 8 <= len(set(leaf)) <= 40
    order, starts = bucket_order(x, 30, packing)
    assert sorted(order) == list(range(500)) and np.diff(starts).max() <= 30 and starts[-1] == 500
    lo, hi, _ = mbr_boxes(x[order], starts)
    assert (lo <= hi).all() and sub_blocks(7, 3).tolist() == [0, 3, 6, 7]


def points(spark, x):
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id bigint, vec array<double>")


def test_applications(spark):
    rng = np.random.default_rng(2)
    x = np.floor(rng.normal(0, 30, (60, 3)))
    x[50:55] = x[50]  # more equal points than K
    df = points(spark, x)
    dist = np.sqrt(((x[:, None] - x[None]) ** 2).sum(-1))
    k = 3
    near = [[j for j in np.lexsort((np.arange(60), dist[i])) if j != i][:k] for i in range(60)]
    kd = np.array([dist[i, near[i][-1]] for i in range(60)])
    reach = np.array([sum(max(kd[j], dist[i, j]) for j in near[i]) for i in range(60)])
    lrd = np.where(reach > 0, k / np.where(reach > 0, reach, 1), np.inf)
    with np.errstate(invalid="ignore"):
        want = [np.mean([1.0 if np.isinf(lrd[i]) and np.isinf(lrd[j]) else lrd[j] / lrd[i] for j in near[i]]) for i in range(60)]
    got = {r.id: r.lof for r in apps.lof(df, k).collect()}
    assert np.allclose([got[i] for i in range(60)], want)
    edges = {(r.src, r.dst) for r in apps.knn_graph(df, k, mutual=True).collect()}
    assert edges == {(i, j) for i in range(60) for j in near[i] if i in near[j]}
    assigned, centroids, rounds = apps.kmeans(df, 4, 30)
    c = {r.id: np.array(r.vec) for r in centroids.collect()}
    for r in assigned.collect():
        assert r.cluster == min(c, key=lambda i: (((x[r.id] - c[i]) ** 2).sum(), i))
    assert rounds < 30
    assert [r.id for r in apps.knn_outliers(df, k, 5).collect()] == sorted(range(60), key=lambda i: (-kd[i], i))[:5]
    found = apps.self_knn_join(df, k)
    row = apps.compare_exact(found, found).first()
    assert (row.recall, row.max_error, row.same_order) == (1.0, 0.0, 1) and apps.check_cardinality(found, 60, 60, k)


def test_best_k_improves_as_candidates_arrive(spark, tmp_path):
    from gridknn.streaming import best_k

    rows = [(1, 10, 5.0), (1, 11, 3.0), (2, 10, 1.0), (1, 12, 1.0), (1, 13, 9.0)]
    for i, r in enumerate(rows):
        spark.createDataFrame([r], "r_id bigint, s_id bigint, dist double").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("r_id bigint, s_id bigint, dist double").option("maxFilesPerTrigger", 2).parquet(str(tmp_path / "in"))
    q = best_k(stream, 2).writeStream.outputMode("update").format("memory").queryName("best").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = {(r.r_id, r.s_id) for r in spark.table("best").collect()}
    assert {(1, 12), (1, 11), (2, 10)} <= got and (1, 13) not in got


def test_late_rows_are_dropped(spark, tmp_path):
    from gridknn.streaming import window_features

    for day, n in (("2024-01-01", 2), ("2024-01-09", 1), ("2024-01-09", 1), ("2024-01-01", 1)):
        spark.createDataFrame([(i, 1, f"{day} 10:00:00", "view", 1.0) for i in range(n)], "event_id bigint, user_id bigint, ts string, event_type string, value double").selectExpr("event_id", "user_id", "timestamp(ts) ts", "event_type", "value").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        import time

        time.sleep(1.1)  # files are read in the order of their times
    stream = spark.readStream.schema("event_id bigint, user_id bigint, ts timestamp, event_type string, value double").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = window_features(stream).writeStream.outputMode("append").format("memory").queryName("late").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    first = [r for r in spark.table("late").collect() if r.start.day == 1]
    assert len(first) == 1 and first[0].vec[3] == 2.0


def test_sql_surface(spark):
    from gridknn.sqlapi import register

    register(spark)
    assert spark.sql("SELECT gk_distance(array(0D, 3D), array(4D, 0D), 2D)").first()[0] == 5.0
    assert spark.sql("SELECT gk_topk(id, d, 2) FROM VALUES (1, 3.0D), (2, 1.0D), (3, 2.0D) t(id, d)").first()[0] == [2, 3]


@pytest.mark.parametrize("whole", [True, False])
@pytest.mark.parametrize("rules", [Rules(), Rules(reduced=False), Rules(rule1=False), Rules(rule2=False), Rules(schedule=False), Rules(exclude_self=True)])
def test_sub_blocks_of_r_meet_batches_together(rules, whole, monkeypatch):
    """Neighbouring sub-blocks of R share the products of a batch; the K nearest are those of all pairs, ties included."""
    rng = np.random.default_rng(3)
    x = np.round(rng.normal(0, 40, (4352, 16)))
    x[100:200] = x[300:400]
    x = x if whole else x + 0.1

    def block(rows):
        starts = sub_blocks(len(rows), 32)
        return Block(rows, x[rows], x[rows], starts, *mbr_boxes(x[rows], starts))

    met, offer = [], Candidates.offer
    monkeypatch.setattr(Candidates, "offer", lambda self, rows, *rest: met.append(len(rows)) or offer(self, rows, *rest))
    r, state, count = block(np.arange(256)), Candidates(256, 5), dict.fromkeys(COUNTERS, 0)
    for first in (0, 2176):
        join_blocks(r, block(np.arange(first, first + 2176)), state, rules, L2, count)
    dist = np.stack([L2.exact(x[i][None].repeat(len(x), 0), x) for i in range(256)])
    if rules.exclude_self:
        dist[np.arange(256), np.arange(256)] = np.inf
    want = [np.lexsort((np.arange(len(x)), d))[:5] for d in dist]
    assert (state.ids == np.array(want)).all() and (state.dist == np.take_along_axis(dist, np.array(want), 1)).all()
    assert len(met) < 24 and count["n_dist"] == count["n_drop_bound"] + count["n_drop_exact"] + count["n_full"]


@pytest.mark.parametrize("far", [0.0, 1e7, 1e25])
def test_rejecting_products_are_single_and_lose_nothing(far, monkeypatch):
    """Products that only reject are in single precision about the middle of a tile, the K nearest are exact far from the origin too; candidates wait for others."""
    from gridknn import kernel

    rng = np.random.default_rng(5)
    x = np.round(rng.normal(0, 300, (16384, 10))) * max(1.0, far / 1e7) + far
    x[500:700] = x[300:500]
    kinds, met, matmul, offer = set(), [], np.matmul, Candidates.offer
    monkeypatch.setattr(kernel.np, "matmul", lambda a, b, **kw: kinds.add(a.dtype.name) or matmul(a, b, **kw))
    monkeypatch.setattr(Candidates, "offer", lambda self, rows, *rest: met.append(len(rows)) or offer(self, rows, *rest))

    def block(rows):
        starts = sub_blocks(len(rows), 64)
        return Block(rows, x[rows], x[rows], starts, *mbr_boxes(x[rows], starts))

    state, count = Candidates(512, 20), dict.fromkeys(COUNTERS, 0)
    join_blocks(block(np.arange(512)), block(np.arange(len(x))), state, Rules(), L2, count)
    for i in range(0, 512, 7):
        dist = L2.exact(x[i][None].repeat(len(x), 0), x)
        want = np.lexsort((np.arange(len(x)), dist))[:20]
        assert (state.ids[i] == want).all() and (state.dist[i] == dist[want]).all()
    assert kinds == ({"float32"} if far < 1e20 else set()) and len(met) < 12


def test_sub_blocks_are_bounded_only_where_boxes_part(monkeypatch):
    """Behind the leading axes only the few boxes that end before others begin cost anything when sub-blocks are bounded."""
    from gridknn import kernel

    rng = np.random.default_rng(7)
    x = np.round(rng.normal(0, 100, (3000, 64)))
    x = x[np.argsort(x[:, 0])]
    x[:18] = np.repeat(x[[0, 6, 12]], 6, 0)

    def block(rows):
        starts = sub_blocks(len(rows), 6)
        lo, hi, alpha = mbr_boxes(x[rows], starts)
        lo[3:, 2:], hi[3:, 2:] = x.min(0)[2:], x.max(0)[2:]
        return Block(rows, x[rows], x[rows], starts, lo, hi, alpha)

    class Counted:
        def __getattr__(self, name):
            return getattr(np, name)

        def maximum(self, a, *rest, **kw):
            sizes.append(np.size(a) if np.ndim(a) == 2 else 0)
            return np.maximum(a, *rest, **kw)

    sizes = []
    Counted.maximum.reduceat, Counted.maximum.accumulate = np.maximum.reduceat, np.maximum.accumulate
    monkeypatch.setattr(kernel, "np", Counted())
    state, count = Candidates(600, 5), dict.fromkeys(COUNTERS, 0)
    join_blocks(block(np.arange(600)), block(np.arange(3000)), state, Rules(), L2, count)
    assert sum(sizes) < 10 * 2 * 100 * 500
    for i in range(0, 600, 40):
        dist = L2.exact(x[i][None].repeat(len(x), 0), x)
        assert (state.ids[i] == np.lexsort((np.arange(len(x)), dist))[:5]).all()
