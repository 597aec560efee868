"""Every method, variant and switch gives the rows of brute force."""

import math

import numpy as np
import pytest

from gridknn.config import GridConfig, PagedIndexConfig
from gridknn.functions.metric import Metric
from gridknn.operators import join
from gridknn.operators.join import knn_join, self_knn_join
from gridknn.report import RunReport


def clustered(n, d, seed, integers=True):
    rng = np.random.default_rng(seed)
    x = rng.integers(0, 200, (5, d))[rng.integers(0, 5, n)] + rng.normal(0, 12, (n, d))
    return np.floor(x) if integers else x


def frame(spark, x, first=0):
    return spark.createDataFrame([(first + i, v.tolist()) for i, v in enumerate(x)], "id bigint, vec array<double>")


def brute(r, s, k, p=2, exclude=False, first=1000, eps=math.inf):
    m, out = Metric(p), []
    for i, a in enumerate(r):
        dist = m.exact(np.broadcast_to(a, s.shape), s)
        order = [j for j in np.lexsort((np.arange(len(s)), dist)) if not (exclude and j == i) and dist[j] <= eps]
        out += [(i, first + int(j), float(dist[j]), n + 1) for n, j in enumerate(order[:k])]
    return sorted(out)


def rows(df):
    return sorted(tuple(r) for r in df.select("r_id", "s_id", "dist", "rank").collect())


@pytest.fixture(scope="module")
def data(spark):
    r, s = clustered(150, 6, 1), clustered(220, 6, 2)
    s[:10] = r[:10]
    s[10:20] = r[:10]  # ties at distance zero
    return r, s, frame(spark, r).cache(), frame(spark, s, 1000).cache()


SMALL = GridConfig(rows_per_block=40, sub_block=8, segments=8)
CONFIGS = {
    "default": GridConfig(), "small": SMALL, "equidepth": SMALL.but(grid="equidepth"), "percentile": SMALL.but(grid="equidepth", cut_source="percentile"), "norotation": SMALL.but(rotation="none"),
    "nosort": SMALL.but(order="natural"), "noschedule": SMALL.but(schedule=False), "norule1": SMALL.but(rule1=False), "norule2": SMALL.but(rule2=False), "nosub": SMALL.but(sub_block=1 << 20),
    "noreduced": SMALL.but(reduced=False), "mbr": SMALL.but(box="mbr", static_theta=True), "split": SMALL.but(blocks_per_task=1, seed_blocks=1), "keyaxes": SMALL.but(key_axes=2), "unit": SMALL.but(unit_boxes=True),
    "pyramid": SMALL.but(max_boxes=2), "runs": SMALL.but(r_rows=90), "waves": SMALL.but(waves=4, seed_blocks=1, blocks_per_task=2), "waves_runs": SMALL.but(waves=3, seed_blocks=1, r_rows=80, max_boxes=2), "wide": SMALL.but(segments=300), "sampled": SMALL.but(sample=0.5), "pointrule": SMALL.but(rule1_form="point"),
}


@pytest.mark.parametrize("name", CONFIGS)
def test_switches_keep_the_result(data, name, monkeypatch):
    r, s, dr, ds = data
    if name in ("waves", "waves_runs", "split"):
        monkeypatch.setattr(join, "ONE_WAVE_BYTES", 0)
    assert rows(knn_join(dr, ds, 4, config=CONFIGS[name])) == brute(r, s, 4)


@pytest.mark.parametrize("method", ["brute", "grid_sql", "block_nlj", "paged_index", "rtree", "broadcast", "index_nlj"])
def test_methods(data, method):
    r, s, dr, ds = data
    config = PagedIndexConfig(page_rows=40, bucket_rows=8) if method in ("paged_index", "rtree", "index_nlj") else SMALL if method == "block_nlj" else None
    assert rows(knn_join(dr, ds, 4, method=method, config=config)) == brute(r, s, 4)


def test_packings_and_traversals(data):
    r, s, dr, ds = data
    want = brute(r, s, 3)
    assert rows(knn_join(dr, ds, 3, method="paged_index", config=PagedIndexConfig(40, 8, "str"))) == want
    assert rows(knn_join(dr, ds, 3, method="index_nlj", traversal="depth_first", config=PagedIndexConfig(40, 8, "str"))) == want


@pytest.mark.parametrize("p", [1, 3, math.inf])
@pytest.mark.parametrize("method", ["grid", "paged_index", "grid_sql", "broadcast"])
def test_metrics(data, p, method):
    r, s, dr, ds = data
    config = {"grid": SMALL, "paged_index": PagedIndexConfig(40, 8)}.get(method)
    got, want = rows(knn_join(dr, ds, 3, metric=p, method=method, config=config)), brute(r, s, 3, p)
    assert [(a, b, n) for a, b, _, n in got] == [(a, b, n) for a, b, _, n in want]
    assert np.allclose([x[2] for x in got], [x[2] for x in want])


@pytest.mark.parametrize("max_boxes", [2, 100_000])
def test_range_joins_on_both_sides_of_the_box_limit(data, max_boxes):
    from gridknn.baselines.range_join import closest_pairs, range_join, with_neighbour, without_neighbour

    r, s, dr, ds = data
    dist = ((r[:, None] - s[None]) ** 2).sum(-1)
    eps = float(np.quantile(dist, 0.05))
    want = sorted((int(i), 1000 + int(j), float(dist[i, j])) for i, j in zip(*np.nonzero(dist <= eps)))
    config = SMALL.but(max_boxes=max_boxes)
    assert sorted(tuple(x) for x in range_join(dr, ds, eps, config=config).collect()) == want
    near = {i for i, _, _ in want}
    low = float(np.quantile(dist.min(1), 0.5))
    close = set(np.flatnonzero(dist.min(1) <= low).tolist())
    assert {x.id for x in with_neighbour(dr, ds, low, config=config).collect()} == close and near
    assert {x.id for x in without_neighbour(dr, ds, low, config=config).collect()} == set(range(len(r))) - close
    pairs = sorted((float(dist[i, j]), i, 1000 + j) for i in range(len(r)) for j in range(len(s)))[:15]
    assert [(x.dist, x.r_id, x.s_id) for x in closest_pairs(dr, ds, 15, config=config).collect()] == pairs


def test_the_plain_loop_compares_all_on_both_sides_of_the_box_limit(data):
    r, s, dr, ds = data
    for max_boxes in (2, 100_000):
        report = RunReport()
        assert rows(knn_join(dr, ds, 4, method="block_nlj", config=SMALL.but(max_boxes=max_boxes), report=report)) == brute(r, s, 4)
        assert report.dist_selectivity == 1 == report.block_selectivity and report.counts["n_terms"] == len(r) * len(s) * 6


def test_too_many_bytes_are_refused(data):
    with pytest.raises(ValueError):
        knn_join(data[2], data[3], 4, config=SMALL.but(max_bytes=100))


def test_principal_axes_need_the_euclidean_metric(data):
    with pytest.raises(ValueError):
        knn_join(data[2], data[3], 1, metric=1, config=GridConfig(rotation="pca"))


def test_self_join_root_nest_cap(spark, data):
    r, _, dr, _ = data
    assert rows(self_knn_join(dr, 3, exclude_self=True, config=SMALL)) == brute(r, r, 3, exclude=True, first=0)
    assert rows(self_knn_join(dr, 3, config=SMALL)) == brute(r, r, 3, first=0)
    capped = rows(self_knn_join(dr, 5, config=SMALL, max_dist=20, root=True))
    assert [(a, b, n) for a, b, _, n in capped] == [(a, b, n) for a, b, _, n in brute(r, r, 5, first=0, eps=400)]
    nest = {x.r_id: [(y.s_id, y.rank) for y in x.neighbours] for x in self_knn_join(dr, 2, nest=True, config=SMALL).collect()}
    assert nest[3] == sorted(((b, n) for a, b, _, n in brute(r, r, 2, first=0) if a == 3), key=lambda x: x[1])


def test_within_groups(spark):
    r, s = clustered(60, 3, 5), clustered(90, 3, 6)
    dr = spark.createDataFrame([(i, v.tolist(), i % 4) for i, v in enumerate(r)], "id bigint, vec array<double>, g int")
    ds = spark.createDataFrame([(1000 + i, v.tolist(), i % 3) for i, v in enumerate(s)], "id bigint, vec array<double>, g int")
    want = []
    for i, a in enumerate(r):
        mine = [j for j in range(len(s)) if j % 3 == i % 4]
        near = sorted((float(((a - s[j]) ** 2).sum()), 1000 + j) for j in mine)[:3]
        want += [(i, j, d, n + 1) for n, (d, j) in enumerate(near)]
    for method in ("grid", "brute", "grid_sql", "paged_index"):
        config = {"grid": SMALL, "paged_index": PagedIndexConfig(20, 8)}.get(method)
        assert rows(knn_join(dr, ds, 3, within=["g"], method=method, config=config)) == sorted(want), method


@pytest.mark.parametrize("method", ["grid", "block_nlj", "paged_index", "brute", "grid_sql", "broadcast", "index_nlj"])
def test_edges(spark, method):
    one, none = frame(spark, np.zeros((7, 1))), frame(spark, np.zeros((0, 1)))
    assert len(rows(knn_join(one, one, 10, method=method))) == 49  # K above |S|; all points equal; no extent
    assert rows(knn_join(one, none, 2, method=method)) == [] == rows(knn_join(none, one, 2, method=method))
    assert [(a, b) for a, b, _, _ in rows(knn_join(one, one, 1, method=method))] == [(i, 0) for i in range(7)]


def test_invalid_rows(spark):
    bad = spark.createDataFrame([(1, [1.0, 2.0]), (2, None), (3, [1.0, float("nan")])], "id bigint, vec array<double>")
    with pytest.raises(ValueError):
        knn_join(bad, bad, 1)
    assert rows(knn_join(bad, bad, 1, on_invalid="drop")) == [(1, 1, 0.0, 1)]
    uneven = spark.createDataFrame([(1, [1.0, 2.0]), (2, [1.0])], "id bigint, vec array<double>")
    with pytest.raises(ValueError):
        knn_join(uneven, uneven, 1)
    with pytest.raises(ValueError):
        knn_join(uneven, uneven, 0)


def test_counters(spark):
    x = clustered(900, 8, 9)
    df = frame(spark, x)
    grid, nlj = RunReport(), RunReport()
    a = rows(self_knn_join(df, 5, config=SMALL.but(rows_per_block=128, sub_block=16), report=grid))
    b = rows(self_knn_join(df, 5, method="block_nlj", config=SMALL.but(rows_per_block=128), report=nlj))
    assert a == b
    assert nlj.dist_selectivity == 1 == nlj.block_selectivity
    assert grid.dist_selectivity < 0.9
    c = grid.counts
    assert c["n_dist"] == c["n_drop_bound"] + c["n_drop_exact"] + c["n_full"]
    assert c["n_terms"] < c["n_dist"] * 8


def test_prepared_sets_are_kept(spark, data, tmp_path):
    from gridknn.operators.join import join_prepared, prepare_pair, rules_for
    from gridknn.ordering import PreparedSet
    from gridknn.points import points

    r, s, dr, ds = data
    (pr, n_r, d), (ps, n_s, _) = points(dr), points(ds)
    a, b = prepare_pair(pr, ps, n_r, n_s, d, Metric(2), "grid", SMALL, False, [], RunReport())
    b.save(str(tmp_path / "s"))
    again = PreparedSet.load(spark, str(tmp_path / "s"))
    assert rows(join_prepared(a, again, 4, Metric(2), rules_for("grid", SMALL, a.layout, False), SMALL, math.inf, RunReport())) == brute(r, s, 4)


def test_all_lines_and_all_k_are_registered(spark, tmp_path):
    import inspect

    from gridknn.workloads import catalog, experiments

    for name in ("w04_k_images", "w05_k_star"):
        assert name in catalog.queries() and name in catalog.oracles()
        assert inspect.signature(experiments.WORKLOADS[name]).parameters["ks"].default == (5, 10, 20, 30, 40, 50)
    rng = np.random.default_rng(5)
    keys = [(int(i // 3), int(i % 3), int(rng.integers(9)), int(rng.integers(5))) for i in range(150)]
    rows = [(*k, float(rng.integers(1, 51)), float(rng.integers(90_000, 9_000_000)) / 100, int(rng.integers(11)) / 100, int(rng.integers(9)) / 100) for k in keys]
    lines = spark.createDataFrame(rows, "l_orderkey bigint, l_linenumber int, l_partkey bigint, l_suppkey bigint, l_quantity double, l_extendedprice double, l_discount double, l_tax double")
    lines.repartition(5).write.parquet(str(tmp_path / "lineitem.parquet"))
    got: dict = {}
    for r in sorted(catalog.queries()["selfknn_star4"](spark, str(tmp_path)).collect(), key=lambda r: r["rank"]):
        got.setdefault(r.r_id, []).append((r.dist, r.s_id))
    x = np.array([[np.floor(q * 200), np.floor(p / 10), np.floor(d * 100_000 + 0.5), np.floor(t * 100_000 + 0.5)] for *_, q, p, d, t in rows]).astype(np.int64)
    base = min(got)
    assert {k - base: v for k, v in got.items()} == {i: sorted((int(((x[i] - x[j]) ** 2).sum()), j + base) for j in range(150))[:10] for i in range(150)}
