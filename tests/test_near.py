"""Searches by boxes, and queries whose pairs do not pass through the driver."""

import numpy as np
import pytest

from multiproto import methods, relational
from multiproto.functions.measures import same_partition_arrays
from multiproto.operators import baselines, kernel, near
from multiproto.operators.points import LocalPoints


def test_boxes_find_what_all_pairs_give(monkeypatch):
    rng = np.random.default_rng(0)
    for d in (2, 8, 30):
        x = rng.normal(size=(600, d))
        x[50:60] = x[40:50]
        x[100:130] = 0.5
        full = ((x[:, None] - x[None]) ** 2).sum(2)
        most = float(np.quantile(full, 0.01))
        leaves = near.Leaves(x, 64)
        got, counts = np.empty((600, 5), np.int64), np.empty(600, np.int64)
        for i in range(len(leaves)):
            got[leaves.order[leaves.span(i)]] = leaves.knn(i, 5)[0]
            counts[leaves.order[leaves.span(i)]] = leaves.count(i, most)
        np.fill_diagonal(full, np.inf)
        assert (got == [np.lexsort((np.arange(600), v))[:5] for v in full]).all()
        assert (counts == (full <= most).sum(1) + 1).all()


@pytest.fixture
def bounded(monkeypatch):
    """The driver may not take all pairs of the 200 points at once; Spark's tasks are processes of their own."""
    screen = kernel.sq_l2

    def small(x, a):
        assert len(x) * len(a) < 10_000
        return screen(x, a)

    monkeypatch.setattr(kernel, "sq_l2", small)


def held(spark, name, refuse=()):
    import duckdb

    d = "/root/testdata/sf0.001"
    con = duckdb.connect()
    con.execute(f"CREATE VIEW part AS SELECT * FROM '{d}/part.parquet'")
    ref = con.execute((methods.SQL | relational.SQL)[name])
    names = [c[0] for c in ref.description]
    ours = (methods.Q | relational.Q)[name](spark, d).select(*names)
    assert sorted(map(str, map(tuple, ours.collect()))) == sorted(map(str, ref.fetchall()))
    return ours


def test_neighbour_graph(spark, bounded):
    held(spark, "knn_graph_points")


def test_neighbour_affinity(spark, bounded):
    held(spark, "knnmerge_affinity")


def test_radius(spark, bounded):
    held(spark, "dbscan_radius")


def test_core_points(spark, bounded):
    held(spark, "dbscan_core")


def test_density_labels(spark, bounded):
    held(spark, "dbscan_labels")


def test_head_distances_stay_in_spark(spark, monkeypatch):
    monkeypatch.delattr(kernel, "head_sq")
    held(spark, "head_distance")


def test_bounds_are_checked_in_spark(spark, monkeypatch):
    monkeypatch.delattr(LocalPoints, "collect")
    held(spark, "lower_bound_valid")


def test_radius_join_forms_no_pairs(spark):
    assert "Join" not in held(spark, "op_join_theta_radius")._jdf.queryExecution().toString()


def test_baselines_over_their_matrix_and_by_boxes(monkeypatch):
    rng = np.random.default_rng(0)
    x = np.concatenate([rng.normal(4 * g, 1, (100, 2)) for g in range(3)])
    points = np.arange(300), x
    small = [m(points, 3, max_outer=2) for m in (baselines.dense, baselines.sketched)]
    monkeypatch.setattr(baselines, "MOST_MATRIX", 10)
    monkeypatch.setattr(baselines, "MOST_QUADRATIC", 10)
    large = [m(points, 3, max_outer=2) for m in (baselines.dense, baselines.sketched)]
    assert all(same_partition_arrays(a.labels, b.labels) for a, b in zip(small, large))
    full = ((x[:, None] - x[None]) ** 2).sum(2)
    eps = float(np.median(np.sqrt(np.sort(full, 1)[:, 3])))
    core, label = baselines.density_labels(x, eps, 4)
    close = full <= eps * eps * (1 + 1e-12)
    want = np.where(core, np.arange(300), 300)
    for _ in range(300):
        want = np.minimum(want, np.where(core, np.where(close & core[None], want[None], 300).min(1), 300))
    assert (core == (close.sum(1) >= 4)).all() and baselines.dbscan_radius(x, 4) == pytest.approx(eps)
    assert (label == np.where(core, want, np.where(close & core[None], want[None], 300).min(1))).all()
    assert len(baselines.dbscan(points).labels) == len(baselines.knnmerge(points, 3).labels) == 300


def test_global_seeds_by_boxes(monkeypatch):
    rng = np.random.default_rng(1)
    for d in (1, 2, 3):
        x = np.concatenate([rng.normal(3 * g, 1 + g, (400, d)) for g in range(3)])
        monkeypatch.setattr(near, "PAIRS", 400_000 if d == 2 else 1_000_000)
        (a, i), (b, j) = baselines.global_seeds(x, 30), baselines.boxed_seeds(x, 30)
        assert i == j and (a == b).all() and len(i) == 29
    assert baselines.boxed_seeds(np.ones((300, 2)), 4)[1] == [] and baselines.boxed_seeds(np.array([[0.0], [2.0]]), 5)[1] == [0, 1]
    monkeypatch.setattr(baselines, "MOST_GLOBAL", 10)
    points = np.arange(len(x)), x
    assert len(baselines.globalmerge(points, 3).labels) == len(x)


@pytest.mark.parametrize("d", [1, 2, 3])
def test_closest_by_boxes(d):
    """Also with equal prototypes, of which the first one counts; rounds of Lloyd take no distances to all of them."""
    r = np.random.default_rng(d)
    x = r.normal(size=(3000, d))
    a = np.concatenate([x[:60], x[20:40], r.normal(size=(5, d)) + 9])
    want = ((x[:, None] - a[None]) ** 2).sum(2).argmin(1)
    assert (baselines._boxed_closest(near.Leaves(x), a) == want).all()
    with pytest.MonkeyPatch.context() as m:
        m.setattr(baselines, "_closest", lambda x, a: pytest.fail("all pairs"))
        moved, who = baselines._lloyd(x, a, 3)
    assert len(moved) == len(a) and (((x[:, None] - moved[None]) ** 2).sum(2).argmin(1) == who).all()
