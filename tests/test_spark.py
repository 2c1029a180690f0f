"""DataFrame forms, validation, measures and the SQL twins of a few queries."""

import numpy as np
import pytest

from multiproto import methods, workloads
from multiproto.functions import features, measures
from multiproto.operators import baselines, engine
from multiproto.operators.points import LocalPoints, SparkPoints, matrix, validate
from multiproto.plans import planner
from multiproto.sources import models


def frame(spark, x):
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, x array<double>")


def blobs(seed=0):
    rng = np.random.default_rng(seed)
    return np.concatenate([rng.normal(4 * g, 1, (80, 3)) for g in range(3)])


@pytest.mark.parametrize("parts", [1, 5])
def test_spark_passes_equal_local_ones(spark, tmp_path, parts):
    x = blobs()
    local = engine.fit((np.arange(len(x)), x), 3, max_outer=3)
    far = engine.fit(SparkPoints(frame(spark, x).repartition(parts), len(x), 3, str(tmp_path / "fit")), 3, max_outer=3)
    rows = {r.id: r.cluster for r in far.clusters(spark).collect()}
    assert measures.same_partition_arrays(local.labels, np.array([rows[i] for i in range(len(x))]))
    assert [t["ncomp"] for t in local.trace] == [t["ncomp"] for t in far.trace]
    again = {r.id: r.cluster for r in engine.assign(frame(spark, x), local).collect()}
    assert len(again) == len(x)


def test_validate(spark):
    ok = frame(spark, blobs())
    assert validate(ok) == (240, 3)
    for rows in ([(1, [1.0]), (1, [2.0])], [(1, [1.0]), (2, [1.0, 2.0])], [(None, [1.0])], [(1, None)], [(1, [float("nan")])]):
        with pytest.raises(ValueError):
            validate(spark.createDataFrame(rows, "id long, x array<double>"))


def test_measures(spark):
    df = spark.createDataFrame([("a", "x"), ("a", "x"), ("b", "x"), ("b", "y"), (None, "y")], "t string, p string")
    a = np.array(["a", "a", "b", "b"]), np.array(["x", "x", "x", "y"])
    assert measures.nmi(df, "t", "p").first()[0] == pytest.approx(measures.nmi_arrays(*a))
    assert measures.purity(df, "t", "p").first()[0] == pytest.approx(measures.purity_arrays(*a)) == 0.75
    assert measures.nmi_arrays(a[0], np.array([5, 5, 7, 7])) == pytest.approx(1) and measures.nmi_arrays(a[0], np.zeros(4)) == 0
    one = spark.createDataFrame([(1, 0), (2, 0), (3, 1)], "id long, cluster int")
    two = spark.createDataFrame([(1, 7), (2, 7), (3, 2)], "id long, cluster int")
    assert measures.same_partition(one, two).first()[0]


def test_features_and_planner(spark, sf):
    for name in ("arcs", "part", "events", "orders"):
        p = features.WORKLOADS[name][0](spark, sf)
        assert np.isfinite(matrix(p.select("x").toArrow().column("x"))).all()
    assert planner.choose_runtime(10**9, 64) == "spark" and "mode=sample" in planner.explain(2 * 10**11, 64, 10)


def test_workload_reads_long_texts_whole(spark, tmp_path):
    spark.createDataFrame([(1, "ab" * 2000, "en"), (2, "ab" * 2000 + "cd" * 3000, "en")], "doc_id long, text string, lang string").write.parquet(str(tmp_path / "documents.parquet"))
    a, b = [np.array(r.x) for r in features.documents(spark, str(tmp_path)).orderBy("id").collect()]
    assert np.abs(a - b).max() > 0.1


def test_table_fits_return_their_flag(spark, sf):
    out = workloads.queries()["fit_part"](spark, sf)
    assert out.columns == ["id", "cluster", "flag"]
    (flag,) = [r.flag for r in out.select("flag").distinct().collect()]
    assert flag in ("not_converged", "max_outer") or out.select("cluster").distinct().count() == 25


def test_models_and_traces(spark, sf, tmp_path):
    p = features.arcs(spark, sf)
    result = engine.fit(p.select("id", "x"), 2, seeding_kind="adaptive", prune=True)
    at = str(tmp_path / "model")
    models.save(result, spark, at)
    again = models.load(spark, at)
    assert again.params == result.params and again.flag == result.flag and again.trace == result.trace
    pairs = lambda r: sorted(tuple(x) for x in engine.assign(p.select("id", "x"), r).collect())
    assert (again.prototypes == result.prototypes).all() and pairs(again) == pairs(result)
    with pytest.raises(ValueError, match="holds no points"):
        again.clusters(spark)
    with pytest.raises(Exception, match="PATH_ALREADY_EXISTS"):
        models.save(result, spark, at)
    for _ in range(2):
        models.write_trace(result, spark, str(tmp_path / "traces"))
    assert models.read_trace(spark, str(tmp_path / "traces")).count() == 2 * len(result.trace)


def test_entry(spark, sf):
    assert workloads.entry(spark, sf).count() == 200


KEYS = ["op_agg_cube", "op_join_asof", "op_lateral_topk", "link_weights", "affinity_pairs", "proto_components", "recenter", "seed_proportional", "nmi_value", "fit_arcs_adaptive", "model_reloaded"]


@pytest.mark.parametrize("key", KEYS)
def test_sql_twins(spark, key):
    import os

    import duckdb

    d = "/root/testdata/sf0.01"
    con = duckdb.connect()
    for t in os.listdir(d):
        con.execute(f"CREATE VIEW {t[:-8]} AS SELECT * FROM '{d}/{t}'")
    ref = con.execute(workloads.oracle_sql()[key])
    names = sorted(c[0] for c in ref.description)
    at = [[c[0] for c in ref.description].index(n) for n in names]
    theirs = sorted(str(tuple(row[i] for i in at)) for row in ref.fetchall())
    ours = workloads.queries()[key](spark, d)
    assert sorted(ours.columns) == names
    assert sorted(str(tuple(r)) for r in ours.select(*names).collect()) == theirs


def test_blocks_and_dense_are_compared_with_points_in_spark(spark, sf, monkeypatch):
    here = methods._equal_passes(spark, sf, "arcs")
    monkeypatch.setattr(planner, "LOCAL_VALUES", 10)
    assert methods._equal_passes(spark, sf, "arcs") == here and here[0] == here[1] > 1


def test_packed_points_equal_local_ones(spark, tmp_path):
    """Copies are packed into one point, lists are made, used and left after a recentring, and the fit is the local one."""
    from multiproto.operators import packed, points

    r = np.random.default_rng(5)
    x = np.repeat(np.concatenate([r.normal(size=(400, 3)), r.normal(size=(400, 3)) + 6]), 3, 0)
    ids = r.permutation(len(x)) * 7 + 3
    df = spark.createDataFrame(list(zip(ids.tolist(), x.tolist())), "id long, x array<double>").repartition(5)
    pts = packed.from_frame(df, len(x), 3, str(tmp_path))
    assert pts.blocks.count() < 100 and sum(len(packed.values(b, np.float64, 3)) for b in pts.blocks.select("x").toArrow().column("x")) == 800
    assert {(i, tuple(v)) for i, v in pts.df.collect()} == set(zip(ids.tolist(), map(tuple, x.tolist())))
    local = points.LocalPoints(ids, x)
    assert (pts.sample(1600, 4) == local.sample(1600, 4)).all()
    want = engine.fit(local, 2, m=1600, max_inner=4, max_outer=2)
    got = engine.fit(pts, 2, m=1600, max_inner=4, max_outer=2)
    assert got.flag == want.flag and len(got.trace) == len(want.trace)
    assert np.allclose(got.prototypes, want.prototypes) and np.allclose(got.mass, want.mass)
    labels = dict(got.clusters(spark).collect())
    assert measures.same_partition_arrays(np.array([labels[i] for i in want.ids.tolist()]), want.labels)
    assert sum(t["exact_pairs"] or 0 for t in got.trace) < 0.5 * sum(t["exact_pairs"] or 0 for t in want.trace)
    with pytest.raises(ValueError, match="repeated"):
        packed.from_frame(df.union(df.limit(1)), len(x) + 1, 3, str(tmp_path))


def test_links_count_in_what_the_driver_holds(spark, monkeypatch):
    """A set whose vectors alone are within the bound, but not its links, is fitted in Spark, without rows for the driver."""
    assert planner.choose_runtime(3_600_000, 10) == "local" and planner.choose_place(3_600_000, 10) == "spark"
    assert planner.choose_place(900_000, 14) == "local" and planner.choose_place(600_000, 28) == "local"
    x = blobs()
    monkeypatch.setattr(planner, "LOCAL_VALUES", 10 * len(x))
    monkeypatch.setattr(LocalPoints, "collect", lambda df: pytest.fail("collected"))
    got = engine.fit(frame(spark, x), 3, max_outer=3)
    want = engine.fit((np.arange(len(x)), x), 3, max_outer=3)
    rows = {r.id: r.cluster for r in got.clusters(spark).collect()}
    assert measures.same_partition_arrays(want.labels, np.array([rows[i] for i in range(len(x))]))


def test_fits_over_the_drivers_bound_run_in_spark(spark, sf, monkeypatch):
    """No method of exp_breakdown refuses a workload over the driver's bound, and a comparison of two fits does not fail there."""
    few = {"max_outer": 1, "max_inner": 2}
    ours = lambda res, t, sec: (res.labels, t, len(res.trace))
    here = methods._deal(spark, sf, [("arcs", m, few) for m in ("block", "sketched")], ours)
    monkeypatch.setattr(planner, "LOCAL_VALUES", 10)
    far = methods._deal(spark, sf, [("arcs", m, few) for m in ("block", "sketched", "seeded", "adaptive", "outlier", "dense")], ours)
    for (labels, truth, passes), got in zip(here, far):
        assert (got[1] == truth).all() and got[2] == passes and measures.same_partition_arrays(got[0], labels)
    assert all(len(f[0]) == len(f[1]) == 200 for f in far)
    with pytest.raises(baselines.TooLarge, match="dbscan of arcs"):
        methods._grid(spark, sf, ("arcs",), ("dbscan",), ours, "workload string, method string, n int", guarded=False)


def test_comparisons_take_workloads_over_the_drivers_bound(spark, sf, monkeypatch):
    monkeypatch.setattr(methods, "_WIDE", ("arcs",))
    monkeypatch.setattr(planner, "LOCAL_VALUES", 10)
    fit = baselines.METHODS["block"]
    monkeypatch.setitem(baselines.METHODS, "block", lambda p, k, **o: fit(p, k, max_outer=1, max_inner=2, **o))
    (row,) = workloads.queries()["exp_bound"](spark, sf).collect()
    assert row.workload == "arcs" and 0 < row.ours <= row.ablation
