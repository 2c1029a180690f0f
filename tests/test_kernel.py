"""Kernels, graph and eigenpairs against literal numpy forms."""

import numpy as np
import pytest

from multiproto.operators import baselines, blockeigen, engine, kernel, projection, protograph, seeding
from multiproto.operators.kernel import State
from multiproto.operators.points import LocalPoints


def cloud(n=300, d=6, seed=0, groups=3):
    rng = np.random.default_rng(seed)
    return np.concatenate([rng.normal(3 * g, 1, (n // groups, d)) for g in range(groups)])


def linked(x, a, l=5, beta=0.0):  # noqa: E741
    p = LocalPoints(np.arange(len(x)), x)
    s = State(a)
    g, _ = p.links(s, l, False, "bound", 0)
    return p, s, g


def full_links(p, m):
    w = np.zeros((p.n, m))
    np.put_along_axis(w, p.last.protos, p.last.weights, 1)
    return w


def test_hand_checked_line():
    x, a = np.array([[0.0], [1], [2], [10], [11], [12]]), np.array([[0.5], [1.5], [10.5], [11.5]])
    p, s, g = linked(x, a, l=2)
    assert np.allclose(p.last.weights[0], [0.504587, 0.495413], atol=1e-6) and np.allclose(p.last.weights[2][np.argsort(p.last.protos[2])], [0.492958, 0.507042], atol=1e-6)
    assert g.alpha == pytest.approx(90.0)
    assert np.allclose(g.mass, [1.497545, 1.502455, 1.502455, 1.497545], atol=1e-6)
    m = g.affinity()
    assert np.allclose(m[:2, :2], [[0.499227, 0.499954], [0.499954, 0.500864]], atol=1e-6) and np.allclose(m[:2, 2:], 0)
    comp = protograph.components(g)
    assert comp.tolist() == [0, 0, 1, 1] and np.allclose(protograph.sizes(g.mass, comp), [3, 3])
    assert blockeigen.bound(float(np.trace(m[:2, :2])), [1.0]) == pytest.approx(0.000092, abs=1e-6)
    assert kernel.head_sq(np.array([0]), comp, np.array([3.0, 3.0]))[0].tolist() == pytest.approx([0, 0, 1 / 3, 1 / 3])
    assert np.allclose(p.recenter(a).ravel(), [0.992234, 1.007740, 10.992260, 11.007766], atol=1e-5)


def test_link_rows_and_masses():
    x = cloud()
    p, _, g = linked(x, x[::15])
    assert np.allclose(p.last.weights.sum(1), 1) and (p.last.weights >= 0).all()
    assert g.mass.sum() == pytest.approx(len(x))


def test_affinity_is_the_gram_of_scaled_links():
    x = cloud()
    p, _, g = linked(x, x[::15])
    s = full_links(p, len(g.mass)) / np.sqrt(np.maximum(g.mass, 1e-300))
    m = g.affinity()
    assert np.allclose(m, s.T @ s)
    values = np.linalg.eigvalsh(m)
    assert values.min() > -1e-10 and values.max() < 1 + 1e-10
    assert np.allclose(np.sort(values)[::-1], np.linalg.svd(s, compute_uv=False) ** 2, atol=1e-10)
    assert (values > 1 - 1e-9).sum() == protograph.components(g).max() + 1
    root = np.sqrt(g.mass)
    assert np.allclose(m @ root, root)


@pytest.mark.parametrize("c", [2, 5, 9])
def test_bounded_pairs_equal_a_full_solver(c):
    x = cloud(groups=2)
    _, _, g = linked(x, x[::12])
    comp = protograph.components(g)
    parts = protograph.blocks(g, comp)
    a, calls, _ = blockeigen.leading_pairs(parts, g.mass, c, tol=1e-9)
    b, _, _ = blockeigen.leading_pairs(parts, g.mass, c, mode="lapack")
    n, naive, _ = blockeigen.leading_pairs(parts, g.mass, c, tol=1e-9, mode="naive")
    top = max(c, len(parts))
    assert np.allclose([p.value for p in a[:top]], [p.value for p in b[:top]], atol=1e-6)
    assert calls <= naive and (calls == 0 if len(parts) >= c else calls >= c - len(parts))


def test_bound_is_never_below_the_next_value():
    x = cloud(groups=1)
    _, _, g = linked(x, x[::10])
    for part in protograph.blocks(g, protograph.components(g)):
        v = np.sort(np.linalg.eigvalsh(part.matrix))[::-1]
        for j in range(1, len(v)):
            assert blockeigen.bound(float(v.sum()), v[:j].tolist()) >= v[j] - 1e-9


@pytest.mark.parametrize("c", [2, 6])
def test_skipped_spectral_distance_equals_the_literal_one(c):
    x = cloud(groups=2)
    p, s, g = linked(x, x[::12])
    ncomp, _, _ = engine.spectral_step(s, g, c, 1e-10, "lapack", True, 0)
    short = kernel.spectral_sq(s, (p.last.protos, p.last.weights), kernel.Counters())
    f = full_links(p, len(g.mass)) / np.sqrt(np.maximum(g.mass, 1e-300))
    u, v, vt = np.linalg.svd(f, full_matrices=False)
    keep = max(c, ncomp)
    rows = np.sqrt(0.5) * vt[:keep].T / np.sqrt(g.mass)[:, None]
    points = np.sqrt(0.5) * u[:, :keep]
    literal = ((points[:, None] - rows[None]) ** 2).sum(2)
    assert np.allclose(short, literal, atol=1e-6)


def test_lower_bound_and_small_norms():
    rng = np.random.default_rng(1)
    for scale in (1.0, 0.05):
        x, a = scale * rng.normal(size=(200, 8)), scale * rng.normal(size=(20, 8))
        b = projection.basis(a, 3)
        assert np.allclose(b.T @ b, np.eye(3), atol=1e-10)
        xp, xr = projection.project(x, b)
        assert (projection.lower_bound(xp, xr, *projection.project(a, b)) <= ((x[:, None] - a[None]) ** 2).sum(2) + 1e-9).all()


@pytest.mark.parametrize("scan,chunk", [("bound", 0), ("bound", 1), ("index", 0)])
def test_pruned_links_equal_unpruned(scan, chunk):
    x = np.concatenate([cloud(), cloud()[:50]])  # ties
    a = np.concatenate([x[::15], x[:3]])
    s, t = State(a, projection.basis(a, 2)), State(a)
    s.project()
    got, ref = kernel.links_batch(x, s, 5, scan=scan, chunk=chunk), kernel.links_batch(x, t, 5, prune=False)
    assert (got.protos == ref.protos).all() and np.allclose(got.weights, ref.weights)
    assert got.counters.exact_pairs <= len(x) * len(a) == ref.counters.exact_pairs


def test_ascending_scan_is_the_least():
    x = cloud()
    a = x[::15]
    s = State(a, projection.basis(a, 2))
    s.project()
    n = lambda **o: kernel.links_batch(x, s, 5, **o).counters.exact_pairs
    assert n(scan="bound", chunk=1) <= n(scan="index")


def test_weights_solve_the_row_problem():
    d = np.array([[0.2, 0.5, 0.9, 1.4, 2.0, 3.1]])
    w = kernel.link_weights(d, 5)[0]
    alpha = (5 / 2 * d[0, 5] - d[0, :5].sum() / 2)
    grad = d[0, :5] + 2 * alpha * w
    assert np.allclose(grad, grad[0]) and d[0, 5] >= grad[0] - 1e-12  # equal on the support, no less outside


def test_ties_and_duplicates():
    x = np.ones((20, 3))
    a = np.ones((7, 3))
    got = kernel.links_batch(x, State(a), 5, prune=False)
    assert np.allclose(got.weights, 0.2) and got.protos[0].tolist() == [0, 1, 2, 3, 4]
    with pytest.raises(ValueError):
        kernel.links_batch(x, State(a[:5]), 5, prune=False)


def test_recentring_does_not_raise_the_fit_term():
    x = cloud()
    p, s, _ = linked(x, x[::15] + 0.1)
    cost = lambda a: (p.last.weights * kernel.direct(x, a, np.repeat(np.arange(len(x)), 5), p.last.protos.ravel()).reshape(-1, 5)).sum()
    assert cost(p.recenter(s.a)) <= cost(s.a) + 1e-9


def test_dormant_prototype_stays():
    x = cloud()
    a = np.concatenate([x[::15], np.full((1, 6), 1e3)])
    p, s, g = linked(x, a)
    assert protograph.components(g)[-1] == -1 and (p.recenter(a)[-1] == 1e3).all()


def test_seeding():
    x, ids = cloud(), np.arange(300)
    b = projection.basis(x[:20], 2)
    s, t = seeding.proportional(ids, x, 12, 7, b), seeding.proportional(ids, x, 12, 7, bound=False)
    assert s.at == t.at and len(set(s.at)) == 12 and all(i <= j for i, j in zip(s.exact, t.exact))
    grown = seeding.proportional(ids, x, None, 7, b, least=4)
    assert grown.owned == 1 and len(grown.at) >= 4
    flat = seeding.proportional(ids, np.ones((300, 2)), 5, 7)
    assert flat.exhausted and len(flat.at) == 1


def test_race_is_proportional():
    x, ids = np.array([[0.0], [1], [2]]), np.arange(3)
    hits = np.zeros(3)
    for seed in range(3000):
        s = seeding.proportional(ids, x, 2, seed)
        if s.at[0] == 0:
            hits[s.at[1]] += 1
    assert hits[0] == 0 and hits[2] / hits.sum() == pytest.approx(0.8, abs=0.04)


def test_beta_schedule_and_defaults():
    assert engine.next_beta(1.0, 1, 3) == 2 and engine.next_beta(1.0, 5, 3) == 0.5 and engine.next_beta(1.0, 3, 3) == 1
    sets = {(1854, 10): 136, (4177, 28): 341, (70000, 10): 836, (100968, 8): 898, (263256, 10): 1622, (270912, 49): 3643, (581012, 7): 2016, (1025010, 10): 3201}
    assert all(engine.defaults(n, 8, k)["m"] == m for (n, k), m in sets.items())


@pytest.mark.parametrize("seed", [0, 1])
def test_block_equals_dense_in_each_pass(seed):
    x = cloud(seed=seed, d=4) * 0.8
    ids = np.arange(len(x))
    a = engine.fit((ids, x), 3, keep_partitions=True, max_outer=3)
    b = baselines.dense((ids, x), 3, keep_partitions=True, max_outer=3)
    from multiproto.functions.measures import same_partition_arrays as same

    assert len(a.partitions) == len(b.partitions) and all(same(p, q) for p, q in zip(a.partitions, b.partitions))
    for options in ({"skip": False}, {"prune": False}, {"eigen": "naive"}, {"scan": "index"}):
        assert same(a.labels, engine.fit((ids, x), 3, max_outer=3, **options).labels)


def test_sketch_of_full_width_is_dense():
    x = cloud(d=4)
    ids = np.arange(len(x))
    from multiproto.functions.measures import same_partition_arrays as same

    assert same(baselines.sketched((ids, x), 3, oversample=1000, max_outer=2).labels, baselines.dense((ids, x), 3, tied="truncate", max_outer=2).labels)


def test_refusals():
    x = cloud()
    with pytest.raises(ValueError):
        engine.fit((np.arange(300), x), 3, m=4)
    with pytest.raises(ValueError):
        engine.fit((np.arange(300), x), 10, m=8)


def test_outliers_and_dbscan():
    x = np.concatenate([cloud(300, 2, groups=2), [[50.0, 50], [-60, 10]]])
    pts = LocalPoints(np.arange(len(x)), x)
    from multiproto.operators import outliers

    got = outliers.detect(pts, 2)
    assert got.flags.sum() == got.count and 0 < got.theta
    d = baselines.dbscan((np.arange(len(x)), x))
    assert (d.labels[-2:] == -1).all()


def test_arcs_need_many_prototypes():
    p = np.arange(2000)
    t, ang = p % 2, np.pi * (p // 2 + 0.5) / 1000
    j, k = ((7919 * p) % 1000) / 1000 - 0.5, ((104729 * p) % 1000) / 1000 - 0.5
    x = np.stack([np.where(t == 0, np.cos(ang), 1 - np.cos(ang)) + 0.2 * j, np.where(t == 0, np.sin(ang), 0.5 - np.sin(ang)) + 0.2 * k], 1)
    from multiproto.functions.measures import purity_arrays

    assert purity_arrays(t, engine.fit((p, x), 2).labels) == 1 and purity_arrays(t, baselines.kmeans((p, x), 2).labels) < 0.95


@pytest.mark.parametrize("m", [7, 300, 701])
def test_lowest_holds_the_smallest_values(m):
    rng = np.random.default_rng(m)
    for dist in (rng.normal(size=(50, m)), rng.integers(0, 4, size=(50, m)).astype(float)):
        got = kernel.lowest(dist, 6)
        assert all(len(set(g)) == 6 for g in got.tolist())
        assert (np.sort(np.take_along_axis(dist, got, 1), 1) == np.sort(dist, 1)[:, :6]).all()


def test_a_pass_in_threads_gives_the_links_of_one_thread(monkeypatch):
    import threading

    from multiproto.operators import points
    from multiproto.plans import planner

    x = np.random.default_rng(3).normal(size=(3000, 5))
    seen, links = set(), kernel.links_batch

    def spy(*a, **o):
        seen.add(threading.get_ident())
        return links(*a, **o)

    monkeypatch.setattr(points.kernel, "links_batch", spy)
    monkeypatch.setattr(points, "PAIRS", 1 << 12)
    found = []
    for threads in (1, 4):
        seen.clear()
        monkeypatch.setattr(planner, "threads", lambda n=threads: n)
        pts = points.LocalPoints(np.arange(len(x)), x, batch=128)
        res = engine.fit(pts, 3, max_outer=1, max_inner=4, prune=False)
        found.append((res.labels.tolist(), pts.last.protos.tolist(), pts.last.weights.tolist()))
        assert threading.get_ident() not in seen
    assert found[0] == found[1]


@pytest.mark.parametrize("whole", [False, True])
def test_screened_links_equal_those_of_all_pairs(whole):
    """With and without the lists of nearest prototypes, ties included; where the penalty is large the lists do not do."""
    x, a = np.random.default_rng(7).normal(size=(300, 6)) * 4, np.random.default_rng(8).normal(size=(1600, 6)) * 4
    if whole:
        x, a = np.round(x), np.round(a)
    state = State(a)
    first = kernel.links_batch(x, state, 5, prune=False)
    near = kernel.Screen(state).lists(x)
    graph = protograph.Graph(*protograph.reduce_batch(first.protos, first.weights, 1600), 1.0, 300)
    more = int(protograph.components(graph).max()) + 4
    for k, beta in ((1, 0.0), (1, 1e2), (more, 1e2), (more, 1e8)):
        prev = (first.protos, first.weights) if beta else None
        if beta:
            engine.spectral_step(state, graph, k, 1e-5, "bounded", True, 0)
        state.beta = beta
        screen = kernel.Screen(state)
        assert screen.fits(5)
        want = kernel.links_batch(x, state, 5, prev, prune=False)
        for lists in (None, near):
            got = screen.links(x, 5, prev, lists)
            assert (got.protos == want.protos).all()
            assert np.allclose(got.weights, want.weights) and np.allclose(got.d_next, want.d_next)
            if lists and not beta:  # the lists are all that is needed
                assert got.counters.exact_pairs < 0.05 * 300 * 1600


def test_large_blocks_are_held_by_their_entries(monkeypatch):
    x, a = np.random.default_rng(1).normal(size=(2000, 4)), np.random.default_rng(2).normal(size=(500, 4))
    got = kernel.links_batch(x, State(a), 5, prune=False)
    graph = protograph.Graph(*protograph.reduce_batch(got.protos, got.weights, 500), 1.0, 2000)
    comp = protograph.components(graph)
    whole = protograph.blocks(graph, comp)
    monkeypatch.setattr(protograph, "SPARSE", 8)
    monkeypatch.setattr(blockeigen, "SMALL_BLOCK", 8)
    sparse = protograph.blocks(graph, comp)
    assert isinstance(sparse[0].matrix, protograph.Sparse)
    assert np.allclose(np.asarray(sparse[0].matrix), whole[0].matrix) and np.isclose(sparse[0].matrix.trace(), np.trace(whole[0].matrix))
    want, _, _ = blockeigen.leading_pairs(whole, graph.mass, 6, mode="lapack")
    pairs, _, rounds = blockeigen.leading_pairs(sparse, graph.mass, 6)
    assert np.allclose([p.value for p in pairs], [p.value for p in want[:6]], atol=1e-9) and rounds < 1000
    assert all(abs(p.vector @ q.vector) > 1 - 1e-6 for p, q in zip(pairs, want) if p.block == q.block)


def test_copies_count_as_often_as_they_are():
    r = np.random.default_rng(3)
    protos, weights, times = r.integers(0, 9, (50, 3)), r.random((50, 3)), r.integers(1, 5, 50)
    one = protograph.reduce_batch(protos, weights, 9, times)
    all_ = protograph.reduce_batch(np.repeat(protos, times, 0), np.repeat(weights, times, 0), 9)
    assert all(np.allclose(p, q) for p, q in zip(one, all_))


@pytest.mark.parametrize("m", [64, 700])
@pytest.mark.parametrize("comps", [0, 3, 200])
def test_screened_links_are_the_links(m, comps):
    """Also with few prototypes, with more components than the product has columns for, and with whole rows (comps 0) in place of tails."""
    r = np.random.default_rng(m + comps)
    x = np.concatenate([r.normal(size=(500, 8)), r.normal(size=(500, 8)) + 4])
    s = State(x[r.permutation(len(x))[:m]] + 0.01)
    first = kernel.links_batch(x, s, 5, prune=False)
    s.beta, prev = 7.0, (first.protos, first.weights)
    if comps:
        s.comp, s.size = r.integers(0, comps, m), r.uniform(1, 50, comps)
        own = s.comp[first.protos]
        prev = np.where(own == own[:, :1], first.protos, first.protos[:, :1]), first.weights
    else:
        s.comp, s.size = np.zeros(m, int), np.ones(1)
        s.literal = r.normal(size=(m, 6)) * 0.3, np.linspace(1, 0.2, 6), np.ones(6, bool)
    screen = kernel.Screen(s)
    got, want = screen.links(x, 5, prev), kernel.links_batch(x, s, 5, prev, prune=False)
    assert screen.fits(5) and (got.protos == want.protos).all()
    assert np.allclose(got.weights, want.weights, atol=1e-12) and np.allclose(got.d_next, want.d_next)
    assert got.counters.exact_pairs == want.counters.exact_pairs
