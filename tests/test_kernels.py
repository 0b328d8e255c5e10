"""Numeric cores against definitions written out."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from kernrep.functions import elastic, spectral
from kernrep.functions.kernels import Kernel, check_gram, distance
from kernrep.functions.linalg import FrequentDirections, choose_k, eigh_down, inv_sqrt, uniform
from kernrep.operators import classify, cluster, kshape, landmarks, learned, measures, reductions, representation, sampling, search, tuner, visual

RNG = np.random.default_rng(0)


def walks(n, m, seed=1):
    return spectral.znorm(np.random.default_rng(seed).standard_normal((n, m)).cumsum(1))


def brute_ncc(x, y, length):
    m = len(x)
    a, b = np.zeros(length), np.zeros(length)
    a[:m], b[:m] = x, y
    return np.array([np.dot(np.roll(b, s), a) for s in range(length)]) / (np.linalg.norm(x) * np.linalg.norm(y))


@pytest.mark.parametrize("lags", ["pow2", "linear", "cyclic"])
@pytest.mark.parametrize("m", [1, 2, 3, 7, 16])
def test_kernel_is_the_sum_over_lags(lags, m):
    x = RNG.standard_normal((5, m))
    length = spectral.padded(m, lags)
    want = np.array([[np.exp(3 * (brute_ncc(a, b, length) - 1)).sum() for b in x] for a in x])
    want = want / np.sqrt(np.outer(np.diag(want), np.diag(want)))
    got = Kernel("shift", {"gamma": 3.0, "lags": lags}).gram(x)
    assert np.allclose(got, want, atol=1e-10)
    c = check_gram(got)
    assert c["least"] > -1e-10 and c["asymmetry"] < 1e-12 and c["largest"] <= 1 + 1e-12


def test_energy_cut_keeps_conjugate_pairs():
    x = walks(6, 50)
    s = spectral.spectra(x, energy=0.9)
    p, both = spectral.two_sided_power(np.fft.rfft(x, s.length), s.length)
    for r in range(6):
        q = s.bins[r]
        assert p[r, :q].sum() >= 0.45 * both[r] - 1e-9 > p[r, : q - 1].sum() - 2e-9
    whole = np.fft.irfft(s.f, s.length)  # a real signal by construction: the cut is symmetric
    assert np.isrealobj(whole) and np.allclose(np.fft.rfft(whole), s.f, atol=1e-9)
    k = Kernel("shift", {"gamma": 5.0, "energy": 0.9}).gram(x)
    assert np.linalg.eigvalsh(k)[0] > -1e-9 and np.allclose(np.diag(k), 1)


@settings(max_examples=25, deadline=None)
@given(st.integers(0, 15), st.floats(0.1, 10), st.floats(-5, 5))
def test_invariances(shift, scale, offset):
    x = np.random.default_rng(shift).standard_normal((2, 16))
    k = Kernel("shift", {"gamma": 4.0, "lags": "cyclic"})
    z = spectral.znorm(x)
    assert np.allclose(k.gram(z[:1], z[1:]), k.gram(np.roll(z[:1], shift, axis=1), z[1:]))
    assert np.allclose(spectral.znorm(x * scale + offset), z, atol=1e-6)


def test_constant_series_and_large_gamma():
    x = np.vstack([np.ones(8), np.zeros(8), RNG.standard_normal(8)])
    z = spectral.znorm(x)
    assert not z[:2].any()
    k = Kernel("shift", {"gamma": 200.0}).gram(z)
    assert np.isfinite(k).all() and np.allclose(np.diag(k), 1)


def test_shape_distance_and_alignment():
    x = np.zeros((1, 20))
    x[0, 3:6] = [1, 2, 1]
    y = np.roll(x, 5, axis=1)
    d, lag = spectral.shape_distance(spectral.spectra(x), spectral.spectra(y))
    assert d[0, 0] == pytest.approx(0) and lag[0, 0] == -5
    assert np.allclose(spectral.shifted(y, lag[0]), x)


def plain_dtw(a, b, w=10**9):
    d = np.full((len(a) + 1, len(b) + 1), np.inf)
    d[0, 0] = 0
    for i in range(1, len(a) + 1):
        for j in range(1, len(b) + 1):
            if abs(i - j) <= w:
                d[i, j] = (a[i - 1] - b[j - 1]) ** 2 + min(d[i - 1, j], d[i, j - 1], d[i - 1, j - 1])
    return np.sqrt(d[-1, -1])


def test_warping():
    x, y = RNG.standard_normal((9, 13)), RNG.standard_normal((9, 13))
    assert np.allclose(elastic.dtw(x, y), [plain_dtw(a, b) for a, b in zip(x, y)])
    assert np.allclose(elastic.dtw(x, y, 0.1), [plain_dtw(a, b, 2) for a, b in zip(x, y)])
    assert np.allclose(elastic.dtw(x, y, 0.0), np.linalg.norm(x - y, axis=1))
    assert np.allclose(elastic.dtw(x, y[:, :7]), [plain_dtw(a, b) for a, b in zip(x, y[:, :7])])


@pytest.mark.parametrize("name", ["dtw", "ddtw", "wdtw", "wddtw", "lcss", "erp", "msm", "twe"])
def test_elastic_measures_are_zero_on_equal_rows_and_symmetric(name):
    x, y = RNG.standard_normal((6, 12)), RNG.standard_normal((6, 12))
    f = getattr(elastic, name)
    assert np.allclose(f(x, x), 0) and np.allclose(f(x, y), f(y, x)) and (f(x, y) >= 0).all()


def test_msm_twe_erp_lcss_by_recursion():
    a, b = RNG.standard_normal(6), RNG.standard_normal(6)

    def c(new, old, other):
        return 0.5 if min(old, other) <= new <= max(old, other) else 0.5 + min(abs(new - old), abs(new - other))

    m = np.zeros((6, 6))
    for i in range(6):
        for j in range(6):
            o = [] if i or j else [abs(a[0] - b[0])]
            if i:
                o.append(m[i - 1, j] + c(a[i], a[i - 1], b[j]))
            if j:
                o.append(m[i, j - 1] + c(b[j], a[i], b[j - 1]))
            if i and j:
                o.append(m[i - 1, j - 1] + abs(a[i] - b[j]))
            m[i, j] = min(o)
    assert elastic.msm(a[None], b[None])[0] == pytest.approx(m[-1, -1])
    e = np.zeros((7, 7))
    e[0, 1:], e[1:, 0] = np.cumsum(b**2), np.cumsum(a**2)
    s = np.zeros((7, 7))
    for i in range(1, 7):
        for j in range(1, 7):
            e[i, j] = min(e[i - 1, j - 1] + (a[i - 1] - b[j - 1]) ** 2, e[i - 1, j] + a[i - 1] ** 2, e[i, j - 1] + b[j - 1] ** 2)
            s[i, j] = s[i - 1, j - 1] + 1 if abs(a[i - 1] - b[j - 1]) <= 0.5 else max(s[i - 1, j], s[i, j - 1])
    assert elastic.erp(a[None], b[None])[0] == pytest.approx(np.sqrt(e[-1, -1]))
    assert elastic.lcss(a[None], b[None], window=None)[0] == pytest.approx(1 - s[-1, -1] / 6)


def test_alignment_kernel():
    x = RNG.standard_normal((5, 9))

    def plain(a, b, sigma):
        m = np.zeros((len(a) + 1, len(b) + 1))
        m[0, 0] = 1
        for i in range(1, len(a) + 1):
            for j in range(1, len(b) + 1):
                t = np.exp(-((a[i - 1] - b[j - 1]) ** 2) / (2 * sigma**2))
                m[i, j] = t / (2 - t) * (m[i - 1, j] + m[i, j - 1] + m[i - 1, j - 1])
        return m[-1, -1]

    want = np.array([[plain(a, b, 2.0) for b in x] for a in x])
    want /= np.sqrt(np.outer(np.diag(want), np.diag(want)))
    got = Kernel("alignment", {"sigma": 2.0}).gram(x)
    assert np.allclose(got, want) and np.linalg.eigvalsh(got)[0] > -1e-10


def test_frequent_directions():
    z = RNG.standard_normal((300, 20)) * np.linspace(3, 0.1, 20)
    c = z.T @ z
    for parts in (1, 4):
        s = None
        for p in np.array_split(z, parts):
            t = FrequentDirections(10, 20).add(p)
            s = FrequentDirections.unpack(t.pack()) if s is None else s.merge(t)
        e = np.linalg.eigvalsh(c - s.b.T @ s.b)
        assert e[0] > -1e-8 and e[-1] <= s.shed + 1e-8 and s.shed <= 2 * (z * z).sum() / 10 + 1e-8
        assert s.count == 300 and s.total == pytest.approx((z * z).sum())
    low = RNG.standard_normal((200, 3)) @ RNG.standard_normal((3, 20))
    s = FrequentDirections(10, 20).add(low)
    assert np.allclose(s.b.T @ s.b, low.T @ low)
    assert FrequentDirections(4, 2).add(RNG.standard_normal((50, 2))).count == 50


def test_choose_k():
    assert choose_k(np.array([6.0, 3, 1]), 0.6) == 2 and choose_k(np.array([6.0, 3, 1]), 0.59) == 1
    assert choose_k(np.array([6.0, 3, 0]), 1.0) == 2 and choose_k(np.array([4.0, 1]), 0.9, 20.0) == 2


def model(x, d=20, **p):
    return representation.learn_block(x, np.arange(len(x)), d=d, gamma=5.0, method=p.pop("method", "random"), **p)


def test_five_properties():
    x = walks(120, 32)
    kernel = Kernel("shift", {"gamma": 5.0})
    k = kernel.gram(x)
    d = distance(1, 1, k)
    full = representation.embedding_model(x, kernel, 1e-13).embed(x)
    assert np.allclose(full @ full.T, k, atol=1e-5)  # products approximate the kernel, exactly with all rows
    m = model(x, 40, k=12)
    z = m.project(x)
    gap = np.linalg.norm(z[:, None] - z[None], axis=2)
    assert (gap <= d + 1e-6).all()  # lower bound
    before = 0
    for q in range(1, 13):  # prefixes tighten
        g = np.linalg.norm(z[:, None, :q] - z[None, :, :q], axis=2)
        assert (g >= before - 1e-9).all() and np.allclose(m.project(x, k=q), z[:, :q])
        before = g
    new = walks(10, 32, 9)  # unseen rows
    zn = m.project(new)
    assert (np.linalg.norm(zn[:, None] - z[None], axis=2) <= distance(1, 1, kernel.gram(new, x)) + 1e-6).all()
    q = z / np.sqrt(m.values)  # orthonormal approximate eigenvectors
    assert np.allclose(q.T @ q, np.eye(12), atol=1e-6)


def test_squared_form_of_the_bound_fails():
    """The bound holds for the distance's root; the squared form is no upper limit."""
    x = walks(200, 64, 3)
    m = model(x, 60, k=10)
    z = m.project(x)
    gap = np.linalg.norm(z[:, None] - z[None], axis=2)
    assert (gap > distance(1, 1, m.kernel.gram(x), squared=True) + 1e-9).any()


def test_landmarks_reproduce_their_own_gram():
    g = walks(15, 24)
    e = representation.embedding_model(g, Kernel("shift", {"gamma": 5.0}))
    z = e.embed(g)
    assert np.allclose(z @ z.T, e.kernel.gram(g), atol=1e-8)
    twice = representation.embedding_model(np.vstack([g, g[:5]]), Kernel("shift", {"gamma": 5.0}))
    assert twice.root.shape[1] <= 15 and np.allclose(twice.embed(g) @ twice.embed(g).T, e.kernel.gram(g), atol=1e-6)


def test_sketched_rotation_equals_exact_where_the_sketch_is_large():
    x = walks(100, 32)
    a, b = model(x, 12, f=0.9), model(x, 12, f=0.9, eig="fd", b=40)
    assert a.k == b.k and np.allclose(np.abs(a.project(x)), np.abs(b.project(x)), atol=1e-5)
    small = model(x, 40, f=0.95, eig="fd", variance_base="sketch")
    assert small.k < model(x, 40, f=0.95).k  # the sketch's own base hides the tail


def test_tuner():
    g = walks(30, 24)
    t = tuner.scores(g, (1.0, 5.0, 20.0))
    for _, r in t.iterrows():
        w = Kernel("shift", {"gamma": r["gamma"]}).gram(g)
        e = eigh_down(w)[0]
        assert r["var"] == pytest.approx(w.var()) and r["topshare"] == pytest.approx(e[:20].sum() / e.sum()) and r["score"] == pytest.approx(r["var"] * r["topshare"])
    assert tuner.pick(t, "max_var") == t["gamma"][t["var"].argmax()] and tuner.pick(t, "min_var") == t["gamma"][t["var"].argmin()]


def planted(n=150, m=40, noise=0.3, seed=2):
    r = np.random.default_rng(seed)
    y = np.arange(n) % 3
    shapes = np.zeros((3, m))
    shapes[0, 5:12], shapes[1, 5:15] = 1, np.linspace(0, 1.5, 10)
    shapes[2, 5:20] = np.sin(np.linspace(0, 2 * np.pi, 15))
    x = np.array([np.roll(shapes[c], r.integers(0, 15)) for c in y]) + noise * r.standard_normal((n, m))
    return spectral.znorm(x), y


@pytest.mark.parametrize("refine", ["gram", "fd", "power"])
def test_kshape(refine):
    x, y = planted(noise=0.15)
    best = max(cluster.rand_block(y, kshape.fit_block(x, 3, 15, s, refine)[1]) for s in range(4))
    assert best > 0.8


def test_kshape_edges():
    g, labels, _ = kshape.fit_block(np.zeros((3, 5)), 2)
    assert g.shape == (2, 5) and len(labels) == 3
    assert len(kshape.fit_block(walks(2, 8), 5)[0]) == 2


@pytest.mark.parametrize("method", landmarks.METHODS)
def test_dictionaries(method):
    x, _ = planted(60)
    g = landmarks.choose_block(x, np.arange(60), 10, method, Kernel("shift", {"gamma": 5.0}))
    assert g.shape[1] == 40 and 1 <= len(g) <= 10 and np.isfinite(g).all()
    assert len(landmarks.choose_block(x[:3], np.arange(3), 10, method, Kernel("shift", {"gamma": 5.0}))) <= 3


def test_afkmc2_proposal_and_leverage():
    x, _ = planted(50)
    q = landmarks.proposal(x, 0)
    assert q.sum() == pytest.approx(1) and q.min() >= 0.5 / 50
    assert landmarks.leverage(Kernel("shift", {"gamma": 5.0}).gram(x), 7).sum() == pytest.approx(7)


def test_reductions():
    x = RNG.standard_normal((10, 32))
    for f in ("dft", "dct", "haar", "db4", "coif6"):
        z = reductions.BY_NAME[f](x, 32)
        assert np.allclose((z * z).sum(1), (x * x).sum(1), rtol=1e-6), f
    gaps = np.linalg.norm(x[:, None] - x[None], axis=2)
    for f, s in (("dft", 1), ("paa", np.sqrt(32 / 5))):
        z = reductions.BY_NAME[f](x, 5) * s
        assert (np.linalg.norm(z[:, None] - z[None], axis=2) <= gaps + 1e-9).all()
    line = np.arange(20.0)[None] * 2 + 1
    assert np.allclose(reductions.pla(line, 2), [[2, 1, 2, 21]])
    assert np.allclose(reductions.apca(np.array([[1, 1, 1, 5, 5, 2.0, 2, 2]]), 3), [[1, 3, 5, 5, 2, 8]])
    assert np.allclose(reductions.chebyshev(np.cos(0 * x) * 3, 3), [3, 0, 0])
    assert np.allclose(reductions.paa(np.array([[1.0, 2, 3]]), 2), [[4 / 3, 8 / 3]])
    z = reductions.rff(x, 4000, 3.0)
    assert np.abs(z @ z.T - Kernel("rbf", {"sigma": 3.0}).gram(x)).max() < 0.15


def test_kernel_svm_and_ensembles():
    x, y = planted(120)
    test = np.arange(120) % 4 == 0
    k = Kernel("shift", {"gamma": 5.0}).gram(x)
    pred, c = classify.kernel_svm(k[np.ix_(~test, ~test)], y[~test], k[np.ix_(test, ~test)], [1.0, 32.0])
    assert (pred == y[test]).mean() > 0.8 and c in (1.0, 32.0)
    few = {n: classify.ENSEMBLE[n][:1] for n in ("ed", "dtw", "msm")}
    assert (classify.ensemble_votes(x[~test], y[~test], x[test], few)[0] == y[test]).mean() > 0.6
    assert (classify.collective_votes(x[~test], y[~test], x[test], few) == y[test]).mean() > 0.6
    assert len(classify.ENSEMBLE) == 11 and len(classify._simple(x, y, x)) == 8
    assert len(classify.c_grid(False)) == 273


def test_elementary_polynomials_and_dpp():
    v = np.array([2.0, 1.0, 0.5])
    e = np.exp(sampling.elementary(v, 2)[:, 3])
    assert np.allclose(e, [1, 3.5, 3.5])
    z = np.vstack([np.repeat([[1.0, 0.0]], 10, 0), np.repeat([[0.0, 1.0]], 10, 0)])
    for s in range(5):
        a, b = sampling.dpp_block(z, np.arange(20), 2, s)
        assert (a < 10) != (b < 10)  # never two equal rows
    assert len(sampling.dpp_block(z, np.arange(20), 5, 0)) == 2  # the rank's limit


def test_visual_and_search():
    x = walks(60, 24)
    k = Kernel("shift", {"gamma": 5.0}).gram(x)
    z = visual.kpca_block(k, f=2.0)
    assert np.allclose(z @ z.T, k, atol=1e-8)
    assert measures.frobenius(k, visual.kpca_block(k, 0.9))[0] <= measures.frobenius(k, visual.kpca_block(k, 0.5))[0]
    m = model(x, 30, k=8)
    zz = m.project(x)
    r = np.sqrt(np.maximum(1 - (zz * zz).sum(1), 0))
    lo, hi = search.bounds(zz, r, zz, r)
    d = distance(1, 1, k)
    assert (lo <= d + 1e-6).all() and (hi >= d - 1e-6).all()
    b, t = np.array([[0.1, 0.9, 0.5]]), np.array([[0.3, 1.0, 0.6]])
    assert search.pruning_power(b, t) == pytest.approx(2 / 3) and search.operational_power(b, t) == pytest.approx(2 / 3)


def test_learned_baselines():
    x, y = planted(90)
    net = learned.ConvEncoder(10, epochs=80).fit(x, y)
    assert (net.predict(x) == y).mean() > 0.8 and net.transform(x).shape == (90, 10)
    assert (learned.ConvEncoder(10, attention=False, epochs=40).fit(x, y).predict(x) == y).mean() > 0.5
    atoms = learned.sidl_fit(x, 6, 10, rounds=5)
    coef, off, rest = learned.sidl_code(x, atoms, 0.1)
    assert (np.linalg.norm(atoms, axis=1) <= 1 + 1e-9).all() and (rest**2).sum() < (x**2).sum()
    w = walks(40, 24)
    z = learned.spiral_fit(w, 12, pairs_per_row=60, rounds=30)
    want = np.array([[(a @ a + b @ b - elastic.dtw(a[None], b[None], 0.1)[0] ** 2) / 2 for b in w] for a in w])
    assert np.corrcoef((z @ z.T).ravel(), want.ravel())[0, 1] > 0.95
    assert learned.rws_block(x, learned.random_series(7, 10)).shape == (90, 7)


def test_uniform_is_stable():
    assert uniform(7, 1, 2) == uniform(7, 1, 2) and 0 < uniform("a") < 1
    assert np.allclose(inv_sqrt(np.diag([4.0, 1, 0])) @ inv_sqrt(np.diag([4.0, 1, 0])).T, np.diag([0.25, 1, 0]))


@pytest.mark.parametrize("kernel", [Kernel("shift", {"gamma": 3.0}), Kernel("shift", {"gamma": 5.0, "energy": 0.9}), Kernel("rbf"), Kernel("linear"), Kernel("polynomial"), Kernel("alignment", {"sigma": 2.0})])
def test_pairs_equal_the_block(kernel):
    """Similarities pair by pair are those of the whole block."""
    rng = np.random.default_rng(3)
    a, b = kernel.prepare(rng.standard_normal((7, 20))), kernel.prepare(np.vstack([rng.standard_normal((8, 20)), np.zeros((1, 20))]))
    i, j = rng.integers(7, size=50), rng.integers(9, size=50)
    assert np.allclose(kernel.pairs(a, i, b, j), kernel.block(a, b)[i, j], atol=1e-9)
