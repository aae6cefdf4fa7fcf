"""Reductions, hashes and laws on small matrices."""

import numpy as np
import pytest

from xform_search.functions.linalg import fwht, hadamard, orthonormal_rows, psd_factor
from xform_search.operators import qhash as H
from xform_search.operators.index import combine, probe_sequence
from xform_search.operators.sketch import Sketch, chi_square_quantile
from xform_search.plans import reduce as R


@pytest.fixture
def rng():
    return np.random.default_rng(3)


def lengths(t, x):
    return np.linalg.norm(x @ t.matrix.T - t.q, axis=1)


def test_homogenise_and_normalise_keep_lengths_and_order(rng):
    x = rng.standard_normal((50, 7))
    t = R.TransformQuery(0, rng.standard_normal((4, 7)), rng.standard_normal(4))
    one = np.hstack([x, np.ones((50, 1))])
    assert np.allclose(lengths(R.homogenize_query(t), one), lengths(t, x))
    v = np.linalg.norm(one, axis=1).max()
    full = np.hstack([one, np.sqrt(v * v - (one**2).sum(axis=1))[:, None]])
    assert np.allclose(np.linalg.norm(full, axis=1), v)
    assert np.allclose(lengths(R.widen_query(R.homogenize_query(t)), full), lengths(t, x))


def test_lift_identity(rng):
    x, m = rng.standard_normal(6), rng.standard_normal((3, 6))
    f, g = np.outer(x, x).ravel(), R.lift_query(m)
    assert np.isclose(np.sum((f - g) ** 2), (x @ x) ** 2 + 2 * np.sum((m @ x) ** 2) + np.sum((m.T @ m) ** 2))


def test_special_problems_agree_with_their_definitions(rng):
    x = rng.standard_normal((40, 6))
    a = rng.standard_normal((6, 6))
    sigma, q = a.T @ a, rng.standard_normal(6)
    want = np.sqrt(np.einsum("ij,jk,ik->i", x - q, sigma, x - q))
    assert np.allclose(lengths(R.mahalanobis_query(0, sigma, q), x), want)
    w = rng.uniform(0, 1, 6)
    assert np.allclose(lengths(R.weighted_query(0, w, q), x), np.linalg.norm(w * (x - q), axis=1))
    s = R.Subspace.through(rng.standard_normal((3, 6)))
    near = np.array([np.linalg.norm(p - (s.p + s.basis.T @ (s.basis @ (p - s.p)))) for p in x])
    for form in ("rows", "square"):
        assert np.allclose(lengths(R.subspace_min_dist(0, s, form=form), x), near)
    along = np.linalg.norm(x @ s.basis.T, axis=1)
    for form in ("rows", "square"):
        assert np.allclose(lengths(R.subspace_min_proj(0, s, form=form), x), along)
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    across = lengths(R.subspace_max_proj(0, s), unit)
    assert np.array_equal(np.argsort(across), np.argsort(-np.linalg.norm(unit @ s.basis.T, axis=1)))
    v = np.linalg.norm(x, axis=1).max()
    wide = np.hstack([x, np.sqrt(v * v - (x**2).sum(axis=1))[:, None]])
    assert np.allclose(lengths(R.subspace_max_proj(0, s, normalised=False), wide) ** 2, v * v - along**2)


def test_degenerate_inputs_are_refused_or_reduced(rng):
    with pytest.raises(ValueError):
        R.Subspace.through(np.ones((3, 5)))
    with pytest.raises(ValueError):
        orthonormal_rows(np.vstack([np.ones(4), np.ones(4)]))
    u = psd_factor(np.outer([1.0, 2, 3], [1.0, 2, 3]))
    assert u.shape == (1, 3)


def test_hadamard_passes_are_orthonormal(rng):
    h = hadamard(16)
    assert np.allclose(h @ h.T, np.eye(16))
    x = rng.standard_normal((5, 16))
    assert np.allclose(fwht(x), x @ h)
    family = H.QuadHash(16, 2)
    r = family.rotate(np.eye(16), family.parts[0][1])
    assert np.allclose(r @ r.T, np.eye(16))


@pytest.mark.parametrize("kind", ["dense", "symmetric", "spectral", "haar", "sampled", "fastproj"])
def test_query_hash_uses_the_points_own_forms(kind, rng):
    family = H.QuadHash(11, 3, kind=kind, alpha=0.3)
    x, m = rng.standard_normal((6, 11)), rng.standard_normal((4, 11))
    forms = family.dense_forms()
    assert np.allclose(family.raw(x), np.stack([np.einsum("ni,ij,nj->n", x, z, x) for z in forms], axis=1))
    shifted = family.raw_query(m, 1.5, 0.7)
    assert np.allclose(shifted, [-(1.5**2) * np.trace(z @ m.T @ m) + 0.7 * np.trace(z) for z in forms])
    a, b = rng.standard_normal((2, 11))
    assert np.allclose(family.bilinear(a, b), [a @ z @ b for z in forms])


def test_dense_and_symmetric_values_are_equal(rng):
    x = rng.standard_normal((5, 8))
    assert np.allclose(H.QuadHash(8, 3, kind="dense").raw(x), H.QuadHash(8, 3, kind="symmetric").raw(x))


def test_shift_is_the_best_and_keeps_order(rng):
    m, v = rng.standard_normal((4, 6)), 1.7
    s = H.best_shift(m, v)
    gap = lambda c: v**4 + np.sum((m.T @ m - c * np.eye(6)) ** 2) - 2 * c * v * v
    assert gap(s) < gap(s + 0.1) and gap(s) < gap(s - 0.1)


@pytest.mark.parametrize("kind", ["spectral", "haar", "symmetric"])
def test_hash_law_is_near_normal(kind, rng):
    for x in (rng.standard_normal(64), np.eye(64)[5]):
        law = H.law_statistics(x / np.linalg.norm(x), kind, 1500, 1)
        assert abs(law["mean"]) < 0.1 and abs(law["variance"] - 1) < 0.13 and abs(law["kurtosis"] - 3) < 0.5 and law["distance"] < 0.045


def test_tridiagonal_spectrum_has_the_same_law(rng):
    a = np.array([np.sum(H.draw_spectrum(24, rng) ** 2) for _ in range(200)])
    b = np.array([np.sum(H.draw_spectrum(24, rng, True) ** 2) for _ in range(200)])
    assert abs(a.mean() - b.mean()) < 4 * np.sqrt((a.var() + b.var()) / 200)


def test_probes_come_nearest_first(rng):
    raw, off = rng.uniform(-3, 3, 3), rng.uniform(0, 1, 3)
    got = probe_sequence(raw, off, 1.0, 3, 15)
    place = raw + off
    home = np.floor(place)
    best = []
    for step in np.ndindex(3, 3, 3):
        d = np.array(step) - 1
        cost = sum(0 if s == 0 else (place[j] - home[j]) ** 2 if s < 0 else (1 - place[j] + home[j]) ** 2 for j, s in enumerate(d))
        best.append((cost, int(combine((home + d).astype(np.int64)[None, :], 3)[0, 0])))
    assert [b for _, b in got] == [b for _, b in sorted(best)[:15]]


def test_sketch_serves_every_row_count(rng):
    s = Sketch(5)
    assert np.array_equal(s.matrix(9)[:, :4], s.matrix(4))
    v = rng.standard_normal(300)
    ratios = [np.linalg.norm(Sketch(40, k).matrix(300) @ v) / np.sqrt(40) / np.linalg.norm(v) for k in range(40)]
    assert abs(np.mean(ratios) - 1) < 0.06
    assert abs(chi_square_quantile(0.95, 10) - 18.307) < 0.05
