import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from sketchpress.operators import kernels as K
from sketchpress.operators import wire
from sketchpress.operators.queries import direct_sent
from sketchpress.spec import CompressSpec, SketchSpec, representative

ARRAYS = st.lists(st.one_of(st.just(0), st.integers(0, 5), st.integers(0, 2000)), min_size=1, max_size=24).map(np.array)


@settings(max_examples=150, deadline=None)
@given(ARRAYS, st.integers(1, 5), st.booleans(), st.integers(1, 6), st.integers(1, 3))
def test_optimal_same_as_enumeration(a, lam, ignore_zero, length, chains):
    indicators, reps, error = K.optimal(a, lam, ignore_zero, length, chains)
    whole = K.optimal(a, lam, ignore_zero, 1 << 20)  # however the chain is cut, the same choice among equals
    assert indicators.tolist() == whole[0].tolist() and reps.tolist() == whole[1].tolist()
    assert error == K.by_enumeration(a, lam, ignore_zero)
    value = K.expand(indicators, reps, lam)
    used = a > 0 if ignore_zero else np.ones(len(a), bool)
    assert (value[used] >= a[used]).all() and error == (value - a)[used].sum()
    assert len(reps) == -(-len(a) // lam) + 1 and set(indicators.tolist()) <= {0, 1}


@settings(max_examples=60, deadline=None)
@given(ARRAYS, st.integers(1, 6))
def test_optimal_is_least(a, lam):
    error = K.optimal(a, lam)[2]
    groups, _ = K.grouped(a, lam)
    for t in range(10):
        assert error <= K.iterate(a, lam, 1, iters=t, seed=t)[2][-1][2]
    folded = (np.repeat(groups.max(axis=1), lam)[: len(a)] - a).sum()
    assert error <= folded  # all counters left is the fold by max
    assert K.iterate(a, lam, 0)[2][-1][2] == folded  # and so is no indicator at all
    assert K.optimal(a, lam, ignore_zero=True)[2] <= (K.expand(*K.optimal(a, lam)[:2], lam) - a)[a > 0].sum()


def test_a_wide_array_in_blocks():
    a = (np.random.default_rng(3).pareto(1.0, 1 << 13) * 4).astype(int)
    one = K.optimal(a, 8, length=1 << 13)
    for length, chains in ((256, 512), (30, 7), (31, 100), (4, 3), (1, 50)):
        other = K.optimal(a, 8, length=length, chains=chains)
        assert one[2] == other[2] and (one[0] == other[0]).all() and (one[1] == other[1]).all()


def test_rounds_that_look_at_changed_groups_only():
    rng = np.random.default_rng(5)
    for how, mu in (("max", 3), ("max", 1), ("mean", 2), ("min", 2)):
        a = (rng.pareto(0.8, 9001) * 3).astype(np.int64).astype(float if how == "min" else np.int64) * (rng.choice([-1, 1], 9001) if how == "mean" else 1)
        if how == "min":
            a[rng.random(9001) < 0.3] = np.nan
        groups, exists = K.grouped(a, 8)
        used = exists & ~np.isnan(groups)
        groups = np.where(used, groups, 0).astype(float)
        inds = K.start_indicators(groups.size, mu).reshape(groups.shape)
        for t in range(9):
            if t:
                reps = K.represent(groups, inds, used, mu, how)
                window = reps[np.arange(len(groups))[:, None] + np.arange(1 << mu)]
                inds = np.abs(window[:, None, :] - groups[:, :, None]).argmin(axis=2)
            got = K.iterate(a, 8, mu, how, iters=t)
            if len(got[2]) == t + 1:
                assert (got[0] == inds.reshape(-1)[:9001]).all() and np.array_equal(got[1], K.represent(groups, inds, used, mu, how))
                assert K.iterate(a, 8, mu, how, iters=t, traced=False)[2][-1][2] == got[2][-1][2]


def test_asking_directly_same_as_inflated():
    rng = np.random.default_rng(6)
    a = (rng.pareto(1.0, 5000) * 4).astype(np.int64)
    at = rng.integers(0, 5000, (3, 2000))
    for lam, mu in ((8, 3), (5, 1)):
        indicators, reps, _ = K.iterate(a, lam, mu)
        cells = K.expand(indicators, reps, lam)[at]
        signs = rng.choice([-1, 1], at.shape)
        assert (K.ask(reps, indicators, lam, at) == cells.min(axis=0)).all()
        assert (K.ask(reps, indicators, lam, at, "minmax") == cells.max(axis=0)).all()
        assert (K.ask(reps, indicators, lam, at, "count", signs) == np.median(cells * signs, axis=0)).all()
    assert (K.ask(a, None, 1, at) == a[at].min(axis=0)).all()


@pytest.mark.parametrize("how", ["max", "mean", "min"])
@pytest.mark.parametrize("mu", [1, 2, 3, 4])
def test_iterations(how, mu):
    rng = np.random.default_rng(mu)
    a = (rng.pareto(1.0, 4000) * 4).astype(float) * (rng.choice([-1, 1], 4000) if how == "mean" else 1)
    indicators, reps, trace = K.iterate(a, 8, mu, how, iters=30)
    value = K.expand(indicators, reps, 8)
    assert len(reps) == 500 + 2**mu - 1 and indicators.max() < 2**mu and indicators.min() >= 0
    if how == "max":
        assert (value >= a).all()
    elif how == "min":
        assert (value <= a).all()
    else:
        squares = []
        for t in range(8):
            i, r, _ = K.iterate(a, 8, mu, how, iters=t)
            squares.append(((K.expand(i, r, 8) - a) ** 2).sum())
        assert all(x >= y - 1e-6 for x, y in zip(squares, squares[1:]))
    assert trace[-1][1] == 0 or len(trace) == 31
    best = K.iterate(a, 8, mu, how, iters=30, keep_best=True)
    assert np.abs(K.expand(*best[:2], 8) - a).sum() <= np.abs(value - a).sum() + 1e-6


def test_ignoring_zeros_changes_nothing_for_iterated_maxima():
    a = (np.random.default_rng(0).pareto(1.0, 999) * 2).astype(int)
    with_zeros, without = K.iterate(a, 8, 3), K.iterate(a, 8, 3, ignore_zero=True)
    assert (K.expand(*with_zeros[:2], 8)[a > 0] == K.expand(*without[:2], 8)[a > 0]).all()


@pytest.mark.parametrize("a", [[0] * 9, [7] * 9, [5], [1, 10, 100, 1000]])
def test_small_arrays(a):
    a = np.array(a)
    assert K.optimal(a, 1)[2] == 0
    assert K.optimal(a, 20)[2] == K.by_enumeration(a, min(6, len(a)) if len(a) <= 6 else 6, False) or len(a) > 6
    if len(set(a.tolist())) == 1:
        assert K.optimal(a, 4)[2] == 0
    assert K.iterate(a, 4, 2, keep_best=True)[2][-1][2] >= 0
    assert K.cluster_sorted(a.tolist(), len(a)) == 0


def test_clusters_of_sorted_values_are_segments():
    values = [3, 1, 4, 1, 5, 9]
    from itertools import product
    want = min(sum(max(v for v, q in zip(values, p) if q == c) - v for v, c in zip(values, p)) for p in product(range(3), repeat=6))
    assert K.cluster_sorted(values, 3) == want


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 4), st.lists(st.integers(0, 15), max_size=50), st.integers(1, 9))
def test_wire_round_trip(mu, values, lam):
    indicators = np.array([v % 2**mu for v in values], dtype=np.int8)
    reps = np.arange(-(-len(values) // lam) + 2**mu - 1, dtype=float) * 1000
    data = wire.pack(indicators, reps, lam, mu)
    back, r, l, m = wire.unpack(data)
    assert back.tolist() == indicators.tolist() and r.tolist() == reps.tolist() and (l, m) == (lam, mu)
    spec = SketchSpec("cm", max(1, len(values)))
    assert len(data) - 14 <= wire.compressed_bits(spec, CompressSpec("ic", lam, mu)) / 8 + 1


def test_combinations_are_checked():
    for kind, how in [("count", CompressSpec("dp")), ("minmax", CompressSpec("dp")), ("count", CompressSpec("max_fold")), ("minmax", CompressSpec("sum_fold"))]:
        with pytest.raises(ValueError):
            how.check(SketchSpec(kind))
    with pytest.raises(ValueError):
        CompressSpec("dp", ignore_zero=True).check(SketchSpec(), partial_key=True)
    with pytest.raises(ValueError):
        CompressSpec("dp", mu=2)
    with pytest.raises(ValueError):
        wire.lam_for_budget(SketchSpec(width=1 << 14), 2048, 1)
    assert [representative(k) for k in ("cm", "cu", "count", "minmax")] == ["max", "max", "mean", "min"]
    assert wire.choose("cm", 1).method == "dp" and wire.choose("cm", 1, True).method == "ic" and wire.choose("count", 3).mu == 3
    assert wire.width_for_budget(1000, 8, 1) % 8 == 0
    spec = SketchSpec("cm", wire.width_for_budget(1000, 8, 1))
    assert wire.compressed_bits(spec, CompressSpec("ic", 8, 1)) <= 8000 < wire.compressed_bits(SketchSpec("cm", spec.width + 8), CompressSpec("ic", 8, 1))


def test_error_bounds_hold_on_average():
    rng = np.random.default_rng(1)
    for lam in (2, 4, 8):
        errors = []
        for _ in range(6):
            weights, a = (rng.pareto(1.1, 2000) * 3 + 1).astype(int), np.zeros(1 << 12, dtype=np.int64)
            for _ in range(3):
                np.add.at(a, rng.integers(0, len(a), len(weights)), weights)
            errors.append(K.optimal(a, lam)[2] / a.sum())
        assert np.mean(errors) <= 2 * np.sqrt(2 * lam + 1) - 3
