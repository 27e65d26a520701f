"""Hand-worked examples and properties of the grouping and the hierarchy."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from hierscan.operators import kernel as K

LINE = np.array([0, 2, 3, 7, 8, 10, 30], float)[:, None]
GAPS = np.array([0, 10, 19, 27, 34, 40, 45, 49], float)[:, None]


def fused(x, **options):
    _, scores, _ = K.hierarchy(x, np.arange(len(x)), **options)
    z = [(q - q.mean()) / q.std() if q.std() > 0 else q * 0 for _, q, _ in scores]
    return np.max(z, axis=0), scores


def test_seven_points():
    levels, scores, why = K.hierarchy(LINE, np.arange(7))
    first = levels[0]
    assert first.nn.tolist() == [1, 2, 1, 4, 3, 4, 5] and first.k.tolist() == [0, 2, 1, 1, 2, 1, 0]
    assert first.to.tolist() == [1, 1, 1, 4, 4, 4, 5] and first.root.tolist() == [1, 1, 1, 4, 4, 4, 4]
    assert [x.members.tolist() for x in levels] == [[0, 1, 2, 3, 4, 5, 6], [1, 4]] and why == "target"
    assert [q.tolist() for _, q, _ in scores] == [[2, 1, 1, 1, 1, 2, 20], [2, 0, 1, 1, 0, 2, 22], [2, 0, 1, 5, 6, 8, 28]]
    assert np.allclose(fused(LINE)[0], [-0.270737, -0.458258, -0.406105, -0.240254, -0.128135, 0.096102, 2.444040], atol=1e-6)


def test_tie_rules():
    levels, _, _ = K.hierarchy(GAPS, np.arange(8))
    assert levels[1].members.tolist() == [1, 2, 3, 4, 6] and K.choose(levels[1].members, GAPS[levels[1].members], levels[1].root, levels[1].k).tolist() == [3]
    levels, scores, _ = K.hierarchy(GAPS, np.arange(8), tie="mutual")
    assert len(levels) == 1 and (scores[-1][1] == 0).nonzero()[0].tolist() == [6]


def test_constant_and_short():
    s, scores = fused(np.ones((93, 4)))
    assert (s == 0).all() and len(scores) == 2
    assert fused(np.ones((1, 4)))[0].tolist() == [0]
    with pytest.raises(ValueError):
        K.hierarchy(LINE, np.arange(7), k_target=0)


def test_twins_are_hidden_at_level_0_only():
    x = np.concatenate([np.zeros(40), [100, 100]])[:, None] + np.concatenate([np.arange(40) * 0.25, [0, 0]])[:, None]
    _, scores = fused(x)
    assert scores[0][1][40:].tolist() == [0, 0] and scores[-1][1][40:].min() > 80


def test_level_limit_is_told():
    x = np.sqrt(np.arange(1, 200))[:, None]
    _, _, why = K.hierarchy(x, np.arange(199), max_levels=5)
    assert why == "max_levels"
    levels, _, _ = K.hierarchy(x, np.arange(199), tie="mutual")
    assert all(len(b.members) <= len(a.members) / 2 for a, b in zip(levels, levels[1:]))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 12), min_size=2, max_size=40), st.sampled_from(["printed", "mutual"]), st.sampled_from(["root", "medoid", "max_indegree"]))
def test_properties(values, tie, select):
    x, ids = np.array(values, float)[:, None], np.arange(len(values))
    levels, scores, why = K.hierarchy(x, ids, tie=tie, select=select, max_levels=100)
    assert why == "target"
    for a, b in zip(levels, levels[1:]):
        assert set(b.members) < set(a.members)
        if tie == "mutual" and select == "root":
            assert len(b.members) <= len(a.members) / 2
    for x_ in levels:
        at = np.searchsorted(x_.members, x_.root)
        assert (x_.root[at] == x_.root).all()
    upper = [q for level, q, _ in scores if level >= 1]
    assert all((b >= a - 1e-9).all() for a, b in zip(upper, upper[1:]))


def test_distances_agree():
    rng = np.random.default_rng(1)
    a, b = rng.integers(0, 999, (30, 5)).astype(float), rng.normal(size=(20, 5))
    for x, r in ((a, a), (b, b), (a, b)):
        assert np.allclose(K.squared(x, r), ((x[:, None] - r[None]) ** 2).sum(-1))
    big = a + 1e9
    assert (K.squared(big, big) == K.squared(a, a)).all()


def test_shift_and_channel_order_change_nothing():
    rng = np.random.default_rng(2)
    x = rng.integers(0, 50, (60, 6)).astype(float)
    s, _ = fused(x)
    assert np.allclose(s, fused(x + 1000)[0]) and np.allclose(s, fused(x[:, ::-1].copy())[0])
