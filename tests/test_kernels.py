"""Kernels against brute force, on hand-made and random geometry."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tickjoin.functions import kernels

VARIANTS = [(k, {}) for k in kernels.KERNELS if k != "brute"]
VARIANTS += [("zcurve", {"max_parts": 4}), ("zcurve", {"max_parts": 1}), ("zcurve", {"bits": 3})]
VARIANTS += [("twin_tree", {"node_join": j, "capacity": c}) for j in ("nested", "clip", "sweep") for c in (2, 8)]
VARIANTS += [("quantised_tree", {"qbytes": b}) for b in (1, 2, 4)]


def pairs(found):
    out = sorted(zip(*(x.tolist() for x in found), strict=True))
    assert len(out) == len(set(out))
    return out


@pytest.mark.parametrize("name,opts", VARIANTS)
@settings(max_examples=25, deadline=None)
@given(st.integers(0, 2**32 - 1))
def test_random(name, opts, seed):
    r = np.random.default_rng(seed)
    n, m, s = r.integers(0, 150), r.integers(0, 60), r.integers(1, 50)
    p = r.integers(-s, s, (n, 2)).astype(float)
    c, h = r.integers(-s, s, (m, 2)), r.integers(0, 12, (m, 2))
    b = np.column_stack([c[:, 0] - h[:, 0], c[:, 0] + h[:, 0], c[:, 1] - h[:, 1], c[:, 1] + h[:, 1]]).astype(float)
    assert pairs(kernels.KERNELS[name](p, b, **opts)) == pairs(kernels.brute(p, b))


@pytest.mark.parametrize("name,opts", VARIANTS)
def test_edges(name, opts):
    p = np.array([[0, 0], [0, 0], [10, 10], [-5, 3], [10, 0]], float)
    b = np.array([[0, 10, 0, 10], [-100, 100, -100, 100], [0, 0, 0, 0], [10.5, 11, 0, 1], [-5, -5, 3, 3]], float)
    assert pairs(kernels.KERNELS[name](p, b, **opts)) == pairs(kernels.brute(p, b))
    same = np.zeros((7, 2))
    assert len(kernels.KERNELS[name](same, b, **opts)[0]) == len(kernels.brute(same, b)[0])


def test_counters():
    p, b = np.random.default_rng(1).random((500, 2)) * 100, np.array([[10, 20, 10, 20], [50, 60, 0, 100]], float)
    full, single, count = {}, {}, {}
    kernels.zcurve(p, b, counters=full)
    kernels.zcurve(p, b, max_parts=1, counters=single)
    kernels.tree_probe(p, b, qbytes=1, counters=count)
    assert full["candidates"] <= single["candidates"]
    assert count["false_positives"] >= 0 and count["candidates"] >= len(kernels.brute(p, b)[0])


def test_node_joins_differ_in_work_and_not_in_pairs():
    """Nested, clipped and swept node joins: the same pairs, fewer tests of whole boxes where children are sorted or clipped."""
    r = np.random.default_rng(5)
    p = np.round(r.uniform(0, 1000, (3000, 2)))
    c = np.round(r.uniform(0, 1000, (700, 2)))
    b = np.column_stack([c[:, 0] - 15, c[:, 0] + 15, c[:, 1] - 15, c[:, 1] + 15])
    want, work = sorted(zip(*map(list, kernels.brute(p, b)), strict=True)), {}
    for join in ("nested", "clip", "sweep"):
        count = {}
        assert sorted(zip(*map(list, kernels.twin(p, b, node_join=join, counters=count)), strict=True)) == want
        work[join] = count["box_tests"]
    assert work["sweep"] < work["nested"] and work["clip"] < work["nested"]


@pytest.mark.parametrize("name,opts", [(k, {}) for k in ("sorted_scan", "sweep_forward", "tile_merge", "uniform_grid", "zcurve")] + [("zcurve", {"max_parts": 1})])
def test_candidates_come_in_blocks(name, opts, monkeypatch):
    """No block holds more candidates than the bound, and pairs and counters do not depend on it."""
    r = np.random.default_rng(7)
    p, c = r.integers(0, 100, (400, 2)).astype(float), r.integers(0, 100, (90, 2)).astype(float)
    b = np.column_stack([c[:, 0] - 9, c[:, 0] + 9, c[:, 1] - 9, c[:, 1] + 9])
    whole, cut, held = {}, {}, []
    want = pairs(kernels.KERNELS[name](p, b, counters=whole, **opts))
    tested = kernels._tested

    def watched(*a):
        expand = kernels._expand
        with monkeypatch.context() as m:
            m.setattr(kernels, "_expand", lambda lo, hi: (out := expand(lo, hi), held.append(len(out[0])))[0])
            return tested(*a)

    monkeypatch.setattr(kernels, "_tested", watched)
    monkeypatch.setattr(kernels, "BLOCK", 37)
    assert pairs(kernels.KERNELS[name](p, b, counters=cut, **opts)) == want == pairs(kernels.brute(p, b))
    assert cut == whole and max(held) <= 37 and sum(held) == cut["candidates"]
