"""The one-task kernel against the definitions, on random digraphs with many reciprocal edges."""

import numpy as np
import pytest

from streamtruss.operators.kernel import Graph
from streamtruss.schema import FOREVER
from tests import brute


def graph(edges):
    e = np.array(sorted(edges), dtype=np.int64).reshape(-1, 2)
    return [tuple(x) for x in e.tolist()], Graph(e[:, 0], e[:, 1])


def fix(g, rule, value, kc=0, kf=0):
    n = np.full(g.m, 0)
    return g.fixpoint(rule, np.asarray(value, dtype=np.int64), n + kc, n + kf).tolist()


@pytest.mark.parametrize("seed", range(40))
def test_supports_layers_and_limits(seed):
    edges, g = graph(brute.random_graph(seed, 4 + seed % 5, 0.3 + 0.1 * (seed % 5)))
    c, f = g.supports()
    assert dict(zip(edges, zip(c.tolist(), f.tolist()), strict=True)) == brute.supports(edges)
    for kc, kf in ((0, 0), (1, 0), (0, 1), (1, 1), (2, 1), (1, 3)):
        want = brute.layers(edges, kc, kf)
        assert [None if x == FOREVER else x for x in fix(g, "layers", [FOREVER] * g.m, kc, kf)] == [want[e] for e in edges]
    cm, fm = fix(g, "cycle", c), fix(g, "flow", f)
    for k in range(1, 6):
        assert {e for e, x in zip(edges, cm, strict=True) if x >= k} == brute.truss(edges, k, 0)
        assert {e for e, x in zip(edges, fm, strict=True) if x >= k} == brute.truss(edges, 0, k)
    h = g.h_index(g.patterns(f)[1])
    assert (h >= np.array(fm, dtype=np.int64)).all()  # the bound with the best pattern is one


@pytest.mark.parametrize("seed", range(15))
def test_trussness_of_all_thresholds(seed):
    edges, g = graph(brute.random_graph(100 + seed, 6, 0.6))
    for kf in range(4):
        value = fix(g, "trussness", g.supports()[0], 0, kf)
        for kc in range(5):
            assert {e for e, x in zip(edges, value, strict=True) if x >= kc} == brute.truss(edges, kc, kf)


def test_least_pattern_is_no_bound():
    edges, g = graph([(0, 1), (0, 3), (1, 3), (2, 0), (2, 1), (3, 0), (3, 1), (3, 2)])
    f = g.supports()[1]
    at = edges.index((0, 1))
    assert g.h_index(g.least_flow(f))[at] == 1 and g.h_index(g.patterns(f)[1])[at] == 2
    assert (0, 1) in brute.truss(edges, 0, 2)


@pytest.mark.parametrize("edges, want", [([(1, 2), (2, 3), (3, 1)], (1, 0)), ([(1, 2), (2, 3), (1, 3)], (0, 1)), ([(a, b) for a in (1, 2, 3) for b in (1, 2, 3) if a != b], (1, 1))])
def test_hand_graphs(edges, want):
    _, g = graph(edges)
    assert {*zip(*[x.tolist() for x in g.supports()], strict=True)} == {want}


def test_empty_graph():
    _, g = graph([])
    assert fix(g, "layers", [], 1, 1) == []
