"""Definitions taken literally, on sets of edges."""

import random


def supports(edges):
    edges = set(edges)
    vertices = {v for e in edges for v in e}
    out = {}
    for u, v in edges:
        c = f = 0
        for w in vertices - {u, v}:
            a, b, p, q = ((u, w) in edges, (w, u) in edges, (v, w) in edges, (w, v) in edges)
            c += p and b
            f += (a and q) or (a and p) or (b and q)
        out[u, v] = (c, f)
    return out


def layers(edges, kc, kf):
    """Round that drops each edge, None for survivors."""
    live, out, n = set(edges), {}, 0
    while True:
        n += 1
        bad = {e for e, (c, f) in supports(live).items() if c < kc or f < kf}
        if not bad:
            return out | dict.fromkeys(live)
        out |= dict.fromkeys(bad, n)
        live -= bad


def truss(edges, kc, kf):
    return {e for e, n in layers(edges, kc, kf).items() if n is None}


def random_graph(seed, vertices=7, density=0.5):
    r = random.Random(seed)
    return {(u, v) for u in range(vertices) for v in range(vertices) if u != v and r.random() < density}
