"""k-probabilities that are settled by the first edges of a list."""

import numpy as np
import pytest

from probcore.operators import peel, states

KINDS = ("seq", "kp", "basic", "batch", "lb_only", "lbal", "ap", "opt", "edge_centric", "vertex_centric", "task", "bucket", "float32")


def hubs(users, keys, seed=1):
    """Every user with every key, ids 2 u and 2 k + 1."""
    rng = np.random.default_rng(seed)
    u, k = (x.ravel() for x in np.meshgrid(np.arange(users), np.arange(keys), indexing="ij"))
    return 2 * u, 2 * k + 1, rng.uniform(0.3, 0.95, users * keys)


def plain(src, dst, p, k):
    """{vertex: threshold}: everything is folded again after each removal."""
    adj, out, top = peel._adjacency(src, dst, p), {}, 0.0
    while adj:
        value = {u: states.short_tail([x for _, x in sorted(n.items())], k) for u, n in adj.items()}
        u = min(value, key=lambda v: (value[v], v))
        top = max(top, value[u])
        out[u] = top
        for v in adj.pop(u):
            del adj[v][u]
    return out


@pytest.mark.parametrize("kind", KINDS)
def test_thresholds_of_hubs_are_those_of_plain_peeling(kind):
    src, dst, p = hubs(300, 5)
    want = plain(src, dst, p, 3)
    got = {u: eta for u, eta, _ in peel.peel(peel.Graph(src, dst, p), 3, peel.PLANS[kind])[0]}
    assert got == pytest.approx(want, abs=1e-5 if kind == "float32" else 1e-12)


def test_a_hub_is_folded_again_only_if_an_edge_that_decides_went(monkeypatch):
    src, dst, p = hubs(3000, 4)
    seen, real = [], states.long_states

    def counted(lists, k, *more):
        seen.extend(lists)
        return real(lists, k, *more)

    monkeypatch.setattr(states, "long_states", counted)
    done, count = peel.peel(peel.Graph(src, dst, p), 3, peel.PLANS["seq"])
    assert len(done) == 3004 and len(seen) < 6000
    # What was asked for is counted as before: all at first, then each neighbour that is left of each vertex that goes.
    assert count["evals"] == 3004 + len(src)


@pytest.mark.parametrize("form", [states.long_states, states.tails, states.chunk_tails, states.split_tails])
@pytest.mark.parametrize("k", [1, 4, 20])
def test_edges_behind_the_used_ones_do_not_matter(form, k):
    rng = np.random.default_rng(k)
    lists = [rng.uniform(0.3, 0.9, n) for n in (5, 90, 700, 4000)] + [np.full(900, 1.0)]
    used = np.array([len(x) for x in lists])
    whole = form(lists, k, used=used)
    assert used[3] < 4000
    for x, n, y in zip(lists, used.tolist(), whole, strict=True):
        assert np.allclose(form([x[:n]], k), y, rtol=0, atol=1e-15)
