import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from pairweave.operators.exact import brute_force_size, layered_matching
from pairweave.operators.flow import Network
from pairweave.operators.merge import Pool, sweep_groups, sweep_pool, sweep_residual

rows = st.lists(st.tuples(st.integers(0, 5), st.integers(0, 5)), max_size=10)


def order(r, s, strict=True):
    """Rows (side, b, id) in the order of the first value, S before R at ties of a strict comparison."""
    t = [(a, 0, b, i) for i, (a, b) in enumerate(r)] + [(a, 1, b, i) for i, (a, b) in enumerate(s)]
    return [(side, b, i) for a, side, b, i in sorted(t, key=lambda x: (x[0], -x[1] if strict else x[1], x[2], x[3]))]


@settings(max_examples=300, deadline=None)
@given(rows, rows)
def test_double_sweep_is_maximum(r, s):
    edges = [(i, j) for i, (a, b) in enumerate(r) for j, (c, d) in enumerate(s) if a < c and b < d]
    best = brute_force_size(edges)
    for walk in (sweep_pool, sweep_groups, lambda x: sweep_groups(x, carry="resort")):
        m = [(x, y) for x, y, *_ in walk(iter(order(r, s)))]
        assert set(m) <= set(edges)
        assert len(m) == len({x for x, _ in m}) == len({y for _, y in m}) == best


@settings(max_examples=150, deadline=None)
@given(rows, rows)
def test_double_sweep_with_equal_allowed(r, s):
    edges = [(i, j) for i, (a, b) in enumerate(r) for j, (c, d) in enumerate(s) if a <= c and b <= d]
    assert len(list(sweep_pool(iter(order(r, s, False)), strict=False))) == brute_force_size(edges)


@settings(max_examples=150, deadline=None)
@given(rows, rows, st.integers(2, 4))
def test_residual_sweep_is_maximal(r, s, k):
    t = [(side, b, (i, (b % k,))) for side, b, i in order(r, s)]
    fits = lambda x, y: x[0] < y[0] and x[1] <= y[1]
    edges = {(i, j) for i, (a, b) in enumerate(r) for j, (c, d) in enumerate(s) if a < c and b < d and b % k <= d % k}
    m = [(x, y) for x, y, *_ in sweep_residual(iter(t), fits)]
    assert set(m) <= edges
    used_r, used_s = {x for x, _ in m}, {y for _, y in m}
    assert len(used_r) == len(used_s) == len(m)
    assert all(i in used_r or j in used_s for i, j in edges)
    assert 2 * len(m) >= brute_force_size(sorted(edges))


@settings(max_examples=200, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 6), st.integers(0, 6)), max_size=25), st.data())
def test_flow_kernels_agree_and_certify(pairs, data):
    pairs = sorted(set(pairs))
    size = {("u", k): data.draw(st.integers(1, 4)) for k in {a for a, _ in pairs}} | {("v", k): data.draw(st.integers(1, 4)) for k in {b for _, b in pairs}}
    u, v = [a for a, _ in pairs], [b for _, b in pairs]
    unit = [((a, i), (b, j)) for a, b in pairs for i in range(size["u", a]) for j in range(size["v", b])]
    best = brute_force_size(unit)
    assert len(layered_matching(unit)) == best
    for algo in (Network.blocking, Network.push_relabel):
        net = Network(u, v, [size["u", a] for a in u], [size["v", b] for b in v])
        assert algo(net) == best
        if algo is Network.blocking:
            flows = net.flows()
            assert sum(flows) == best and all(f >= 0 for f in flows)
            left, right = net.reachable()
            assert sum(size["u", a] for a in set(u) - left) + sum(size["v", b] for b in right) == best
            assert all(a not in left or b in right for a, b in pairs)


def test_pool_takes_the_largest_below():
    r = random.Random(1)
    pool, plain = Pool(block=4), []
    for n in range(3000):
        if r.random() < 0.55:
            x = r.randrange(50)
            pool.add(x, n)
            plain.append(x)
        else:
            limit, strict = r.randrange(55), r.random() < 0.5
            fit = [x for x in plain if (x < limit if strict else x <= limit)]
            got = pool.take(limit, strict)
            assert (got is None) == (not fit)
            if fit:
                assert got[1] == max(fit)
                plain.remove(got[1])
    assert pool.size == len(plain)


@pytest.mark.parametrize("edges", [[], [(1, 1)], [(1, 1), (1, 2), (2, 1)], [(i, j) for i in range(6) for j in range(6) if i != j]])
def test_layered_matching_by_brute_force(edges):
    assert len(layered_matching(edges)) == brute_force_size(edges)
