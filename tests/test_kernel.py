"""Graph kernels against brute force."""

from hypothesis import given, settings
from hypothesis import strategies as st

from flowmine.operators import kernel

GRAPHS = st.integers(1, 8).flatmap(lambda n: st.tuples(st.just(n), st.sets(st.tuples(st.integers(0, n - 1), st.integers(0, n - 1)), max_size=20)))


def brute(n, edges):
    out = []
    for v in range(n):
        seen, todo = set(), [v]
        while todo:
            x = todo.pop()
            for a, b in edges:
                if a == x and b not in seen:
                    seen.add(b)
                    todo.append(b)
        out.append(seen)
    return out


@settings(max_examples=300, deadline=None)
@given(GRAPHS)
def test_reach_and_components(g):
    n, edges = g
    _, succ = kernel.numbered(edges, range(n))
    want = brute(n, edges)
    assert [set(kernel.bits(x)) for x in kernel.reach(succ)] == want
    comp = kernel.strong_components(succ)
    for a in range(n):
        for b in range(n):
            assert (comp[a] == comp[b]) == (a == b or (b in want[a] and a in want[b]))


@settings(max_examples=300, deadline=None)
@given(GRAPHS)
def test_reduction_is_minimal_and_keeps_paths(g):
    n, edges = g
    dag = {(a, b) for a, b in edges if a < b}
    names, succ = kernel.in_order(*kernel.numbered(dag, range(n)))
    left = {(names[v], names[w]) for v, x in enumerate(kernel.reduce(succ)) for w in kernel.bits(x)}
    assert brute(n, left) == brute(n, dag)
    for e in left:
        assert brute(n, left - {e}) != brute(n, dag)


@settings(max_examples=200, deadline=None)
@given(GRAPHS, st.integers(0, 255))
def test_induced_reduction(g, keep):
    n, edges = g
    names, succ = kernel.in_order(*kernel.numbered({(a, b) for a, b in edges if a < b}, range(n)))
    inside = {names[k] for k in range(n) if keep >> k & 1}
    own = {(a, b) for a, b in edges if a < b and a in inside and b in inside}
    left = {(names[v], names[w]) for v, x in enumerate(kernel.reduce(succ, keep & ((1 << n) - 1))) for w in kernel.bits(x)}
    assert left <= own and brute(n, left) == brute(n, own)


def test_cycle_raises():
    import pytest

    with pytest.raises(ValueError):
        kernel.topological(kernel.numbered([("a", "b"), ("b", "a")])[1])
