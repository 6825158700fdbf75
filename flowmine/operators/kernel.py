"""Graph algorithms over one small graph, with Python integers as bit sets. Pure functions, no Spark."""

from __future__ import annotations

from collections.abc import Hashable, Iterable

Node = Hashable
Edge = tuple[Node, Node]


def numbered(edges: Iterable[Edge], nodes: Iterable[Node] = ()) -> tuple[list[Node], list[int]]:
    """Sorted nodes and each one's successors as a bit set."""
    edges = list(edges)
    names = sorted({x for e in edges for x in e} | set(nodes))
    at = {x: k for k, x in enumerate(names)}
    succ = [0] * len(names)
    for u, v in edges:
        succ[at[u]] |= 1 << at[v]
    return names, succ


def bits(x: int):
    while x:
        low = x & -x
        yield low.bit_length() - 1
        x ^= low


def strong_components(succ: list[int]) -> list[int]:
    """Component number of each vertex; numbers rise against the direction of the edges."""
    n = len(succ)
    index, low, comp = [-1] * n, [0] * n, [-1] * n
    stack: list[int] = []
    counter = parts = 0
    for root in range(n):
        if index[root] >= 0:
            continue
        work = [(root, bits(succ[root]))]
        index[root] = low[root] = counter
        counter += 1
        stack.append(root)
        while work:
            v, it = work[-1]
            for w in it:
                if index[w] < 0:
                    index[w] = low[w] = counter
                    counter += 1
                    stack.append(w)
                    work.append((w, bits(succ[w])))
                    break
                if comp[w] < 0:
                    low[v] = min(low[v], index[w])
            else:
                work.pop()
                if work:
                    low[work[-1][0]] = min(low[work[-1][0]], low[v])
                if low[v] == index[v]:
                    while True:
                        w = stack.pop()
                        comp[w] = parts
                        if w == v:
                            break
                    parts += 1
    return comp


def topological(succ: list[int]) -> list[int]:
    """Vertices in an order that all edges follow; raises on a cycle."""
    n = len(succ)
    waiting = [0] * n
    for x in succ:
        for w in bits(x):
            waiting[w] += 1
    ready = [v for v in range(n) if not waiting[v]]
    out = []
    while ready:
        v = ready.pop()
        out.append(v)
        for w in bits(succ[v]):
            waiting[w] -= 1
            if not waiting[w]:
                ready.append(w)
    if len(out) < n:
        raise ValueError("the graph has a cycle")
    return out


def reach(succ: list[int]) -> list[int]:
    """Vertices reachable from each, by at least one edge; cycles are allowed."""
    comp = strong_components(succ)
    parts = max(comp, default=-1) + 1
    members, out = [0] * parts, [0] * parts
    for v, c in enumerate(comp):
        members[c] |= 1 << v
    size = [m.bit_count() for m in members]
    by_part: list[list[int]] = [[] for _ in range(parts)]
    for v, c in enumerate(comp):
        by_part[c].append(v)
    for c in range(parts):  # successors' components have smaller numbers
        got = 0
        for v in by_part[c]:
            for w in bits(succ[v]):
                if comp[w] != c:
                    got |= out[comp[w]] | members[comp[w]]
                elif size[c] > 1 or w == v:
                    got |= members[c]
        out[c] = got
    return [out[c] for c in comp]


def in_order(names: list[Node], succ: list[int]) -> tuple[list[Node], list[int]]:
    """The same graph with its vertices numbered in topological order; raises on a cycle."""
    order = topological(succ)
    place = {v: k for k, v in enumerate(order)}
    moved = []
    for v in order:
        x = 0
        for w in bits(succ[v]):
            x |= 1 << place[w]
        moved.append(x)
    return [names[v] for v in order], moved


def reduce(succ: list[int], keep: int = -1) -> list[int]:
    """Successors left by the transitive reduction of the subgraph induced by the bit set keep.

    Vertices must be numbered in topological order; one numbering serves every induced subgraph. The
    nearest successor is then the lowest bit, and whatever it reaches needs no edge of its own, so a
    vertex costs as many steps as it keeps edges.
    """
    n = len(succ)
    below = [0] * n
    left = [0] * n
    for v in range(n - 1, -1, -1):
        if keep >= 0 and not keep >> v & 1:
            continue
        own = succ[v] & keep if keep >= 0 else succ[v]
        reached = own
        while own:
            low = own & -own
            w = low.bit_length() - 1
            left[v] |= low
            reached |= below[w]
            own &= ~(below[w] | low)
        below[v] = reached
    return left
