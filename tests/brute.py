"""Nested loops and breadth-first search on small graphs."""

from collections import deque
from itertools import product


def neighbours(edges):
    out = {}
    for a, b in edges:
        if a != b:
            out.setdefault(a, set()).add(b)
            out.setdefault(b, set()).add(a)
    return out


def distances(adj, start):
    seen, queue = {start: 0}, deque([start])
    while queue:
        v = queue.popleft()
        for u in adj.get(v, ()):
            if u not in seen:
                seen[u] = seen[v] + 1
                queue.append(u)
    return seen


def matches(labels, edges, pattern, injective=True):
    adj = neighbours(edges)
    dist = {v: distances(adj, v) for v in labels}
    order = sorted(pattern.labels)
    out = set()

    def go(k, chosen):
        if k == len(order):
            out.add(tuple(chosen[q] for q in order))
            return
        q = order[k]
        for v in labels:
            if labels[v] != pattern.labels[q] or (injective and v in chosen.values()):
                continue
            ok = all(0 < dist[v].get(chosen[x.other(q)], 99) <= x.upper for x in pattern.edges if q in (x.qi, x.qj) and x.other(q) in chosen)
            if ok:
                go(k + 1, chosen | {q: v})

    go(0, {})
    return out


def paths(adj, a, b, upper):
    """All simple paths from a to b of at most upper edges."""
    out, stack = [], [[a]]
    while stack:
        p = stack.pop()
        if p[-1] == b and len(p) > 1:
            out.append(p)
            continue
        if len(p) <= upper:
            stack.extend([*p, u] for u in adj.get(p[-1], ()) if u not in p)
    return out


def fixpoint(pattern, pairs):
    """Pruned pair sets {e: {(vi, vj)}} by repeated removal."""
    pairs = {e: set(p) for e, p in pairs.items()}
    while True:
        level = {}
        for x in pattern.edges:
            for q, side in ((x.qi, 0), (x.qj, 1)):
                mine = {p[side] for p in pairs[x.e]}
                level[q] = level.get(q, mine) & mine
        nxt = {x.e: {(a, b) for a, b in pairs[x.e] if a in level[x.qi] and b in level[x.qj]} for x in pattern.edges}
        if nxt == pairs:
            return pairs
        pairs = nxt


__all__ = ["distances", "fixpoint", "matches", "neighbours", "paths", "product"]
