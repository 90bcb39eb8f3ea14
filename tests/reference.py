"""Plain Python answers for small graphs."""

import heapq


def heap_trace(arcs, source=0):
    """Dijkstra's search, step by step. arcs: (src, dst, w). Returns order [(v, d)], parents, and a list of
    (src, dst, category, compared source or None, vacuous)."""
    out = {}
    for a, b, w in arcs:
        out.setdefault(a, []).append((b, w))
    best, parent, done, order, trace = {source: 0}, {}, set(), [], []
    queue = [(0, source)]
    while queue:
        d, u = heapq.heappop(queue)
        if u in done or d > best[u]:
            continue
        done.add(u)
        order.append((u, d))
        for v, w in sorted(out.get(u, [])):
            t, known = d + w, best.get(v)
            before = parent.get(v)
            if known is None or t < known:
                trace.append((u, v, "I", before, known is None))
                best[v], parent[v] = t, u
                heapq.heappush(queue, (t, v))
            else:
                trace.append((u, v, "II", before, False))
    return order, parent, trace


def kruskal(edges):
    """edges: (a, b, w). The accepted ones, by (w, a, b)."""
    up = {}

    def top(x):
        while up.get(x, x) != x:
            x = up[x]
        return x

    taken = []
    for w, a, b in sorted((w, a, b) for a, b, w in edges):
        if top(a) != top(b):
            up[top(a)] = top(b)
            taken.append((a, b))
    return sorted(taken)
