"""The k cheapest trees that connect keywords: exact, and two approximations.

A keyword is a leaf: paths do not go through it. Trees are known by their sets of edges; leaves that are not keywords
are cut off, equal trees count once, and ties go by number of edges, then edge names.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

from attrloom.plans.graph import SearchGraph


@dataclass(frozen=True)
class QueryTree:
    edges: frozenset[str]
    cost: float

    @property
    def id(self) -> str:
        return "|".join(sorted(self.edges))

    def key(self) -> tuple:
        return (round(self.cost, 9), len(self.edges), sorted(self.edges))

    def features(self, g: SearchGraph) -> dict[str, float]:
        out: dict[str, float] = {}
        for e in self.edges:
            for f, x in g.edges[e].features:
                out[f] = out.get(f, 0.0) + x
        return out


def tree(g: SearchGraph, edges: frozenset[str], terminals: list[str]) -> QueryTree:
    """Without leaves that are no keyword."""
    edges = set(edges)
    while True:
        degree: dict[str, list[str]] = {}
        for e in edges:
            degree.setdefault(g.edges[e].a, []).append(e)
            degree.setdefault(g.edges[e].b, []).append(e)
        loose = {v[0] for n, v in degree.items() if len(v) == 1 and n not in terminals}
        if not loose:
            return QueryTree(frozenset(edges), sum(g.cost(e) for e in edges))
        edges -= loose


def nodes_of(g: SearchGraph, edges) -> set[str]:
    return {n for e in edges for n in (g.edges[e].a, g.edges[e].b)}


def kbest_exact(g: SearchGraph, terminals: list[str], k: int, slack: int = 8, most: int = 400_000) -> list[QueryTree]:
    """Partial trees in the order of cost. A partial tree has a root, the keywords it covers and its edges; it grows by an
    edge from its root, or meets another with the same root, other keywords and no other node in common. Each root and
    set of keywords keeps ``k + slack`` partial trees."""
    if len(terminals) == 1:
        return [QueryTree(frozenset(), 0.0)]
    full = (1 << len(terminals)) - 1
    keep = k + slack
    queue: list[tuple] = []
    count = 0
    for i, t in enumerate(terminals):
        heapq.heappush(queue, (0.0, 0, count, t, 1 << i, frozenset(), frozenset([t])))
        count += 1
    done: dict[tuple[str, int], list[tuple]] = {}
    found: dict[frozenset[str], QueryTree] = {}
    while queue and count < most:
        cost, _, _, root, mask, edges, inside = heapq.heappop(queue)
        if len(found) >= k and cost > sorted(t.cost for t in found.values())[k - 1] + 1e-9:
            break
        here = done.setdefault((root, mask), [])
        if len(here) >= keep or any(x[1] == edges for x in here):
            continue
        here.append((cost, edges, inside))
        if mask == full:
            t = tree(g, edges, terminals)
            found.setdefault(t.edges, t)
            continue
        if g.kinds[root] != "keyword" or not edges:
            for e in g.adjacent[root]:
                n = g.edges[e].other(root)
                if n in inside or (g.kinds[n] == "keyword" and n not in terminals):
                    continue
                if g.kinds[n] == "keyword":
                    bit = 1 << terminals.index(n)
                    if mask & bit:
                        continue
                    continue  # a keyword is met from its own side
                heapq.heappush(queue, (cost + g.cost(e), len(edges) + 1, count, n, mask, edges | {e}, inside | {n}))
                count += 1
        for other in range(1, full):
            if other & mask:
                continue
            for c2, e2, in2 in done.get((root, other), []):
                if len(inside & in2) == 1:
                    heapq.heappush(queue, (cost + c2, len(edges) + len(e2), count, root, mask | other, edges | e2, inside | in2))
                    count += 1
    return sorted(found.values(), key=QueryTree.key)[:k]


def _paths(g: SearchGraph, start: str, banned: frozenset[str], ends: set[str]) -> dict[str, tuple[float, frozenset[str]]]:
    best: dict[str, tuple[float, frozenset[str]]] = {}
    queue: list[tuple] = [(0.0, start, frozenset())]
    while queue:
        d, n, path = heapq.heappop(queue)
        if n in best:
            continue
        best[n] = (d, path)
        if g.kinds[n] == "keyword" and n != start:
            continue
        for e in g.adjacent[n]:
            m = g.edges[e].other(n)
            if e not in banned and m not in best and (g.kinds[m] != "keyword" or m in ends):
                heapq.heappush(queue, (d + g.cost(e), m, path | {e}))
    return best


def _spanning(g: SearchGraph, edges: set[str], terminals: list[str]) -> frozenset[str]:
    """A cheapest tree inside ``edges``."""
    group: dict[str, str] = {}

    def find(n: str) -> str:
        while group.setdefault(n, n) != n:
            n = group[n]
        return n

    out = set()
    for e in sorted(edges, key=lambda e: (g.cost(e), e)):
        a, b = find(g.edges[e].a), find(g.edges[e].b)
        if a != b:
            group[a] = b
            out.add(e)
    return frozenset(out)


def closure_tree(g: SearchGraph, terminals: list[str], banned: frozenset[str] = frozenset()) -> QueryTree | None:
    """Cheapest paths between keywords, joined cheapest first; at most twice the least cost."""
    reach = {t: _paths(g, t, banned, set(terminals)) for t in terminals}
    joined, edges = {terminals[0]}, set()
    while len(joined) < len(terminals):
        options = [(reach[a][b][0], a, b) for a in joined for b in terminals if b not in joined and b in reach[a]]
        if not options:
            return None
        _, a, b = min(options)
        edges |= reach[a][b][1]
        joined.add(b)
    return tree(g, _spanning(g, edges, terminals), terminals)


def local_search_tree(g: SearchGraph, terminals: list[str], banned: frozenset[str] = frozenset(), rounds: int = 20) -> QueryTree | None:
    """Starts from the closure's tree; drops its costliest loose path and joins the two parts again by the cheapest path,
    while the cost falls."""
    best = closure_tree(g, terminals, banned)
    for _ in range(rounds if best else 0):
        improved = None
        for e in sorted(best.edges, key=lambda e: -g.cost(e)):
            rest = best.edges - {e}
            part = {g.edges[e].a}
            grew = True
            while grew:
                grew = False
                for x in rest:
                    a, b = g.edges[x].a, g.edges[x].b
                    if (a in part) != (b in part):
                        part |= {a, b}
                        grew = True
            other = nodes_of(g, best.edges) - part
            options = []
            for n in part:
                if g.kinds[n] == "keyword" and len(part) > 1:
                    continue
                options += [(d, sorted(p), p) for m, (d, p) in _paths(g, n, banned, set(terminals)).items() if m in other and (g.kinds[m] != "keyword" or len(other) == 1)]
            if options:
                t = tree(g, _spanning(g, set(rest) | min(options)[2], terminals), terminals)
                if t.cost < best.cost - 1e-9 and all(x in nodes_of(g, t.edges) for x in terminals):
                    improved = t
                    break
        if improved is None:
            break
        best = improved
    return best


def kbest(g: SearchGraph, terminals: list[str], k: int, method: str = "auto") -> list[QueryTree]:
    """The ``k`` cheapest trees. ``exact``, ``closure`` and ``local`` name the method; ``auto`` is exact for up to six
    keywords and 20,000 nodes. Approximate trees come by leaving out each edge of trees already found."""
    if not terminals or any(t not in g.kinds for t in terminals):
        return []
    if method == "auto":
        method = "exact" if len(terminals) <= 6 and len(g.kinds) <= 20_000 else "closure"
    if method == "exact":
        return kbest_exact(g, terminals, k)
    one = closure_tree if method == "closure" else local_search_tree
    if len(terminals) == 1:
        return [QueryTree(frozenset(), 0.0)]
    first = one(g, terminals)
    queue = [(first.key(), frozenset(), first)] if first else []
    found: dict[frozenset[str], QueryTree] = {}
    tried = {frozenset()}
    while queue and len(found) < k:
        queue.sort(key=lambda x: x[0])
        _, banned, t = queue.pop(0)
        found.setdefault(t.edges, t)
        for e in sorted(t.edges):
            out = banned | {e}
            if out not in tried:
                tried.add(out)
                if (n := one(g, terminals, out)) is not None:
                    queue.append((n.key(), out, n))
    return sorted(found.values(), key=QueryTree.key)
