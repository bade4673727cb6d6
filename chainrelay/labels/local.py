"""Densest subgraphs, cores and greedy covers of one group's relay graphs, in memory of one task.

Edges are (p, q) pairs; the two sides are kept apart, so a vertex may stand on both.
"""

from __future__ import annotations

import heapq
from collections import defaultdict, deque


def adjacency(edges: list[tuple]) -> dict:
    near = defaultdict(set)
    for p, q in edges:
        near[0, p].add((1, q))
        near[1, q].add((0, p))
    return near


def cores(edges: list[tuple]) -> dict:
    """Core number of each (side, vertex) by least-degree peeling with buckets of degrees."""
    near = adjacency(edges)
    degree = {v: len(n) for v, n in near.items()}
    heap = [(d, v) for v, d in degree.items()]
    heapq.heapify(heap)
    out, level = {}, 0
    while heap:
        d, v = heapq.heappop(heap)
        if v in out or d != degree[v]:
            continue
        level = max(level, d)
        out[v] = level
        for w in near[v]:
            if w not in out and degree[w] > d:
                degree[w] -= 1
                heapq.heappush(heap, (degree[w], w))
    return out


def induced(edges: list[tuple], kept: set) -> list[tuple]:
    return [(p, q) for p, q in edges if (0, p) in kept and (1, q) in kept]


def density(edges: list[tuple]) -> float:
    """Edges for each vertex that has one."""
    return len(edges) / (len({p for p, _ in edges}) + len({q for _, q in edges})) if edges else 0.0


def top_core(edges: list[tuple]) -> tuple[int, list[tuple]]:
    """(rank, edges of the core of largest number)."""
    found = cores(edges)
    rank = max(found.values(), default=0)
    return rank, induced(edges, {v for v, c in found.items() if c == rank})


def peeled(edges: list[tuple]) -> list[tuple]:
    """The densest of the subgraphs that least-degree peeling passes: at least half the best density."""
    near = adjacency(edges)
    degree = {v: len(n) for v, n in near.items()}
    heap = [(d, v) for v, d in degree.items()]
    heapq.heapify(heap)
    left, gone, order = len(edges), set(), []
    best, best_at = left / max(1, len(degree)), 0
    while heap:
        d, v = heapq.heappop(heap)
        if v in gone or d != degree[v]:
            continue
        gone.add(v)
        order.append(v)
        left -= d
        for w in near[v]:
            if w not in gone:
                degree[w] -= 1
                heapq.heappush(heap, (degree[w], w))
        rest = len(degree) - len(order)
        if rest and left / rest > best:
            best, best_at = left / rest, len(order)
    return induced(edges, set(degree) - set(order[:best_at]))


def exact(edges: list[tuple]) -> list[tuple]:
    """The densest subgraph by minimum cuts: guess a density, keep the source side, until it can't be raised."""
    best = peeled(edges)
    while True:
        guess = density(best)
        kept = _source_side(edges, guess)
        found = induced(edges, kept)
        if not found or density(found) <= guess + 1e-12:
            return best
        best = found


def _source_side(edges: list[tuple], guess: float) -> set:
    """Vertices of a set that maximises edges - guess * vertices: source -> edge (1) -> both ends -> sink (guess)."""
    scale = 1 << 20
    cost = int(guess * scale) + 1  # a little above, so that equal density gives nothing
    graph: dict = defaultdict(dict)

    def arc(a, b, c):
        graph[a][b] = graph[a].get(b, 0) + c
        graph[b].setdefault(a, 0)

    for e in edges:
        arc("s", ("e", e), scale)
        for v in ((0, e[0]), (1, e[1])):
            arc(("e", e), v, scale * 2)
    for v in adjacency(edges):
        arc(v, "t", cost)
    while True:  # Dinic: levels, then blocking flow without recursion
        level, queue = {"s": 0}, deque(["s"])
        while queue:
            a = queue.popleft()
            for b, c in graph[a].items():
                if c > 0 and b not in level:
                    level[b] = level[a] + 1
                    queue.append(b)
        if "t" not in level:
            return {v for v in level if isinstance(v, tuple) and v[0] in (0, 1)}
        todo = {a: list(graph[a]) for a in level}
        path = ["s"]
        while path:
            a = path[-1]
            if a == "t":
                push = min(graph[x][y] for x, y in zip(path, path[1:], strict=False))
                for x, y in zip(path, path[1:], strict=False):
                    graph[x][y] -= push
                    graph[y][x] += push
                while len(path) > 1 and graph[path[-2]][path[-1]] > 0:
                    path.pop()
                path.pop()
                continue
            while todo[a] and not (graph[a][todo[a][-1]] > 0 and level.get(todo[a][-1]) == level[a] + 1):
                todo[a].pop()
            if todo[a]:
                path.append(todo[a][-1])
            else:
                path.pop()
                if path:
                    todo[path[-1]].pop()


PICK = {"peel": peeled, "exact": exact, "core": lambda edges: top_core(edges)[1]}


def cover_greedy(relays: dict, densest: str = "peel") -> list[tuple]:
    """(round, relay, p, q): in each round the relay whose chosen subgraph covers most for its vertices; every relay is tried every round."""
    left = {r: set(e) for r, e in relays.items()}
    out, turn = [], 0
    while any(left.values()):
        turn += 1
        best = None
        for r in sorted(left):
            if left[r]:
                found = PICK[densest](sorted(left[r]))
                key = (density(found), -r)
                if best is None or key > best[0]:
                    best = (key, r, found)
        _, r, found = best
        out.extend((turn, r, p, q) for p, q in found)
        taken = set(found)
        for other in left.values():
            other -= taken
    return out


def cover_ranked(relays: dict) -> list[tuple]:
    """The same with the top core and a queue of bounds: a relay's rank never grows, so only relays whose bound is above the best found are recomputed."""
    left = {r: set(e) for r, e in relays.items() if e}
    holders = defaultdict(list)
    for r, edges in left.items():
        for e in edges:
            holders[e].append(r)
    bounds = [(-max(1, len(e)), r, None) for r, e in left.items()]  # nothing is known yet
    heapq.heapify(bounds)
    version = dict.fromkeys(left, 0)
    out, turn = [], 0
    while bounds:
        bound, r, found = heapq.heappop(bounds)
        if not left[r]:
            continue
        if found is None or found[0] != version[r]:
            rank, core = top_core(sorted(left[r]))
            heapq.heappush(bounds, (-rank, r, (version[r], core)))
            continue
        turn += 1
        taken = found[1]
        out.extend((turn, r, p, q) for p, q in taken)
        for e in taken:
            for other in holders[e]:
                left[other].discard(e)
                version[other] += 1
        if left[r]:
            heapq.heappush(bounds, (bound, r, None))
    return out
