"""Random graphs side by side in one edge list, and their true distances."""

from __future__ import annotations

import random

INF = float("inf")


def random_graphs(count: int, size: int, seed: int, weights=(1, 1.5, 2, 3, 4, 6)) -> list[tuple[int, int, float]]:
    """Undirected edges; graph g has vertices 1000 g + i."""
    rng = random.Random(seed)
    out = []
    for g in range(count):
        some = rng.choice((weights, (1,)))
        for i in range(size):
            for j in range(i + 1, size):
                if rng.random() < 0.3:
                    out.append((1000 * g + i, 1000 * g + j, float(rng.choice(some))))
    return out


def true_distances(edges, k: float) -> dict[tuple[int, int], float]:
    """By relaxation over every vertex of each graph, up to k."""
    groups: dict[int, dict] = {}
    for u, v, w in edges:
        d = groups.setdefault(u // 1000, {})
        for a, b in ((u, v), (v, u)):
            d[a, b] = min(w, d.get((a, b), INF))
    out = {}
    for d in groups.values():
        names = sorted({x for p in d for x in p})
        for m in names:
            for a in names:
                for b in names:
                    x = d.get((a, m), INF) + d.get((m, b), INF)
                    if a != b and x < d.get((a, b), INF):
                        d[a, b] = x
        out |= {p: w for p, w in d.items() if w <= k}
    return out
