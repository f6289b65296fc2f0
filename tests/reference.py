"""Exact single-machine answers."""

from __future__ import annotations

import heapq
from collections import defaultdict


def components(vertices, edges):
    up = {v: v for v in vertices}

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        if a != b:
            up[max(a, b)] = min(a, b)
    return {v: find(v) for v in vertices}


def dijkstra(edges, sources):
    near = defaultdict(list)
    for a, b, w in edges:
        near[a].append((b, w))
    dist, heap = {}, [(0.0, s) for s in sources]
    while heap:
        d, v = heapq.heappop(heap)
        if v in dist:
            continue
        dist[v] = d
        for u, w in near[v]:
            if u not in dist:
                heapq.heappush(heap, (d + w, u))
    return dist


def pagerank(vertices, edges, rounds, d=0.85, dangling="spread"):
    n, out = len(vertices), defaultdict(list)
    for a, b in edges:
        out[a].append(b)
    rank = {v: 1 / n for v in vertices}
    for _ in range(rounds):
        got, lost = defaultdict(float), 0.0
        for v in vertices:
            if out[v]:
                for u in out[v]:
                    got[u] += rank[v] / len(out[v])
            elif dangling == "spread":
                lost += rank[v] / n
            elif dangling == "self":
                got[v] += rank[v]
        rank = {v: (1 - d) / n + d * (got[v] + lost) for v in vertices}
    return rank


def core_numbers(vertices, edges):
    near = defaultdict(set)
    for a, b in edges:
        near[a].add(b)
    core, left, k = {}, set(vertices), 0
    while left:
        low = [v for v in left if len(near[v] & left) <= k]
        if not low:
            k += 1
            continue
        for v in low:
            core[v] = k
            left.discard(v)
    return core
