"""Sequential algorithms on arrays, run inside a block."""

from __future__ import annotations

import heapq

import numpy as np


class LabelUnion:
    """Sets of equivalent labels; the smallest label stands for its set."""

    def __init__(self) -> None:
        self.up: dict[int, int] = {}

    def of(self, x: int) -> int:
        """The standing label of x (x itself if nothing was said about it)."""
        up = self.up
        if x not in up:
            return x
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def add(self, a: int, b: int) -> None:
        self.up.setdefault(a, a)
        self.up.setdefault(b, b)
        a, b = self.of(a), self.of(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)

    def consolidate(self) -> dict[int, int]:
        return {x: self.of(x) for x in self.up}


def local_components(n: int, src: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """Smallest index of each vertex's component over undirected edges, by hooking and jumping."""
    label = np.arange(n)
    while len(src):
        a, b = label[src], label[dst]
        low = np.minimum(a, b)
        before = label.copy()
        np.minimum.at(label, a, low)
        np.minimum.at(label, b, low)
        while True:
            jumped = label[label]
            if (jumped == label).all():
                break
            label = jumped
        if (label == before).all():
            break
    return label


def bfs_components(indptr: np.ndarray, targets: np.ndarray, n: int) -> np.ndarray:
    """The same by breadth-first search; edges need both directions."""
    label = np.full(n, -1)
    for s in range(n):
        if label[s] >= 0:
            continue
        label[s] = s
        wave = np.array([s])
        while len(wave):
            near = np.concatenate([targets[indptr[i] : indptr[i + 1]] for i in wave if i < len(indptr) - 1] or [np.zeros(0, int)])
            wave = np.unique(near[label[near] < 0])
            label[wave] = s
    return label


def dijkstra(indptr: np.ndarray, targets: np.ndarray, weights: np.ndarray, distance: np.ndarray, seeds: np.ndarray) -> np.ndarray:
    """Relax from ``seeds`` until nothing shrinks; indexes past the rows have no out-edges."""
    distance = distance.copy()
    heap = [(float(distance[i]), int(i)) for i in seeds]
    heapq.heapify(heap)
    rows = len(indptr) - 1
    while heap:
        d, i = heapq.heappop(heap)
        if d > distance[i] or i >= rows:
            continue
        for t, w in zip(targets[indptr[i] : indptr[i + 1]], weights[indptr[i] : indptr[i + 1]], strict=True):
            if d + w < distance[t]:
                distance[t] = d + w
                heapq.heappush(heap, (float(d + w), int(t)))
    return distance


def schedule(indptr: np.ndarray, targets: np.ndarray, n: int, position: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Waves of a scan in the order of ``position``: vertices by wave, and where waves end.

    Of two neighbours the earlier one lies in an earlier wave, so working a wave at once gives what
    the scan one by one gives.  Targets past ``n`` are no part of the scan.  Every edge is visited
    once.
    """
    src = np.repeat(np.arange(n), np.diff(indptr))
    inner = (targets < n) & (targets != src)
    a, b = src[inner], targets[inner].astype(np.int64)
    swap = position[a] > position[b]
    first, then = np.where(swap, b, a), np.where(swap, a, b)
    order = np.argsort(first, kind="stable")
    first, then = first[order], then[order]
    start = np.searchsorted(first, np.arange(n + 1))
    waiting = np.bincount(then, minlength=n)
    waves, wave = [], np.flatnonzero(waiting == 0)
    while len(wave):
        waves.append(wave[np.argsort(position[wave], kind="stable")])
        count = start[wave + 1] - start[wave]
        at = np.repeat(start[wave] - np.cumsum(count) + count, count) + np.arange(int(count.sum()))
        reached, times = np.unique(then[at], return_counts=True)
        waiting[reached] -= times
        wave = reached[waiting[reached] == 0]
    ends = np.concatenate([[0], np.cumsum([len(w) for w in waves])]).astype(np.int64)
    return (np.concatenate(waves) if waves else np.zeros(0, np.int64)), ends


def greedy_matching(edges: list[tuple[int, int, float]]) -> list[tuple[int, int]]:
    """A maximal matching by falling weight (ties by ids)."""
    used: set[int] = set()
    out = []
    for u, v, _ in sorted(edges, key=lambda e: (-e[2], e[0], e[1])):
        if u != v and u not in used and v not in used:
            used.update((u, v))
            out.append((u, v))
    return out


def heavy_matching(n: int, u: np.ndarray, v: np.ndarray, w: np.ndarray, rng: np.random.Generator) -> np.ndarray:
    """Partner of every vertex, -1 if none: edges heavier than all that touch them pair up until none is left."""
    mate = np.full(n, -1)
    rank = np.empty(len(u), dtype=np.int64)
    rank[np.lexsort((rng.random(len(u)), w))] = np.arange(len(u))  # ties at random
    while len(u):
        best = np.full(n, -1)
        np.maximum.at(best, u, rank), np.maximum.at(best, v, rank)
        win = (best[u] == rank) & (best[v] == rank)
        mate[u[win]], mate[v[win]] = v[win], u[win]
        left = (mate[u] < 0) & (mate[v] < 0)
        u, v, rank = u[left], v[left], rank[left]
    return mate


def multilevel_kway(weight: np.ndarray, src: np.ndarray, dst: np.ndarray, w: np.ndarray, k: int, target: int, seed: int = 0, least_shrink: float = 0.05) -> np.ndarray:
    """``kway`` of a graph (both directions of its edges) that is first coarsened by matching.

    Rounds end at ``target`` vertices, or when one removes no more than ``least_shrink`` of them.
    """
    n, rng = len(weight), np.random.default_rng(seed)
    label = np.arange(n)
    while n > target:
        one = src < dst
        mate = heavy_matching(n, src[one], dst[one], w[one], rng)
        host, to = np.unique(np.where(mate < 0, np.arange(n), np.minimum(mate, np.arange(n))), return_inverse=True)
        m = len(host)
        label, weight = to[label], np.bincount(to, weights=weight, minlength=m)
        a, b = to[src], to[dst]
        away = a != b
        pair, place = np.unique(a[away] * m + b[away], return_inverse=True)
        src, dst, w = pair // m, pair % m, np.bincount(place, weights=w[away], minlength=len(pair))
        n, before = m, n
        if before - n <= least_shrink * before:
            break
    at = np.lexsort((dst, src))
    indptr = np.concatenate([[0], np.cumsum(np.bincount(src, minlength=n))])
    return kway(weight, indptr, dst[at], w[at], k, seed)[label]


def kway(weight: np.ndarray, indptr: np.ndarray, targets: np.ndarray, w: np.ndarray, k: int, seed: int = 0, slack: float = 1.1, passes: int = 8) -> np.ndarray:
    """Blocks of a small weighted graph: greedy region growing, then gain moves under a cap."""
    n = len(weight)
    rng = np.random.default_rng(seed)
    part = np.full(n, -1)
    goal = weight.sum() / max(1, k)
    order = rng.permutation(n)
    at = 0
    for p in range(k):
        load, heap, gain = 0.0, [], {}
        while load < goal:
            seedling = None
            while heap:
                g, v = heapq.heappop(heap)
                if part[v] < 0 and -g == gain.get(v):
                    seedling = v
                    break
            if seedling is None:
                while at < n and part[order[at]] >= 0:
                    at += 1
                if at == n:
                    break
                seedling = int(order[at])
            if load and load + weight[seedling] > goal * slack:
                break
            part[seedling] = p
            load += weight[seedling]
            for t, x in zip(targets[indptr[seedling] : indptr[seedling + 1]], w[indptr[seedling] : indptr[seedling + 1]], strict=True):
                if part[t] < 0:
                    gain[int(t)] = gain.get(int(t), 0.0) + float(x)
                    heapq.heappush(heap, (-gain[int(t)], int(t)))
    load = np.bincount(part[part >= 0], weights=weight[part >= 0], minlength=k)
    for v in np.flatnonzero(part < 0):
        part[v] = int(load.argmin())
        load[part[v]] += weight[v]
    for _ in range(passes):
        moved = 0
        for v in rng.permutation(n):
            near = np.bincount(part[targets[indptr[v] : indptr[v + 1]]], weights=w[indptr[v] : indptr[v + 1]], minlength=k)
            room = load + weight[v] <= goal * slack
            room[part[v]] = True
            best = int(np.where(room, near, -1).argmax())
            if best != part[v] and near[best] > near[part[v]]:
                load[part[v]] -= weight[v]
                load[best] += weight[v]
                part[v] = best
                moved += 1
        if not moved:
            break
    return part
