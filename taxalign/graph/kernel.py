"""Single-task kernels: insertion under bag constraints, flows, exact search, walks."""

from __future__ import annotations

from collections import deque

import numpy as np


class Clusters:
    """Union-find whose clusters know, per bag, the one key they hold."""

    def __init__(self, n: int, keys: list[dict]):
        self.parent = list(range(n))
        self.keys = [dict(k) for k in keys]

    def find(self, x: int) -> int:
        parent = self.parent
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    def join(self, a: int, b: int) -> bool:
        """Unite the clusters of a and b unless a bag forbids it; true if they are one afterwards."""
        a, b = self.find(a), self.find(b)
        if a == b:
            return True
        small, large = self.keys[a], self.keys[b]
        if len(small) > len(large):
            a, b, small, large = b, a, large, small
        for bag, key in small.items():
            if large.get(bag, key) != key:
                return False
        large.update(small)
        self.parent[a] = b
        self.keys[a] = {}
        return True


def insert_in_order(n: int, u: list[int], v: list[int], keys: list[dict]) -> tuple[np.ndarray, np.ndarray]:
    """(kept, cluster) for edges inserted in the order given."""
    clusters = Clusters(n, keys)
    kept = np.fromiter((clusters.join(a, b) for a, b in zip(u, v, strict=True)), bool, len(u))
    return kept, np.fromiter((clusters.find(i) for i in range(n)), np.int64, n)


class Flow:
    """Max-flow on an undirected graph, from one node to any of a set; touches only what it reaches."""

    def __init__(self, n: int):
        self.near: list[dict[int, float]] = [{} for _ in range(n)]

    def add(self, a: int, b: int, w: float) -> None:
        if a != b and w > 0:
            self.near[a][b] = self.near[a].get(b, 0.0) + w
            self.near[b][a] = self.near[b].get(a, 0.0) + w

    def drop(self, a: int, b: int) -> None:
        self.near[a].pop(b, None)
        self.near[b].pop(a, None)

    def cut(self, source: int, sinks: set[int]) -> tuple[float, set[tuple[int, int]]]:
        """(weight, edges (inside, outside)) of a least cut between source and all sinks."""
        room: dict[tuple[int, int], float] = {}
        left = lambda a, b: room.get((a, b), self.near[a][b])
        total = 0.0
        while True:
            came = {source: source}
            queue, end = deque([source]), -1
            while queue and end < 0:
                a = queue.popleft()
                for b in self.near[a]:
                    if b not in came and left(a, b) > 1e-12:
                        came[b] = a
                        if b in sinks:
                            end = b
                            break
                        queue.append(b)
            if end < 0:
                break
            path, b = [], end
            while b != source:
                path.append((came[b], b))
                b = came[b]
            push = min(left(*e) for e in path)
            for a, b in path:
                room[a, b] = left(a, b) - push
                room[b, a] = left(b, a) + push
            total += push
        return total, {(a, b) for a in came for b in self.near[a] if b not in came}


def isolation(n: int, edges: list[tuple[int, int, float]], terminals: list[int], drop: str = "heaviest") -> set[int]:
    """Numbers of the edges cut when every terminal is isolated from the others, one cut left out.

    Leaving out the heaviest keeps the ratio 2 - 2/m; ``lightest`` and ``none`` are options.
    """
    if len(terminals) < 2:
        return set()
    flow, number = Flow(n), {}
    for k, (a, b, w) in enumerate(edges):
        flow.add(a, b, w)
        number.setdefault((min(a, b), max(a, b)), []).append(k)
    others = set(terminals)
    cuts = []
    for t in terminals:
        weight, cut = flow.cut(t, others - {t})
        cuts.append((weight, t, cut))
    cuts.sort(key=lambda c: (c[0], c[1]))
    if drop == "heaviest":
        cuts = cuts[:-1]
    elif drop == "lightest":
        cuts = cuts[1:]
    elif drop != "none":
        raise ValueError("drop must be heaviest, lightest or none")
    return {k for _, _, cut in cuts for a, b in cut for k in number[min(a, b), max(a, b)]}


def labels(n: int, edges: list[tuple[int, int, float]], gone: set[int]) -> list[int]:
    clusters = Clusters(n, [{} for _ in range(n)])
    for k, (a, b, _) in enumerate(edges):
        if k not in gone:
            clusters.join(a, b)
    return [clusters.find(i) for i in range(n)]


def separate(n: int, edges: list[tuple[int, int, float]], gone: set[int], bags: dict) -> set[int]:
    """More edges to cut so that no bag (id to {node: key}) has two keys in one component.

    Violated pairs are taken by bag and nodes; connection is tested again after every cut.
    """
    gone = set(gone)
    flow, number = Flow(n), {}
    for k, (a, b, w) in enumerate(edges):
        number.setdefault((min(a, b), max(a, b)), []).append(k)
        if k not in gone:
            flow.add(a, b, w)
    label = labels(n, edges, gone)
    fresh = n
    for bag in sorted(bags):
        nodes = sorted(bags[bag])
        # only nodes that share a component can clash
        while True:
            seen: dict[int, list[int]] = {}
            for x in nodes:
                seen.setdefault(label[x], []).append(x)
            pair = next(
                ((x, y) for same in seen.values() for x in same[:1] for y in same[1:] if bags[bag][x] != bags[bag][y]), None
            )
            if pair is None:
                break
            _, cut = flow.cut(pair[0], {pair[1]})
            for a, b in cut:
                gone.update(number[min(a, b), max(a, b)])
                flow.drop(a, b)
            # only the component that was cut changes its label
            label[pair[0]] = fresh
            queue = deque([pair[0]])
            while queue:
                for b in flow.near[queue.popleft()]:
                    if label[b] != fresh:
                        label[b] = fresh
                        queue.append(b)
            fresh += 1
    return gone


def exact(n: int, edges: list[tuple[int, int, float]], keys: list[dict]) -> tuple[float, list[bool]]:
    """(cost, kept) of the cheapest valid cut: branch and bound over edges, heaviest first."""
    order = sorted(range(len(edges)), key=lambda k: (-edges[k][2], edges[k][:2]))
    best: list = [float("inf"), [False] * len(edges)]

    def go(at: int, clusters: Clusters, cost: float, apart: set[tuple[int, int]]) -> None:
        if cost >= best[0] - 1e-12:
            return
        while at < len(order) and clusters.find(edges[order[at]][0]) == clusters.find(edges[order[at]][1]):
            at += 1
        if at == len(order):
            total = sum(w for a, b, w in edges if clusters.find(a) != clusters.find(b))
            if total < best[0] - 1e-12:
                best[0] = total
                best[1] = [clusters.find(a) == clusters.find(b) for a, b, _ in edges]
            return
        a, b, w = edges[order[at]]
        trial = Clusters(0, [])
        trial.parent, trial.keys = list(clusters.parent), [dict(k) for k in clusters.keys]
        if trial.join(a, b) and not any(trial.find(x) == trial.find(y) for x, y in apart):
            go(at + 1, trial, cost, apart)
        go(at + 1, clusters, cost + w, apart | {(a, b)})

    go(0, Clusters(n, keys), 0.0, set())
    return best[0], best[1]


def walk(n: int, u: np.ndarray, v: np.ndarray, w: np.ndarray, seeds: np.ndarray, restart: float, eps: float, max_iter: int) -> np.ndarray:
    """Belief of every node when walks start and restart at the seeds; several components at once."""
    a, b, x = np.concatenate([u, v]), np.concatenate([v, u]), np.concatenate([w, w])
    degree = np.bincount(a, x, n)
    share = x / degree[a]
    start = np.zeros(n)
    start[seeds] = 1.0
    r = start.copy()
    lone = start * (degree == 0)
    for _ in range(max_iter):
        fresh = (1 - restart) * np.bincount(b, share * r[a], n) + restart * start + (1 - restart) * lone
        if np.abs(fresh - r).sum() < eps:
            return fresh
        r = fresh
    raise RuntimeError(f"the walk still moves after {max_iter} steps")


def markov(
    n: int, u: np.ndarray, v: np.ndarray, w: np.ndarray, inflation: float, prune: float, max_iter: int, chunk: int = 4_000_000
) -> np.ndarray:
    """Markov clustering: least node of each node's cluster.

    Columns are sparse and sorted; expansion takes ranges of columns of about ``chunk``
    products, so memory does not follow the square. Only entries under ``prune`` go.
    """
    loops = np.arange(n)
    i, j, p = np.concatenate([u, v, loops]), np.concatenate([v, u, loops]), np.concatenate([w, w, np.ones(n)])

    def tidy(i, j, p):
        known, back = np.unique(j * n + i, return_inverse=True)
        return known % n, known // n, np.bincount(back, p)

    def summed(a, b, i, j, p):
        if (b - a) * n > 4 * chunk:
            return tidy(i, j, p)
        # few wide columns: a full range of sums costs less than sorting
        total = np.bincount((j - a) * n + i, p, (b - a) * n)
        known = np.flatnonzero(total)
        return known % n, known // n + a, total[known]

    def normal(i, j, p):
        return i, j, p / np.bincount(j, p, n)[j]

    def trimmed(i, j, p):
        i, j, p = normal(i, j, p)
        big = p >= prune
        return normal(i[big], j[big], p[big])

    def square(i, j, p):
        begin = np.searchsorted(j, np.arange(n + 1))
        count = (begin[1:] - begin[:-1])[i]
        load = np.concatenate([[0], np.cumsum(count)])[begin]
        out, a = [], 0
        while a < n:
            b = max(a + 1, int(np.searchsorted(load, load[a] + chunk, "right")) - 1)
            part = slice(begin[a], begin[b])
            c = count[part]
            own = np.repeat(np.arange(part.start, part.stop), c)
            inner = np.arange(c.sum()) - np.repeat(np.cumsum(c) - c, c) + begin[i[own]]
            x, y, z = summed(a, b, i[inner], j[own], p[inner] * p[own])
            out.append(trimmed(x, y, z**inflation))
            a = b
        return tuple(np.concatenate(c) for c in zip(*out, strict=True))

    i, j, p = normal(*tidy(i, j, p))
    for _ in range(max_iter):
        ni, nj, np_ = square(i, j, p)
        same = len(ni) == len(i) and (ni == i).all() and (nj == j).all() and np.abs(np_ - p).max() < 1e-6
        i, j, p = ni, nj, np_
        if same:
            break
    else:
        raise RuntimeError(f"clusters still change after {max_iter} rounds")
    clusters = Clusters(n, [{} for _ in range(n)])
    for a, b in zip(i.tolist(), j.tolist(), strict=True):
        clusters.join(a, b)
    root = np.array([clusters.find(k) for k in range(n)])
    least = np.full(n, n)
    np.minimum.at(least, root, np.arange(n))
    return least[root]
