"""Minimum cut of a small labelling graph, by Dinic's blocking flows on integer capacities."""

from __future__ import annotations

from collections import deque


def min_cut_labels(to_source: list[int], to_sink: list[int], edges: list[tuple[int, int, int]]) -> list[bool]:
    """True for the nodes on the source's side of a minimum cut. Node i is cut from the source at cost
    to_source[i] and from the sink at to_sink[i]; an edge (i, j, w) costs w where it is cut."""
    n = len(to_source)
    source, sink = n, n + 1
    head: list[list[int]] = [[] for _ in range(n + 2)]
    to, room = [], []

    def link(a: int, b: int, forth: int, back: int) -> None:
        head[a].append(len(to))
        to.append(b)
        room.append(forth)
        head[b].append(len(to))
        to.append(a)
        room.append(back)

    for i in range(n):
        # what both terminals take passes straight through and decides nothing
        through = min(to_source[i], to_sink[i])
        if to_source[i] > through:
            link(source, i, to_source[i] - through, 0)
        if to_sink[i] > through:
            link(i, sink, to_sink[i] - through, 0)
    for a, b, w in edges:
        link(a, b, w, w)
    while True:
        level = [-1] * (n + 2)
        level[source] = 0
        queue = deque([source])
        while queue:
            a = queue.popleft()
            for e in head[a]:
                if room[e] and level[to[e]] < 0:
                    level[to[e]] = level[a] + 1
                    queue.append(to[e])
        if level[sink] < 0:
            return [x >= 0 for x in level[:n]]
        at = [0] * (n + 2)
        path: list[int] = []
        node = source
        while True:
            if node == sink:
                least = min(room[e] for e in path)
                for k, e in enumerate(path):
                    room[e] -= least
                    room[e ^ 1] += least
                cut = next(k for k, e in enumerate(path) if not room[e])
                node = to[path[cut] ^ 1]
                del path[cut:]
                continue
            while at[node] < len(head[node]):
                e = head[node][at[node]]
                if room[e] and level[to[e]] == level[node] + 1:
                    break
                at[node] += 1
            if at[node] < len(head[node]):
                path.append(head[node][at[node]])
                node = to[path[-1]]
            elif path:
                node = to[path.pop() ^ 1]
                at[node] += 1
            else:
                break
