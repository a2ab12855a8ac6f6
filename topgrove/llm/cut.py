"""Minimum cuts by Dinic's method: all shortest augmenting paths of one length are used up before the next search."""

from __future__ import annotations

from collections import deque


class Network:
    """Nodes 0 .. n - 1, a source (n) and a sink (n + 1); edges are kept in pairs, one the reverse of the other."""

    def __init__(self, costs: list[float], edges: list[tuple[int, int, float]]):
        n = len(costs)
        self.n, self.source, self.sink = n, n, n + 1
        self.to: list[int] = []
        self.room: list[float] = []
        self.out: list[list[int]] = [[] for _ in range(n + 2)]
        for i, c in enumerate(costs):
            if c > 0:
                self._join(self.source, i, c, 0.0)
            elif c < 0:
                self._join(i, self.sink, -c, 0.0)
        for u, v, c in edges:
            self._join(u, v, c, c)

    def _join(self, u: int, v: int, forth: float, back: float) -> None:
        self.out[u].append(len(self.to))
        self.out[v].append(len(self.to) + 1)
        self.to += (v, u)
        self.room += (forth, back)

    def levels(self) -> list[int]:
        """Edges on the shortest open path from the source, -1 for nodes out of reach."""
        to, room, out = self.to, self.room, self.out
        level = [-1] * (self.n + 2)
        level[self.source] = 0
        queue = deque([self.source])
        while queue:
            u = queue.popleft()
            for e in out[u]:
                if level[to[e]] < 0 and room[e] > 1e-9:
                    level[to[e]] = level[u] + 1
                    queue.append(to[e])
        return level

    def push_all(self, level: list[int]) -> None:
        """A blocking flow: every node keeps the first edge that may still be of use."""
        to, room, out, sink = self.to, self.room, self.out, self.sink
        nxt = [0] * len(out)
        path: list[int] = []
        u = self.source
        while True:
            if u == sink:
                flow = min(room[e] for e in path)
                full = len(path)
                for k in range(len(path) - 1, -1, -1):
                    room[path[k]] -= flow
                    room[path[k] ^ 1] += flow
                    if room[path[k]] <= 1e-9:
                        full = k
                u = to[path[full] ^ 1]
                del path[full:]
                continue
            edges = out[u]
            while nxt[u] < len(edges):
                e = edges[nxt[u]]
                if room[e] > 1e-9 and level[to[e]] == level[u] + 1:
                    break
                nxt[u] += 1
            if nxt[u] < len(edges):
                path.append(edges[nxt[u]])
                u = to[path[-1]]
            elif path:
                level[u] = -1
                u = to[path.pop() ^ 1]
            else:
                return

    def source_side(self) -> list[bool]:
        while True:
            level = self.levels()
            if level[self.sink] < 0:
                return [x >= 0 for x in level[: self.n]]
            self.push_all(level)


def min_cut(costs: list[float], edges: list[tuple[int, int, float]]) -> list[bool]:
    """True for nodes on the source side of a minimum cut; costs above 0 tie a node to the source, below 0 to the sink."""
    return Network(costs, edges).source_side()
