"""Minimum cuts of small graphs with two terminals, by maximum flow over level graphs."""

from __future__ import annotations


class Cut:
    """Nodes are 0..n-1; each has a capacity from the source and one to the sink, and edges join pairs of them."""

    def __init__(self, n: int):
        self.n, self.source, self.sink = n, n, n + 1
        self.out: list[list[int]] = [[] for _ in range(n + 2)]
        self.to: list[int] = []
        self.left: list[float] = []

    def arc(self, a: int, b: int, ahead: float, back: float = 0.0) -> None:
        self.out[a].append(len(self.to))
        self.out[b].append(len(self.to) + 1)
        self.to += (b, a)
        self.left += (ahead, back)

    def terminals(self, node: int, from_source: float, to_sink: float) -> None:
        """Only the difference of both can move a cut, so the smaller one is not kept."""
        if from_source > to_sink:
            self.arc(self.source, node, from_source - to_sink)
        elif to_sink > from_source:
            self.arc(node, self.sink, to_sink - from_source)

    def levels(self) -> list[int]:
        level = [-1] * (self.n + 2)
        level[self.source] = 0
        open_ = [self.source]
        for a in open_:
            for e in self.out[a]:
                b = self.to[e]
                if level[b] < 0 and self.left[e] > 1e-9:
                    level[b] = level[a] + 1
                    open_.append(b)
        return level

    def source_side(self) -> list[bool]:
        """Which nodes stay with the source in a minimum cut (as few of them as there can be)."""
        out, to, left, sink = self.out, self.to, self.left, self.sink
        while (level := self.levels())[sink] >= 0:
            at = [0] * (self.n + 2)
            path: list[int] = []
            node = self.source
            while True:
                if node == sink:
                    flow = min(left[e] for e in path)
                    for k in range(len(path) - 1, -1, -1):
                        e = path[k]
                        left[e] -= flow
                        left[e ^ 1] += flow
                        if left[e] <= 1e-9:
                            cut = k
                    node = to[path[cut] ^ 1]
                    del path[cut:]
                    continue
                arcs = out[node]
                k = at[node]
                while k < len(arcs) and not (left[arcs[k]] > 1e-9 and level[to[arcs[k]]] == level[node] + 1):
                    k += 1
                at[node] = k
                if k < len(arcs):
                    path.append(arcs[k])
                    node = to[arcs[k]]
                elif path:
                    e = path.pop()
                    node = to[e ^ 1]
                    at[node] += 1
                else:
                    break
        return [x >= 0 for x in level[: self.n]]
