"""The query graph: a small directed pattern with labelled vertices, held on the driver."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import cached_property
from itertools import permutations

MASK_LIMIT = 63


@dataclass(frozen=True)
class QueryGraph:
    """Vertices 0..n-1 carry ``labels``; ``edges`` are ordered pairs of vertices."""

    labels: tuple[int, ...]
    edges: tuple[tuple[int, int], ...]

    def __post_init__(self):
        if len(set(self.edges)) != len(self.edges) or any(not 0 <= v < len(self.labels) for e in self.edges for v in e):
            raise ValueError("edges must be distinct pairs of existing vertices")

    @property
    def n(self) -> int:
        return len(self.labels)

    @cached_property
    def neighbours(self) -> list[set[int]]:
        out = [set() for _ in self.labels]
        for a, b in self.edges:
            out[a].add(b)
            out[b].add(a)
        return out

    def distances(self, start: int) -> dict[int, int]:
        seen, wave = {start: 0}, [start]
        for v in wave:
            for w in self.neighbours[v]:
                if w not in seen:
                    seen[w] = seen[v] + 1
                    wave.append(w)
        return seen

    @cached_property
    def connected(self) -> bool:
        return self.n > 0 and len(self.distances(0)) == self.n

    @cached_property
    def diameter(self) -> int:
        """Longest undirected shortest path; a matcher needs a connected query."""
        if not self.connected:
            raise ValueError("the query is not connected")
        return max(max(self.distances(v).values()) for v in range(self.n))

    @cached_property
    def label_masks(self) -> dict[int, int]:
        out: dict[int, int] = {}
        for q, x in enumerate(self.labels):
            out[x] = out.get(x, 0) | 1 << q
        return out

    @cached_property
    def children(self) -> list[int]:
        """Bit mask of each query vertex's children."""
        return [sum(1 << b for a, b in self.edges if a == q) for q in range(self.n)]

    @cached_property
    def parents(self) -> list[int]:
        return [sum(1 << a for a, b in self.edges if b == q) for q in range(self.n)]

    @cached_property
    def label_pairs(self) -> list[tuple[int, int]]:
        return sorted({(self.labels[a], self.labels[b]) for a, b in self.edges})

    @cached_property
    def full_mask(self) -> int:
        return (1 << self.n) - 1

    def automorphisms(self) -> list[tuple[int, ...]]:
        """All label- and edge-preserving permutations, by extension of partial maps."""
        edges, out = set(self.edges), []

        def extend(image: tuple[int, ...]) -> None:
            q = len(image)
            if q == self.n:
                out.append(image)
                return
            for v in range(self.n):
                if v in image or self.labels[v] != self.labels[q]:
                    continue
                now = (*image, v)
                if all(((a, b) in edges) == ((now[a], now[b]) in edges) for a in range(q + 1) for b in (q,)) and all(
                    ((q, b) in edges) == ((v, now[b]) in edges) for b in range(q + 1)
                ):
                    extend(now)

        extend(())
        return out

    def edge_order(self, first: int = 0) -> list[int]:
        """Edges from one outward: those that close a cycle come before those that add a vertex."""
        left, known, order = set(range(len(self.edges))), set(self.edges[first]), [first]
        left.discard(first)
        while left:
            pick = min(left, key=lambda i: (-sum(v in known for v in self.edges[i]), i))
            if not known & set(self.edges[pick]):
                raise ValueError("the query is not connected")
            order.append(pick)
            known |= set(self.edges[pick])
            left.discard(pick)
        return order

    @staticmethod
    def parse(text: str) -> QueryGraph:
        """``(a:1)->(b:2)->(c:3)->(a)``, several chains apart by commas; ``<-`` turns an arrow round."""
        names: dict[str, int] = {}
        labels: list[int] = []
        edges: list[tuple[int, int]] = []
        for chain in text.split(","):
            parts = re.findall(r"\(\s*(\w+)\s*(?::\s*(\d+))?\s*\)\s*(->|<-)?", chain)
            ids = []
            for name, label, _ in parts:
                if name not in names:
                    if not label:
                        raise ValueError(f"{name} has no label")
                    names[name] = len(labels)
                    labels.append(int(label))
                ids.append(names[name])
            for (a, b), (_, _, arrow) in zip(zip(ids, ids[1:]), parts):
                edges.append((a, b) if arrow == "->" else (b, a))
        return QueryGraph(tuple(labels), tuple(edges))

    def to_dot(self) -> str:
        nodes = "".join(f'  {q} [label="{q}:{x}"];\n' for q, x in enumerate(self.labels))
        return "digraph {\n" + nodes + "".join(f"  {a} -> {b};\n" for a, b in self.edges) + "}"

    def to_sql(self, edges: str = "edges", induced: bool = False) -> str:
        """Embeddings as one self-join; columns m_0.. in vertex order."""
        used: dict[int, str] = {}
        froms, wheres = [], []
        for i, k in enumerate(self.edge_order()):
            froms.append(f"{edges} e{i}")
            for v, side in zip(self.edges[k], ("src", "dst")):
                if v in used:
                    wheres.append(f"{used[v]} = e{i}.{side}")
                else:
                    wheres += [f"e{i}.{side}_label = {self.labels[v]}"]
                    wheres += [f"e{i}.{side} <> {c}" for u, c in used.items() if self.labels[u] == self.labels[v]]
                    used[v] = f"e{i}.{side}"
        if induced:
            wheres += [
                f"not exists (select 1 from {edges} x where x.src = {used[a]} and x.dst = {used[b]})"
                for a, b in permutations(range(self.n), 2) if (a, b) not in self.edges
            ]
        cols = ", ".join(f"{used[q]} m_{q}" for q in range(self.n))
        return f"select {cols} from {', '.join(froms)} where {' and '.join(wheres)}"


def clique5(n_labels: int) -> QueryGraph:
    """Five vertices, each pointing at the next two: diameter 1."""
    return QueryGraph(tuple(q % n_labels for q in range(5)), tuple((i, (i + k) % 5) for i in range(5) for k in (1, 2)))


def wheel12(n_labels: int) -> QueryGraph:
    """A hub and a directed rim of eleven: diameter 2."""
    rim = range(1, 12)
    return QueryGraph(tuple(q % n_labels for q in range(12)), (*((0, i) for i in rim), *((i, i % 11 + 1) for i in rim)))


def twin_wheel17(n_labels: int) -> QueryGraph:
    """Two hubs with directed rims of eight and seven: diameter 3."""
    one, two = list(range(2, 10)), list(range(10, 17))
    ring = lambda r: tuple(zip(r, r[1:] + r[:1]))
    return QueryGraph(
        tuple(q % n_labels for q in range(17)),
        ((0, 1), *((0, i) for i in one), *((1, i) for i in two), *ring(one), *ring(two)),
    )


def triangle(labels: tuple[int, int, int] = (0, 1, 2)) -> QueryGraph:
    return QueryGraph(labels, ((0, 1), (1, 2), (2, 0)))


SHAPES = {"clique5": clique5, "wheel12": wheel12, "twin_wheel17": twin_wheel17}
