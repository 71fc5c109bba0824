"""Query graphs, a small text form for them, and the pattern catalogue. All of it lives on the driver."""

from __future__ import annotations

import re
from dataclasses import dataclass, field


@dataclass(frozen=True)
class QueryGraph:
    """A small connected labelled graph. Edges of an undirected one are kept as (smaller, larger)."""

    labels: dict[int, str]
    edges: tuple[tuple[int, int], ...]
    directed: bool = False
    name: str = field(default="query", compare=False)

    def __post_init__(self):
        if any(a == b for a, b in self.edges):
            raise ValueError("a query edge joins a vertex to itself")
        if missing := {v for e in self.edges for v in e} - set(self.labels):
            raise ValueError(f"query edges name vertices without a label: {sorted(missing)}")
        edges = self.edges if self.directed else tuple((min(e), max(e)) for e in self.edges)
        object.__setattr__(self, "edges", tuple(sorted(set(edges))))
        object.__setattr__(self, "labels", {v: str(self.labels[v]) for v in sorted(self.labels)})
        if not self.labels:
            raise ValueError("a query needs a vertex")
        if len(self._reached()) != len(self.labels):
            raise ValueError("a query must be connected")

    def _reached(self) -> set[int]:
        seen, todo = set(), [next(iter(self.labels))]
        while todo:
            v = todo.pop()
            if v not in seen:
                seen.add(v)
                todo += self.neighbours(v)
        return seen

    @property
    def vertices(self) -> list[int]:
        return list(self.labels)

    def out(self, v: int) -> list[int]:
        """Ends of the edges that start at v: its adjacency. Undirected edges start at both ends."""
        found = {b for a, b in self.edges if a == v}
        return sorted(found if self.directed else found | {a for a, b in self.edges if b == v})

    def into(self, v: int) -> list[int]:
        return sorted({a for a, b in self.edges if b == v}) if self.directed else []

    def neighbours(self, v: int) -> list[int]:
        return sorted({a for a, b in self.edges if b == v} | {b for a, b in self.edges if a == v})

    def degree(self, v: int) -> int:
        return len(self.out(v))

    def bit(self, v: int) -> int:
        """Position of v in candidate masks."""
        return self.vertices.index(v)

    def without_low_connectivity(self, threshold: int = 1, cascade: bool = False) -> tuple[tuple[int, ...], tuple[tuple[int, int], ...]]:
        """Vertices and edges left when those with at most `threshold` neighbours go, once or until none is left to go."""
        kept, edges = set(self.labels), self.edges
        while True:
            near = {v: {a + b - v for a, b in edges if v in (a, b)} for v in kept}
            low = {v for v in kept if len(near[v]) <= threshold}
            kept -= low
            edges = tuple(e for e in edges if e[0] in kept and e[1] in kept)
            if not cascade or not low:
                return tuple(sorted(kept)), edges

    @staticmethod
    def from_rows(vertices, edges, directed: bool = False, name: str = "query") -> QueryGraph:
        """From rows (vertex, label) and (a, b), such as the collected rows of two tiny DataFrames."""
        return QueryGraph({int(v): label for v, label in vertices}, tuple((int(a), int(b)) for a, b in edges), directed, name)


def low_connectivity_threshold(n: int) -> int:
    """Small queries lose their leaves, larger ones their paths as well."""
    return 1 if n <= 8 else 2


_STEP = re.compile(r"\s*\(\s*(\w+)\s*(?::\s*([^)]*?)\s*)?\)\s*(->|-|;|$)")


def parse_pattern(text: str, name: str = "query") -> QueryGraph:
    """From text such as "(a:0)-(b:1); (b)-(c:2)"; "->" makes the query directed. Vertices are numbered as they appear."""
    number: dict[str, int] = {}
    labels: dict[int, str] = {}
    edges, at, before, directed = [], 0, None, "->" in text
    text = text.strip()
    while at < len(text):
        step = _STEP.match(text, at)
        if not step:
            raise ValueError(f"pattern not understood at {text[at : at + 20]!r}")
        v = number.setdefault(step[1], len(number) + 1)
        if step[2]:
            if labels.setdefault(v, step[2]) != step[2]:
                raise ValueError(f"two labels for {step[1]}")
        if before is not None:
            edges.append((before, v))
        before = v if step[3] in ("-", "->") else None
        at = step.end()
    if before is not None:
        raise ValueError("pattern ends with an edge")
    if len(labels) < len(number):
        raise ValueError(f"no label for {sorted(k for k, v in number.items() if v not in labels)}")
    return QueryGraph(labels, tuple(edges), directed, name)


def pattern(name: str, labels: str, edges: str, directed: bool = False) -> QueryGraph:
    """Labels as "0,1,2" of vertices 1, 2, 3 and edges as "12 23"."""
    names = {i + 1: x for i, x in enumerate(labels.split(","))}
    return QueryGraph(names, tuple((int(e[0]), int(e[1])) for e in edges.split()), directed, name)


CATALOGUE = {
    q.name: q
    for q in (
        pattern("edge", "0,1", "12"),
        pattern("path3", "0,1,0", "12 23"),
        pattern("triangle", "0,1,2", "12 23 13"),
        pattern("triangle_same", "4,4,4", "12 23 13"),
        pattern("square", "0,1,2,3", "12 23 34 14"),
        pattern("diamond", "0,1,2,3", "12 23 34 14 13"),
        pattern("tailed_triangle", "0,1,2,3", "12 23 13 14"),
        pattern("star3", "0,1,2,2", "12 13 14"),
        pattern("clique4", "0,1,2,3", "12 13 14 23 24 34"),
        pattern("figure6", "1,0,1,2,3,2", "12 23 34 35 25 45 56"),
        pattern("oct6x12", "0,1,2,3,4,5", "12 13 15 16 23 24 26 34 35 45 46 56"),
    )
}
DIRECTED = {
    q.name: q
    for q in (
        pattern("d_edge", "0,1", "12", True),
        pattern("d_path3", "0,1,0", "12 23", True),
        pattern("d_transitive", "0,1,2", "12 23 13", True),
        pattern("d_cycle3", "0,1,2", "12 23 31", True),
        pattern("d_square", "0,1,2,3", "12 23 34 14", True),
    )
}
#: The worked example's query and data graph.
FIGURE_QUERY = pattern("figure", "B,A,B,C,D,C", "12 23 25 34 35 45 56")
FIGURE_LABELS = dict(enumerate("BABBACDCCD", 1))
FIGURE_EDGES = tuple((int(a), int(b)) for a, b in (e.split("-") for e in "1-2 2-3 3-6 3-7 2-7 6-7 7-8 5-10 1-5 5-9 4-9 4-10 4-8 9-10 8-10".split()))
