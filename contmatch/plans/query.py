"""Query patterns: small labelled undirected graphs, their residuals, classes, automorphisms and arc orbits."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession

Arc = tuple[int, int]


@dataclass(frozen=True)
class QueryGraph:
    """vlabels: the label of each vertex 0..n-1. edges: (u, w, label), u < w; a label of None fits any data label."""

    vlabels: tuple[int, ...]
    edges: tuple[tuple[int, int, int | None], ...]

    def __post_init__(self) -> None:
        fixed = tuple(sorted((min(u, w), max(u, w), e) for u, w, e in self.edges))
        if any(u == w for u, w, _ in fixed) or len({(u, w) for u, w, _ in fixed}) < len(fixed):
            raise ValueError("loops and double edges are not allowed")
        object.__setattr__(self, "edges", fixed)

    @classmethod
    def of(cls, vlabels, pairs, elabel: int | None = 0) -> QueryGraph:
        return cls(tuple(vlabels), tuple((*p, elabel) if len(p) == 2 else tuple(p) for p in pairs))

    @property
    def n(self) -> int:
        return len(self.vlabels)

    @cached_property
    def elabel(self) -> dict[Arc, int | None]:
        return {a: e for u, w, e in self.edges for a in ((u, w), (w, u))}

    @cached_property
    def adjacent(self) -> dict[int, tuple[int, ...]]:
        return {u: tuple(sorted(w for x, w in self.elabel if x == u)) for u in range(self.n)}

    def neighbours(self, u: int) -> tuple[int, ...]:
        return self.adjacent[u]

    def arcs(self) -> list[Arc]:
        return sorted(self.elabel)

    @property
    def mean_degree(self) -> float:
        return 2 * len(self.edges) / self.n

    @property
    def kind(self) -> str:
        """tree, sparse (cyclic, mean degree at most 3) or dense."""
        if len(self.edges) == self.n - 1:
            return "tree"
        return "sparse" if self.mean_degree <= 3 else "dense"

    def residual(self, a: int, b: int) -> dict[int, tuple[int, ...]]:
        """The pattern without a and b: each other vertex with its neighbours among the others. It may be disconnected."""
        return {u: tuple(w for w in self.adjacent[u] if w not in (a, b)) for u in range(self.n) if u not in (a, b)}

    @property
    def reach(self) -> int:
        """Hops within which every vertex is found from the nearer end of any edge."""
        most = 0
        for a, b, _ in self.edges:
            seen, level, hops = {a, b}, [a, b], 0
            while len(seen) < self.n:
                level = [w for x in level for w in self.neighbours(x) if w not in seen]
                if not level:
                    break
                seen |= set(level)
                hops += 1
            most = max(most, hops)
        return most

    def requirements(self, u: int) -> dict[tuple[int | None, int], int]:
        """How many neighbours u has by (edge label, vertex label)."""
        need: dict[tuple[int | None, int], int] = {}
        for w in self.adjacent[u]:
            k = self.elabel[u, w], self.vlabels[w]
            need[k] = need.get(k, 0) + 1
        return need

    def as_graph(self, spark: SparkSession) -> tuple[DataFrame, DataFrame]:
        """The pattern as a data graph (vertices, edges); a wildcard label becomes -1."""
        v = spark.createDataFrame([(i, x) for i, x in enumerate(self.vlabels)], "v long, vlabel int")
        e = spark.createDataFrame([(u, w, -1 if x is None else x) for u, w, x in self.edges], "src long, dst long, elabel int")
        return v, e

    def to_sql(self, arcs: str = "arcs", dialect: str = "spark", where: str = "") -> str:
        """All embeddings as one SQL join of a relation arcs(v, x, vlabel, xlabel, elabel); both dialects read it alike."""
        seen: dict[int, str] = {}
        tests = []
        for i, (u, w, e) in enumerate(self.edges):
            for q, col, lab in ((u, "v", "vlabel"), (w, "x", "xlabel")):
                if q in seen:
                    tests.append(f"e{i}.{col} = {seen[q]}")
                else:
                    seen[q] = f"e{i}.{col}"
                    tests.append(f"e{i}.{lab} = {self.vlabels[q]}")
            if e is not None:
                tests.append(f"e{i}.elabel = {e}")
        tests += [f"{seen[p]} <> {seen[q]}" for p in range(self.n) for q in range(p) if self.vlabels[p] == self.vlabels[q]]
        tables = ", ".join(f"{arcs} e{i}" for i in range(len(self.edges)))
        picked = ", ".join(f"{seen[q]} as u{q}" for q in range(self.n))
        return f"select {picked} from {tables} where {' and '.join(tests)}{' and ' + where if where else ''}"


def parse(text: str) -> QueryGraph:
    """A pattern from text such as (a:1)-[0]-(b:2)-(c:1), (a)-[*]-(c): [label], [*] or nothing for any label."""
    names: dict[str, int] = {}
    labels: dict[int, int] = {}
    edges = []
    for path in text.split(","):
        parts = re.findall(r"\((\w+)(?::(\d+))?\)|-(?:\[(\*|\d+)\])?-", path)
        before, label, open_ = None, None, False
        for name, vlabel, elabel in parts:
            if name:
                u = names.setdefault(name, len(names))
                if vlabel:
                    labels[u] = int(vlabel)
                if before is not None and open_:
                    edges.append((before, u, label))
                before, open_ = u, False
            else:
                label, open_ = (int(elabel) if elabel and elabel != "*" else None), True
    if set(labels) != set(names.values()):
        raise ValueError("every vertex needs a label once")
    return QueryGraph(tuple(labels[i] for i in range(len(names))), tuple(edges))


def automorphisms(q: QueryGraph) -> list[tuple[int, ...]]:
    """All permutations that keep vertex labels, edges and edge labels; the identity first."""
    out: list[tuple[int, ...]] = []

    def fits(image: list[int], w: int) -> bool:
        u = len(image)
        if w in image or q.vlabels[u] != q.vlabels[w] or len(q.adjacent[u]) != len(q.adjacent[w]):
            return False
        return all(((u, x) in q.elabel) == ((w, y) in q.elabel) and q.elabel.get((u, x)) == q.elabel.get((w, y)) for x, y in enumerate(image))

    def grow(image: list[int]) -> None:
        if len(image) == q.n:
            out.append(tuple(image))
        for w in range(q.n) if len(image) < q.n else ():
            if fits(image, w):
                grow([*image, w])

    grow([])
    return out


@dataclass(frozen=True)
class Orbit:
    """Query arcs that automorphisms carry into each other; each member with one permutation that maps the first to it."""

    rep: Arc
    members: tuple[tuple[Arc, tuple[int, ...]], ...]


def orbits(q: QueryGraph, granularity: str = "arc") -> list[Orbit]:
    """Orbits of arcs, or of edges in one orientation (an update is then tried in both)."""
    perms = automorphisms(q)
    left = q.arcs() if granularity == "arc" else [(u, w) for u, w, _ in q.edges]
    out = []
    while left:
        rep, members = left[0], {}
        for p in perms:
            image = p[rep[0]], p[rep[1]]
            if granularity == "edge" and image not in left:
                image = image[::-1]  # covered as well: both orientations of an update are tried
            if image in left:
                members.setdefault(image, p)
        out.append(Orbit(rep, tuple(members.items())))
        left = [a for a in left if a not in members]
    return out


def _q(labels, pairs, elabel=0):
    return QueryGraph.of(labels, pairs, elabel)


TAIL_EDGES = ((0, 1), (1, 2), (2, 3), (2, 4), (3, 4))
#: The shapes that tests and queries use, with vertex labels for the co-purchase graph.
FIXTURES: dict[str, QueryGraph] = {
    "qtail": _q((0, 1, 2, 3, 3), TAIL_EDGES),
    "qedge": _q((0, 1), [(0, 1)]),
    "qpath3": _q((0, 1, 2), [(0, 1), (1, 2)]),
    "qpath4": _q((0, 1, 2, 3), [(0, 1), (1, 2), (2, 3)]),
    "qstar3": _q((1, 1, 1, 1), [(0, 1), (0, 2), (0, 3)]),
    "qtri": _q((0, 0, 0), [(0, 1), (0, 2), (1, 2)]),
    "qsq": _q((0, 1, 0, 1), [(0, 1), (1, 2), (2, 3), (0, 3)]),
    "qdiamond": _q((0, 1, 1, 2), [(0, 1), (0, 2), (1, 2), (1, 3), (2, 3)]),
    "qk4": _q((0, 0, 1, 1), [(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)]),
    "qpent": _q((0, 1, 2, 3, 4), [(0, 1), (1, 2), (2, 3), (3, 4), (0, 4)]),
    "qbowtie": _q((0, 1, 1, 2, 2), [(0, 1), (0, 2), (1, 2), (0, 3), (3, 4), (0, 4)]),
    "qtwo": _q((0, 1, 2, 2, 3), [(0, 1), (0, 2), (1, 3), (1, 4)]),
    "qk6minus": _q((0, 0, 0, 1, 1, 1), [(0, 1), (0, 2), (1, 2), (3, 4), (3, 5), (4, 5), (0, 3), (0, 4), (1, 3), (1, 5)]),
}
