"""Query graphs: tiny driver-side graphs with orders, distances, shape counts and requirement rows."""

from __future__ import annotations

import re
from collections import deque
from dataclasses import dataclass, field
from functools import lru_cache
from itertools import combinations, permutations
from math import comb

#: The connected shapes of three or four edges. Fixed values.
CATALOGUE: dict[str, tuple[tuple[int, int], ...]] = {
    "path3": ((0, 1), (1, 2), (2, 3)),
    "star3": ((0, 1), (0, 2), (0, 3)),
    "triangle": ((0, 1), (0, 2), (1, 2)),
    "path4": ((0, 1), (1, 2), (2, 3), (3, 4)),
    "star4": ((0, 1), (0, 2), (0, 3), (0, 4)),
    "fork": ((0, 1), (0, 2), (0, 3), (3, 4)),
    "cycle4": ((0, 1), (1, 2), (2, 3), (0, 3)),
    "paw": ((0, 1), (0, 2), (1, 2), (2, 3)),
}
DEFAULT_SHAPES = ("triangle", "cycle4", "star3")


def disconnected_catalogue() -> dict[str, tuple[tuple[int, int], ...]]:
    """The further shapes of three or four edges with several components, from a rule: all edge sets, up to isomorphism."""
    found: dict[tuple, tuple[tuple[int, int], ...]] = {}
    for n_edges in (3, 4):
        for parts in _partitions(n_edges):
            if len(parts) < 2:
                continue
            for pick in _products([_connected(p) for p in parts]):
                edges, base = [], 0
                for part in pick:
                    edges += [(a + base, b + base) for a, b in part]
                    base += 1 + max(max(e) for e in part)
                found.setdefault(canonical(edges), tuple(edges))
    return {f"apart{i}": e for i, e in enumerate(found.values())}


def _partitions(n: int, most: int | None = None):
    if n == 0:
        yield ()
    for k in range(min(n, most or n), 0, -1):
        for rest in _partitions(n - k, k):
            yield (k, *rest)


def _products(lists):
    if not lists:
        yield ()
        return
    for x in lists[0]:
        for rest in _products(lists[1:]):
            yield (x, *rest)


def _connected(n_edges: int):
    small = {1: [((0, 1),)], 2: [((0, 1), (1, 2))]}
    return small.get(n_edges) or [e for e in CATALOGUE.values() if len(e) == n_edges]


@lru_cache(maxsize=4096)
def _canonical(edges: tuple) -> tuple:
    return _least_code(edges)


def canonical(edges) -> tuple:
    """Least sorted edge list over all relabelings; for up to eight or so vertices."""
    return _canonical(tuple(edges))


def _least_code(edges) -> tuple:
    """Least sorted edge list over all relabelings; for up to six or so vertices per component set."""
    names = sorted({v for e in edges for v in e})
    degree = {v: sum(v in e for e in edges) for v in names}
    best = None
    for p in permutations(range(len(names))):
        to = dict(zip(names, p))
        code = (tuple(sorted(degree.values())), tuple(sorted(tuple(sorted((to[a], to[b]))) for a, b in edges)))
        best = code if best is None or code < best else best
    return best


@dataclass
class QueryGraph:
    """Vertices 0..n-1 with labels, edges as pairs (lesser first; from, to if directed), optional edge labels.

    Distances, regions and shapes are those of the edges without directions; a directed match keeps them all the more.
    """

    labels: list[str]
    edges: list[tuple[int, int]]
    edge_labels: dict[tuple[int, int], str] = field(default_factory=dict)
    directed: bool = False

    @classmethod
    def of(cls, labels, edges, edge_labels=None, directed: bool = False) -> "QueryGraph":
        if not labels:
            raise ValueError("a query needs a vertex")
        if any(x is None for x in labels):
            raise ValueError("every query vertex needs a label")
        turn = (lambda e: tuple(e)) if directed else (lambda e: (min(e), max(e)))
        e = sorted({turn(x) for x in edges if x[0] != x[1]})
        if any(not 0 <= v < len(labels) for x in e for v in x):
            raise ValueError("an edge names an unknown vertex")
        q = cls(list(labels), e, {turn(k): v for k, v in (edge_labels or {}).items()}, directed)
        if len(q.distances(0)) < len(q.labels):
            raise ValueError("the query is not connected; match its components apart")
        return q

    @property
    def n(self) -> int:
        return len(self.labels)

    @property
    def skeleton(self) -> list[tuple[int, int]]:
        """The edges without directions."""
        return sorted({(min(e), max(e)) for e in self.edges})

    def neighbours(self, v: int) -> set[int]:
        return {b if a == v else a for a, b in self.edges if v in (a, b)}

    def distances(self, v: int, within: set[int] | None = None) -> dict[int, int]:
        out, todo = {v: 0}, deque([v])
        while todo:
            u = todo.popleft()
            for w in sorted(self.neighbours(u)):
                if w not in out and (within is None or w in within):
                    out[w] = out[u] + 1
                    todo.append(w)
        return out

    def directed_distance(self, a: int, b: int) -> int | None:
        """Hops along the directions; None without a way."""
        seen, front, d = {a}, {a}, 0
        while front and b not in seen:
            front = {y for x, y in self.edges if x in front} - seen
            seen |= front
            d += 1
        return d if b in seen else None

    def region(self, a: int, b: int, k: int, union: bool = False) -> set[int]:
        na, nb = ({v for v, d in self.distances(x).items() if d <= k} for x in (a, b))
        return na | nb if union else na & nb

    def shape_count(self, members: set[int], shape: str, mappings: bool = False) -> int:
        inside = [e for e in self.skeleton if e[0] in members and e[1] in members]
        found = (counted if shape in CATALOGUE else counted_all)(inside)[shape]
        return found * shape_automorphisms(shape) if mappings else found

    def order(self, strategy: str = "id", frequency: dict[str, int] | None = None) -> list[int]:
        """A matching order whose every prefix is connected."""
        rank = {
            "id": lambda v, done: v,
            "rarest_label": lambda v, done: ((frequency or {}).get(self.labels[v], 0), v),
            "max_backward_edges": lambda v, done: (-len(self.neighbours(v) & done), (frequency or {}).get(self.labels[v], 0), v),
        }[strategy]
        done: list[int] = []
        while len(done) < self.n:
            front = [v for v in range(self.n) if v not in done and (not done or self.neighbours(v) & set(done))]
            done.append(min(front, key=lambda v: rank(v, set(done))))
        return done

    def index_rows(self, k: int, reach: int, shapes=DEFAULT_SHAPES) -> list[tuple]:
        """(a, b, dist, counts...) of ordered pairs within the reach."""
        out = []
        for a in range(self.n):
            for b, d in self.distances(a).items():
                if b != a and d <= reach:
                    members = self.region(a, b, k)
                    out.append((a, b, d, *(self.shape_count(members, s) for s in shapes)))
        return sorted(out)

    def needs(self, k: int, reach: int, shapes=DEFAULT_SHAPES) -> list[tuple]:
        """(qid, label of qid, need_no, label, dist, counts...): one per query vertex within the reach."""
        out, no = [], dict.fromkeys(range(self.n), 0)
        for a, b, d, *c in self.index_rows(k, reach, shapes):
            out.append((a, self.labels[a], no[a], self.labels[b], d, *c))
            no[a] += 1
        return out

    def fits(self, k: int, reach: int, shapes=DEFAULT_SHAPES) -> list[tuple]:
        """(qid, uid, label, dist, counts...): every other query vertex; no counts are asked beyond the reach."""
        known = {(a, b): c for a, b, _, *c in self.index_rows(k, reach, shapes)}
        return [(a, b, self.labels[b], d, *known.get((a, b), [0] * len(shapes))) for a in range(self.n) for b, d in sorted(self.distances(a).items()) if a != b]

    def automorphisms(self) -> int:
        edges = set(self.edges)
        return sum(
            all(self.labels[i] == self.labels[p[i]] for i in range(self.n)) and {(p[a], p[b]) if self.directed else (min(p[a], p[b]), max(p[a], p[b])) for a, b in edges} == edges for p in permutations(range(self.n))
        )


def counted(edges: list[tuple[int, int]]) -> dict[str, int]:
    """Occurrences of every shape of the catalogue among edges, by closed forms over degrees and common neighbours."""
    near: dict[int, set[int]] = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    d = {v: len(n) for v, n in near.items()}
    both = {(a, b): len(near[a] & near[b]) for a, b in edges}
    ends = {(a, b): len(near[a] & near[b]) for a, b in combinations(sorted(near), 2)}  # ends of two edges in a row
    turn = [(a, b) for a, b in edges] + [(b, a) for a, b in edges]
    c = lambda a, b: both[a, b] if (a, b) in both else both[b, a]
    return {
        "path3": sum((d[a] - 1) * (d[b] - 1) - both[a, b] for a, b in edges),
        "star3": sum(comb(x, 3) for x in d.values()),
        "triangle": sum(both.values()) // 3,
        "path4": sum(n * ((d[a] - 1 - (b in near[a])) * (d[b] - 1 - (b in near[a])) - (n - 1)) for (a, b), n in ends.items() if n),
        "star4": sum(comb(x, 4) for x in d.values()),
        "fork": sum((d[b] - 1 - c(a, b)) * comb(d[a] - 1, 2) + c(a, b) * comb(max(0, d[a] - 2), 2) for a, b in turn),
        "cycle4": sum(comb(n, 2) for n in ends.values()) // 2,
        "paw": sum(c(a, b) * (d[a] - 2) for a, b in turn) // 2,
    }


def counted_apart(edges: list[tuple[int, int]]) -> dict[tuple, int]:
    """Occurrences of the disconnected shapes of three or four edges, by their canonical form: each connected part is taken
    with what the edges that don't touch it hold; what is left of all choices of edges has no edge that meets another."""
    near: dict[int, set[int]] = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    m, whole = len(edges), counted(edges)
    inner = lambda vs: sum(y in near[x] for x, y in combinations(vs, 2))
    free = lambda vs: m - sum(len(near[v]) for v in vs) + inner(vs)  # noqa: E731  # edges that touch none of the vertices

    def beside(vs) -> int:
        """Pairs of edges that touch neither each other nor the vertices."""
        gone = set(vs)
        return comb(free(vs), 2) - sum(comb(len(n - gone), 2) for v, n in near.items() if v not in gone)

    wedges = [(a, v, b) for v, n in near.items() for a, b in combinations(sorted(n), 2)]
    paths = [(a, b, c, d) for b, c in edges for a in near[b] - {c} for d in near[c] - {b} if a != d]
    triangles = [(a, b, c) for a, b in edges for c in near[a] & near[b] if c > max(a, b)]
    at: dict[int, int] = {}
    for i, w in enumerate(wedges):
        for v in w:
            at[v] = at.get(v, 0) | 1 << i  # the wedges at each vertex, as bits
    edge = lambda *n: tuple(e for i, k in enumerate(n) for e in _shifted(k, sum(1 + max(max(x) for x in j) for j in n[:i])))
    k2, p3, p4, s3, t3 = ((0, 1),), ((0, 1), (1, 2)), CATALOGUE["path3"], CATALOGUE["star3"], CATALOGUE["triangle"]
    out = {
        edge(p3, k2): sum(map(free, wedges)),
        edge(p4, k2): sum(map(free, paths)),
        edge(s3, k2): sum(comb(len(n), 3) * (m - len(n) + 3) - comb(len(n) - 1, 2) * sum(len(near[x]) for x in n) + (len(n) - 2) * inner(n) for n in near.values() if len(n) > 2),
        edge(t3, k2): sum(map(free, triangles)),
        edge(p3, p3): sum(len(wedges) - (at[a] | at[v] | at[b]).bit_count() for a, v, b in wedges) // 2,
        edge(p3, k2, k2): sum(map(beside, wedges)),
    }
    named = {canonical(e): n for e, n in out.items()}
    three, four = edge(k2, k2, k2), edge(k2, k2, k2, k2)
    named[canonical(three)] = comb(m, 3) - sum(whole[s] for s, e in CATALOGUE.items() if len(e) == 3) - out[edge(p3, k2)]
    named[canonical(four)] = comb(m, 4) - sum(whole[s] for s, e in CATALOGUE.items() if len(e) == 4) - sum(n for e, n in out.items() if len(e) == 4)
    return named


def _shifted(edges, by: int) -> tuple[tuple[int, int], ...]:
    return tuple((a + by, b + by) for a, b in edges)


def counted_all(edges: list[tuple[int, int]]) -> dict[str, int]:
    """Every shape of three or four edges, connected or not."""
    apart = counted_apart(edges)
    return counted(edges) | {name: apart[form] for name, form in _apart_forms().items()}


@lru_cache(maxsize=1)
def _apart_forms() -> dict[str, tuple]:
    return {name: canonical(e) for name, e in disconnected_catalogue().items()}


def occurrences(edges: list[tuple[int, int]], shape: str, mappings: bool = False) -> int:
    """Non-induced occurrences of a shape among edges: by distinct edge set, or by mapping."""
    s = CATALOGUE[shape]
    found = sum(1 for pick in combinations(edges, len(s)) if _same(pick, s))
    return found * shape_automorphisms(shape) if mappings else found


def _same(pick, shape) -> bool:
    if len({v for e in pick for v in e}) != len({v for e in shape for v in e}):
        return False
    degree = lambda es: sorted(sum(v in e for e in es) for v in {v for e in es for v in e})
    return degree(pick) == degree(shape) and canonical(pick) == canonical(shape)


def shape_automorphisms(shape: str) -> int:
    edges = {tuple(sorted(e)) for e in CATALOGUE[shape]}
    n = 1 + max(max(e) for e in edges)
    return sum({tuple(sorted((p[a], p[b]))) for a, b in edges} == edges for p in permutations(range(n)))


def is_contained(small: QueryGraph, large: QueryGraph, labelled: bool = True, induced: bool = False) -> bool:
    """Whether an injective mapping keeps edges (and labels); backtracking over tiny graphs."""
    order, has = small.order(), set(large.edges)
    adjacent = lambda a, b: (min(a, b), max(a, b)) in has

    def grow(mapped: dict[int, int]) -> bool:
        if len(mapped) == small.n:
            return True
        v = order[len(mapped)]
        for u in range(large.n):
            if u in mapped.values() or labelled and small.labels[v] != large.labels[u]:
                continue
            if all(adjacent(mapped[w], u) if w in small.neighbours(v) else not (induced and adjacent(mapped[w], u)) for w in mapped) and grow(mapped | {v: u}):
                return True
        return False

    return grow({})


def is_isomorphic(a: QueryGraph, b: QueryGraph, labelled: bool = True) -> bool:
    return a.n == b.n and len(a.edges) == len(b.edges) and is_contained(a, b, labelled)


_PART = re.compile(r"\(\s*(\w+)\s*(?::\s*([^)]+?)\s*)?\)\s*(-)?")


def parse(text: str) -> QueryGraph:
    """``(a:X)-(b:Y)-(a), (b)-(c:Z)``: chains of named vertices, labels given once."""
    labels: dict[str, str] = {}
    edges: list[tuple[str, str]] = []
    for chain in text.split(","):
        at, last = 0, None
        chain = chain.strip()
        while at < len(chain):
            m = _PART.match(chain, at)
            if not m:
                raise ValueError(f"cannot read the pattern at: {chain[at:]!r}")
            name, label, dash = m.groups()
            if label:
                if labels.setdefault(name, label) != label:
                    raise ValueError(f"{name} has two labels")
            if last:
                edges.append((last, name))
            last, at = (name if dash else None), m.end()
    order = list(dict.fromkeys([*labels, *(v for e in edges for v in e)]))
    if missing := [v for v in order if v not in labels]:
        raise ValueError(f"no label for {missing}")
    return QueryGraph.of([labels[v] for v in order], [(order.index(a), order.index(b)) for a, b in edges])


def choose_method(n_vertices: int, n_edges: int) -> str:
    """The rule of thumb of the comparison: the label-path index for a couple of thousand vertices and under ten
    thousand edges, the pair index beyond."""
    return "paths" if n_vertices <= 2000 and n_edges < 10_000 else "pairs"


def binomial(n: int, r: int) -> int:
    return comb(n, r)


#: Typed queries on parts; E, L, M, P, S are part types.
E, L, M, P, S = "ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL"
TYPED = {
    "edge": QueryGraph.of([E, L], [(0, 1)]),
    "path3v": QueryGraph.of([E, L, M], [(0, 1), (1, 2)]),
    "triangle": QueryGraph.of([E, L, M], [(0, 1), (0, 2), (1, 2)]),
    "paw": QueryGraph.of([E, L, M, P], [(0, 1), (0, 2), (1, 2), (2, 3)]),
    "cycle4": QueryGraph.of([E, L, M, P], [(0, 1), (1, 2), (2, 3), (0, 3)]),
    "star3": QueryGraph.of([E, L, M, P], [(0, 1), (0, 2), (0, 3)]),
    "diamond": QueryGraph.of([E, L, M, P], [(0, 1), (0, 2), (1, 2), (1, 3), (2, 3)]),
    "clique4": QueryGraph.of([E, L, M, P], [(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)]),
    "bowtie": QueryGraph.of([E, L, M, P, S], [(0, 1), (0, 2), (1, 2), (0, 3), (0, 4), (3, 4)]),
    "path5": QueryGraph.of([E, L, M, P, S], [(0, 1), (1, 2), (2, 3), (3, 4)]),
    "cycle5": QueryGraph.of([E, L, M, P, S], [(0, 1), (1, 2), (2, 3), (3, 4), (0, 4)]),
    "same_label_triangle": QueryGraph.of([E, E, E], [(0, 1), (0, 2), (1, 2)]),
}
