"""The join graph: attributes as nodes, an edge from each greater side to the smaller."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable
from dataclasses import dataclass, field
from itertools import combinations

from .query import Clause, InequalityQuery, Node


@dataclass
class JoinGraph:
    """Edges (greater, smaller) with whether the comparison is strict; an equality is two edges."""

    edges: dict[tuple[Node, Node], bool] = field(default_factory=dict)

    @property
    def nodes(self) -> list[Node]:
        return sorted({n for e in self.edges for n in e})

    def add(self, greater: Node, smaller: Node, strict: bool) -> None:
        self.edges[greater, smaller] = self.edges.get((greater, smaller), False) or strict

    def below(self) -> dict[Node, set[Node]]:
        out: dict[Node, set[Node]] = defaultdict(set)
        for greater, smaller in self.edges:
            out[greater].add(smaller)
        return out


def build_join_graph(clauses: Iterable[Clause]) -> JoinGraph:
    graph = JoinGraph()
    for c in clauses:
        a, b = c.nodes
        if c.op in (">", ">=", "="):
            graph.add(a, b, c.op == ">")
        if c.op in ("<", "<=", "="):
            graph.add(b, a, c.op == "<")
    return graph


def strong_components(graph: JoinGraph) -> list[set[Node]]:
    """Tarjan's components, without recursion."""
    below, index, low, on, stack, out = graph.below(), {}, {}, set(), [], []
    for root in graph.nodes:
        if root in index:
            continue
        work = [(root, iter(sorted(below[root])))]
        index[root] = low[root] = len(index)
        stack.append(root)
        on.add(root)
        while work:
            node, rest = work[-1]
            for nxt in rest:
                if nxt not in index:
                    index[nxt] = low[nxt] = len(index)
                    stack.append(nxt)
                    on.add(nxt)
                    work.append((nxt, iter(sorted(below[nxt]))))
                    break
                if nxt in on:
                    low[node] = min(low[node], index[nxt])
            else:
                work.pop()
                if work:
                    low[work[-1][0]] = min(low[work[-1][0]], low[node])
                if low[node] == index[node]:
                    part = set()
                    while True:
                        top = stack.pop()
                        on.discard(top)
                        part.add(top)
                        if top == node:
                            break
                    out.append(part)
    return out


def equality_classes(graph: JoinGraph) -> list[set[Node]]:
    """Attributes that any answer holds equal."""
    return [c for c in strong_components(graph) if len(c) > 1]


def weak_components(graph: JoinGraph) -> list[set[Node]]:
    parent = {n: n for n in graph.nodes}

    def find(n: Node) -> Node:
        while parent[n] != n:
            n = parent[n]
        return n

    for a, b in graph.edges:
        parent[find(a)] = find(b)
    out: dict[Node, set[Node]] = defaultdict(set)
    for n in graph.nodes:
        out[find(n)].add(n)
    return [out[k] for k in sorted(out)]


def find_contradictions(graph: JoinGraph) -> list[set[Node]]:
    """Equality classes with a strict comparison inside: no row can satisfy them."""
    return [c for c in strong_components(graph) if any(strict and a in c and b in c for (a, b), strict in graph.edges.items())]


def naturalness_faults(graph: JoinGraph) -> list[set[Node]]:
    """Weak components that hold two attributes of one relation."""
    return [c for c in weak_components(graph) if len({r for r, _ in c}) < len(c)]


def is_natural(graph: JoinGraph) -> bool:
    return not naturalness_faults(graph)


def natural_names(graph: JoinGraph) -> dict[Node, str]:
    """One common name per weak component of a natural graph."""
    return {node: f"x{k}" for k, part in enumerate(weak_components(graph)) for node in sorted(part)}


def merge_same_relation(query: InequalityQuery) -> InequalityQuery:
    """Restrict a relation to rows whose equal attributes are equal, and name one of them only."""
    clauses, relations = list(query.clauses), dict(query.relations)
    while True:
        pairs = [
            (a, b)
            for part in equality_classes(build_join_graph(clauses))
            for a, b in combinations(sorted(part), 2)
            if a[0] == b[0]
        ]
        if not pairs:
            return query.with_clauses(clauses, relations)
        (relation, keep), (_, drop) = pairs[0]
        relations[relation] = relations[relation].where(relations[relation][keep] == relations[relation][drop])

        def renamed(c: Clause, relation: str = relation, keep: str = keep, drop: str = drop) -> Clause:
            left = keep if (c.left, c.left_attr) == (relation, drop) else c.left_attr
            right = keep if (c.right, c.right_attr) == (relation, drop) else c.right_attr
            return Clause(c.left, left, c.op, c.right, right)

        clauses = list(dict.fromkeys(renamed(c) for c in clauses))


def closure(graph: JoinGraph) -> dict[tuple[Node, Node], bool]:
    """All implied (greater, smaller) pairs; strict if some chain has a strict step."""
    nodes = graph.nodes
    place = {n: k for k, n in enumerate(nodes)}
    below = [1 << k for k in range(len(nodes))]  # bits of the nodes that one reaches, itself included
    for greater, smaller in graph.edges:
        below[place[greater]] |= 1 << place[smaller]
    for k in range(len(nodes)):
        for a in range(len(nodes)):
            if below[a] >> k & 1:
                below[a] |= below[k]
    strictly = [0] * len(nodes)
    for (greater, smaller), strict in graph.edges.items():
        if strict:
            for a in range(len(nodes)):
                if below[a] >> place[greater] & 1:
                    strictly[a] |= below[place[smaller]]
    return {(x, y): bool(strictly[a] >> b & 1) for a, x in enumerate(nodes) for b, y in enumerate(nodes) if a != b and below[a] >> b & 1}


def clause_of(reach: dict[tuple[Node, Node], bool], a: Node, b: Node) -> Clause | None:
    """The strongest comparison of two attributes that ``reach`` implies."""
    down, up = reach.get((a, b)), reach.get((b, a))
    if down is None and up is None:
        return None
    op = "=" if down is not None and up is not None else (">" if down else ">=") if down is not None else ("<" if up else "<=")
    return Clause(a[0], a[1], op, b[0], b[1])


def implied_clauses(clauses: Iterable[Clause]) -> list[Clause]:
    """The strongest clause between any two attributes of different relations."""
    graph = build_join_graph(clauses)
    reach = closure(graph)
    found = (clause_of(reach, a, b) for a, b in combinations(graph.nodes, 2) if a[0] != b[0])
    return [c for c in found if c]


def implies(clauses: Iterable[Clause], clause: Clause) -> bool:
    reach = closure(build_join_graph(clauses))
    a, b = clause.nodes
    if clause.op == "=":
        return (a, b) in reach and (b, a) in reach
    greater, smaller = (a, b) if clause.op in (">", ">=") else (b, a)
    strict = clause.op in ("<", ">")
    return (greater, smaller) in reach and (reach[greater, smaller] or not strict)


def reduce_clauses(clauses: Iterable[Clause]) -> list[Clause]:
    """Merge comparisons of one pair of attributes, then drop clauses that the others imply."""
    graph = build_join_graph(clauses)
    if find_contradictions(graph):
        return list(dict.fromkeys(clauses))
    merged, seen = [], set()
    for c in clauses:
        key = frozenset(c.nodes)
        if key not in seen:
            seen.add(key)
            merged.append(clause_of(graph.edges, *c.nodes))
    for c in sorted(merged, key=lambda c: (c.op == "=", c.op in ("<", ">"))):
        rest = [x for x in merged if x != c]
        if implies(rest, c):
            merged = rest
    return merged


def components(query: InequalityQuery) -> list[list[str]]:
    """Aliases of each connected part of the query."""
    parent = {a: a for a in query.aliases}

    def find(a: str) -> str:
        while parent[a] != a:
            a = parent[a]
        return a

    for c in query.clauses:
        parent[find(c.left)] = find(c.right)
    out: dict[str, list[str]] = defaultdict(list)
    for a in query.aliases:
        out[find(a)].append(a)
    return list(out.values())


@dataclass
class Normalised:
    query: InequalityQuery
    contradictions: list[set[Node]]
    natural: bool
    parts: list[list[str]]


def normalise(query: InequalityQuery) -> Normalised:
    """Merged, reduced and checked; contradictions leave the clauses as they are."""
    merged = merge_same_relation(query.bind())
    graph = build_join_graph(merged.clauses)
    wrong = find_contradictions(graph)
    reduced = merged if wrong else merged.with_clauses(reduce_clauses(merged.clauses))
    return Normalised(reduced, wrong, is_natural(graph), components(reduced))
