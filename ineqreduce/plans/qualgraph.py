"""The qual graph: relations as nodes, their clauses as edge labels; doublets and classes."""

from __future__ import annotations

from collections import defaultdict, deque
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import combinations, islice

from .joingraph import build_join_graph, closure, implied_clauses
from .query import Clause, InequalityQuery

#: Cycles listed one by one; beyond them doublets are bounded from below, which is always safe.
MAX_CYCLES = 2_000
#: Equivalent clause sets looked at in a search; beyond them a costlier program may be chosen, never a wrong one.
MAX_CANDIDATES = 400


@dataclass
class QualGraph:
    nodes: list[str]
    labels: dict[frozenset[str], list[Clause]]

    @property
    def edges(self) -> list[tuple[str, str]]:
        rank = {n: k for k, n in enumerate(self.nodes)}
        return sorted((tuple(sorted(p, key=rank.get)) for p in self.labels), key=lambda e: (rank[e[0]], rank[e[1]]))

    def neighbours(self, node: str) -> list[str]:
        return [n for n in self.nodes if frozenset((node, n)) in self.labels]

    def label(self, a: str, b: str) -> list[Clause]:
        """Clauses of an edge with ``a`` on the left."""
        return [c.oriented(a) for c in self.labels.get(frozenset((a, b)), [])]

    def is_multiple(self, a: str, b: str) -> bool:
        return len(self.labels[frozenset((a, b))]) > 1

    def edge_kind(self, a: str, b: str) -> str:
        return "multiple" if self.is_multiple(a, b) else "simple"

    @property
    def has_multiple(self) -> bool:
        return any(len(v) > 1 for v in self.labels.values())


def qual_graph_of(nodes: Iterable[str], clauses: Iterable[Clause]) -> QualGraph:
    labels: dict[frozenset[str], list[Clause]] = defaultdict(list)
    for c in clauses:
        labels[c.pair].append(c)
    return QualGraph(list(nodes), dict(labels))


def build_qual_graph(query: InequalityQuery) -> QualGraph:
    return qual_graph_of(query.aliases, query.clauses)


def _simple_cycles(graph: QualGraph) -> Iterator[list[str]]:
    rank = {n: k for k, n in enumerate(graph.nodes)}
    near = {n: graph.neighbours(n)[::-1] for n in graph.nodes}  # small ranks come off the stack first: their paths close early
    for start in graph.nodes:
        stack = [(start, [start])]
        while stack:
            node, path = stack.pop()
            for nxt in near[node]:
                if nxt == start and len(path) > 2 and rank[path[1]] < rank[path[-1]]:
                    yield path
                elif nxt not in path and rank[nxt] > rank[start]:
                    stack.append((nxt, [*path, nxt]))


def spanning_tree(graph: QualGraph, root: str, order: dict[frozenset[str], float] | None = None) -> dict[str, str]:
    """Child to parent of a spanning tree that takes edges of small ``order`` first."""
    parent: dict[str, str] = {}
    inside = {root}
    while True:
        out = [(order.get(frozenset((a, b)), 0) if order else 0, graph.nodes.index(a), graph.nodes.index(b), a, b) for a in inside for b in graph.neighbours(a) if b not in inside]
        if not out:
            return parent
        *_, a, b = min(out)
        parent[b] = a
        inside.add(b)


def cycles(graph: QualGraph, limit: int | None = None) -> list[list[str]] | None:
    """All simple cycles; None if there are more than ``limit`` (MAX_CYCLES)."""
    limit = MAX_CYCLES if limit is None else limit
    found = list(islice(_simple_cycles(graph), limit + 1))
    return found if len(found) <= limit else None


def least_doublets_of_walks(graph: QualGraph) -> int:
    """Fewest doublets on any closed walk that never turns back on an edge.

    Every simple cycle is such a walk, so no cycle has fewer; all walks are covered in polynomial time.
    """
    near = {n: graph.neighbours(n) for n in graph.nodes}
    best = len(graph.nodes)
    for start in ((a, b) for a in graph.nodes for b in near[a]):
        # breadth first by number of doublets: 0-1 weights over directed edges
        cost, queue = {start: 0}, deque([start])
        while queue:
            a, b = here = queue.popleft()
            for c in near[b]:
                if c == a:
                    continue
                n = cost[here] + _is_doublet(graph, a, b, c)
                if (b, c) == start:
                    best = min(best, n)
                elif n < min(cost.get((b, c), n + 1), best):
                    cost[b, c] = n
                    (queue.append if n > cost[here] else queue.appendleft)((b, c))
    return best


def tree_path(parent: dict[str, str], a: str, b: str) -> list[str]:
    """Nodes from a to b in a tree given by parents."""

    def up(n: str) -> list[str]:
        out = [n]
        while out[-1] in parent:
            out.append(parent[out[-1]])
        return out

    left, right = up(a), up(b)
    while len(left) > 1 and len(right) > 1 and left[-2] == right[-2]:
        left.pop()
        right.pop()
    return left + right[-2::-1]


def doublets(graph: QualGraph, cycle: list[str]) -> list[str]:
    """Relations of a cycle at which two simple edges meet in one attribute as a local maximum or minimum."""
    out = []
    for k, here in enumerate(cycle):
        before, after = cycle[k - 1], cycle[(k + 1) % len(cycle)]
        if graph.is_multiple(before, here) or graph.is_multiple(here, after):
            continue
        first, second = graph.label(before, here)[0], graph.label(here, after)[0]
        if first.right_attr == second.left_attr and {first.op[0], second.op[0]} == {"<", ">"}:
            out.append(here)
    return out


def count_doublets(graph: QualGraph, cycle: list[str]) -> int:
    return len(doublets(graph, cycle))


def graph_doublets(graph: QualGraph) -> int | None:
    """Fewest doublets of any cycle, or with very many cycles a number that is not larger; None without cycles."""
    found = cycles(graph)
    if found is None:
        return least_doublets_of_walks(graph)
    return min((count_doublets(graph, c) for c in found), default=None)


def equivalents(graph: QualGraph, limit: int = MAX_CANDIDATES, stopped: list[int] | None = None) -> Iterator[QualGraph]:
    """The graph itself, then other minimal clause sets with the same closure; a search cut short adds to ``stopped``."""
    given = [c for v in graph.labels.values() for c in v]
    yield graph
    full = closure(build_join_graph(given))
    every = implied_clauses(given)
    tried = 0
    for size in range(len({n for c in given for n in c.pair}) - 1, len(every) + 1):
        for some in combinations(every, size):
            tried += 1
            if tried > limit:
                if stopped is not None:
                    stopped.append(limit)
                return
            if closure(build_join_graph(some)) == full and set(some) != set(given):
                yield qual_graph_of(graph.nodes, some)


def query_doublets(graph: QualGraph, limit: int = MAX_CANDIDATES) -> int | None:
    """Most over equivalent graphs of their fewest doublets; None if one of them has no cycle."""
    best = -1
    for g in equivalents(graph, limit):
        n = graph_doublets(g)
        if n is None:
            return None
        best = max(best, n)
    return best


def find_tree_equivalent(graph: QualGraph, limit: int = MAX_CANDIDATES) -> QualGraph | None:
    return next((g for g in equivalents(graph, limit) if graph_doublets(g) is None), None)


@dataclass(frozen=True)
class QueryClass:
    """``kind``: tree, multi-doublet or weak-1-doublet, of the most tractable equivalent graph."""

    kind: str
    graph: QualGraph
    doublets: int | None
    multiple_edges: bool
    simple_cycle: tuple[str, ...] | None
    #: Why a better equivalent graph may exist all the same.
    caution: str = ""

    @property
    def name(self) -> str:
        edges = "multiple" if self.multiple_edges else "simple"
        cycle = f", simple cycle of {len(self.simple_cycle)}" if self.simple_cycle else ""
        number = "" if self.doublets is None else f", {self.doublets} doublets"
        return f"{self.kind} ({edges} edges{number}{cycle})"


def classify(graph: QualGraph, limit: int | None = None) -> QueryClass:
    best, most, stopped = graph, graph_doublets(graph), []
    if most is not None and most < 2:
        for g in equivalents(graph, MAX_CANDIDATES if limit is None else limit, stopped):
            n = graph_doublets(g)
            if n is None or n > most:
                best, most = g, n
            if n is None or n >= 2:
                stopped.clear()
                break
    found = cycles(best) if most is not None else []
    single = tuple(found[0]) if found and len(found) == 1 and len(found[0]) == len(best.nodes) else None
    kind = "tree" if most is None else "multi-doublet" if most >= 2 else "weak-1-doublet"
    cautions = [f"more than {MAX_CYCLES} cycles: doublets are bounded from below"] if found is None else []
    cautions += [f"search for equivalent graphs stopped after {n}" for n in stopped]
    return QueryClass(kind, best, most, best.has_multiple, single, "; ".join(cautions))


def orient(graph: QualGraph, root: str | None = None) -> list[tuple[str, str]] | None:
    """Edges (from, to) of an acyclic DOWN orientation, in topological order, or None.

    Any two edges into one node must form a doublet, and every cycle must have two.
    """
    least = graph_doublets(graph)
    if least is not None and least < 2:
        return None
    if least is None:
        roots, out, seen = ([root] if root else []) + graph.nodes, [], set()
        for r in roots:
            queue = [r] if r not in seen else []
            seen.update(queue)
            while queue:
                a = queue.pop(0)
                for b in graph.neighbours(a):
                    if b not in seen:
                        seen.add(b)
                        out.append((a, b))
                        queue.append(b)
        return out
    # A node may come next if its placed neighbours form doublets there, two by two; more of them only make that harder.
    near = {n: graph.neighbours(n) for n in graph.nodes}
    failed: set[frozenset[str]] = set()

    def go_on(order: list[str], placed: frozenset[str]) -> list[str] | None:
        if len(order) == len(graph.nodes):
            return order
        if placed in failed:
            return None
        ins = {n: [m for m in near[n] if m in placed] for n in graph.nodes if n not in placed}
        fits = {n: all(_is_doublet(graph, a, n, b) for a, b in combinations(i, 2)) for n, i in ins.items()}
        if all(fits.values()):
            for n, i in ins.items():
                if i and (found := go_on([*order, n], placed | {n})):
                    return found
        failed.add(placed)
        return None

    for first in [root] if root else graph.nodes:
        if order := go_on([first], frozenset([first])):
            return [(a, n) for k, n in enumerate(order) for a in order[:k] if a in near[n]]
    return None


def _is_doublet(graph: QualGraph, a: str, here: str, b: str) -> bool:
    if graph.is_multiple(a, here) or graph.is_multiple(here, b):
        return False
    first, second = graph.label(a, here)[0], graph.label(here, b)[0]
    return first.right_attr == second.left_attr and {first.op[0], second.op[0]} == {"<", ">"}


def procedure_for(found: QueryClass) -> str:
    """Which procedure gives all partial solutions of a class."""
    if found.kind != "weak-1-doublet":
        return "up-down with multi-attribute semi-joins" if found.multiple_edges else "up-down with single-attribute semi-joins"
    if found.simple_cycle:
        return "one-doublet shortcut" if found.doublets == 1 and not found.multiple_edges else "cycle by generalized semi-joins"
    return "spanning tree by generalized semi-joins"
