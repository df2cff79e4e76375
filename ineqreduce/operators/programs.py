"""Programs of (generalized) semi-joins that give partial solutions.

A program works on *cores*: each relation's distinct join-attribute rows, in columns named
``alias__attribute``.  A relation's rows are then kept by one semi-join with its core, so
duplicates stay and other columns are never moved before the end.

For every clause that is closed by carrying (k-th) two columns are passed on: ``k<k>_l``,
a value of its left attribute, and ``k<k>_r``, one of its right attribute.  One copy per
clause gives each copy one direction in which it can be compacted.
"""

from __future__ import annotations

import math
import random
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans import joingraph, qualgraph
from ..plans.qualgraph import QualGraph, QueryClass
from ..plans.query import Clause, InequalityQuery, QueryError
from ..sources.workspace import Scratch
from .projection import direction_of
from .semijoin import Carry, On, compacted, generalized_semi_join, one_per_row, row_bytes, semi_join, source_qual
from .sweep import expected_bytes, no_nulls


#: Extended rows up to which a program for one relation does not drop those that carry no deciding value.
COMPACT_ROWS = 200_000


def column(relation: str, attr: str) -> str:
    return f"{relation}__{attr}"


def on_clauses(clauses: Iterable[Clause], target: str) -> On:
    return [(column(target, c.left_attr), c.op, column(c.right, c.right_attr)) for c in (c.oriented(target) for c in clauses)]


@dataclass
class StepRecord:
    """What one step did: rows and bytes shipped, rows of the extended target."""

    target: str
    source: str
    kind: str
    shipped_rows: int
    shipped_bytes: int
    full_rows: int
    rows: int


@dataclass
class Reduction:
    """Cores of the partial solutions (of ``exact`` relations) and how they were found."""

    query: InequalityQuery
    cores: dict[str, DataFrame]
    method: str
    exact: list[str]
    steps: list[tuple[str, str]]
    records: list[StepRecord] = field(default_factory=list)
    rounds: int = 0
    empty: bool = False
    #: Solutions that a program has made of the relations themselves.
    direct: dict[str, DataFrame] = field(default_factory=dict)

    def solution(self, relation: str) -> DataFrame:
        """Rows of the relation that take part in an answer, duplicates and all columns kept."""
        return self.direct[relation] if relation in self.direct else self._against(relation, "left_semi")

    def dangling(self, relation: str) -> DataFrame:
        """Rows of the relation that take part in no answer."""
        return self._against(relation, "left_anti")

    def _against(self, relation: str, how: str) -> DataFrame:
        base = self.query.relations[relation]
        if self.empty:
            return base if how == "left_anti" else base.where(F.lit(False))
        attrs = self.query.attributes(relation)
        if not attrs:
            some = self.cores[relation].limit(1).select(F.lit(1).alias("__some"))
            return base.join(F.broadcast(some), F.col("__some").isNotNull(), how)
        core = self.cores[relation]
        test = F.lit(True)
        for a in attrs:
            test = test & (base[a].cast(core.schema[column(relation, a)].dataType) == core[column(relation, a)])
        return base.join(core.select(*[column(relation, a) for a in attrs]), test, how)

    def solutions(self) -> dict[str, DataFrame]:
        return {r: self.solution(r) for r in self.exact}


class Workspace:
    """State of a running program: cores by alias, written after each step.

    A ``lazy`` one leaves steps to Catalyst, for programs that read each core once.
    """

    def __init__(self, query: InequalityQuery, label: str, metrics: bool = False, lazy: bool = False, distinct: bool = True):
        self.query, self.metrics, self.lazy = query.bind(), metrics, lazy and not metrics
        first = next(iter(query.relations.values()))
        self.scratch = Scratch(first.sparkSession, label)
        self.records: list[StepRecord] = []
        self.steps: list[tuple[str, str]] = []
        kinds = {n: query.common_type(part) for part in joingraph.weak_components(joingraph.build_join_graph(query.clauses)) for n in part}
        self.cores: dict[str, DataFrame] = {}
        self.attributes: dict[str, list[Column]] = {}
        #: Relations whose core may hold rows with equal attributes.
        self.extended: set[str] = set() if distinct or not self.lazy else set(query.relations)
        #: Tables of whole sets that are nested, by carried column; measured programs list every value instead.
        self.sets: dict[str, DataFrame] | None = None if metrics else {}
        for r, df in query.relations.items():
            attrs = self.attributes[r] = [F.col(a).cast(kinds[r, a]).alias(column(r, a)) for a in query.attributes(r)]
            core = no_nulls(df.select(*attrs)) if attrs else df.select(F.lit(1).alias(column(r, "_any"))).limit(1)
            core = core.distinct() if attrs and (distinct or not self.lazy) else core
            self.cores[r] = self.keep(core, f"core-{r}")

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        return df if self.lazy else self.scratch.keep(df, name)

    def core_columns(self, relation: str) -> list[str]:
        return [c for c in self.cores[relation].columns if c.startswith(f"{relation}__")]

    def _record(self, target: str, source: str, kind: str, on: On, carry: list[Carry], shipped: Callable[[], DataFrame]) -> None:
        self.steps.append((target, source))
        if not self.metrics:
            return
        front = shipped()
        rows = front.count()
        full = self.cores[source].select(*dict.fromkeys([s for *_, s in on] + [c.source for c in carry])).distinct().count()
        self.records.append(StepRecord(target, source, kind, rows, rows * row_bytes(front), full, self.cores[target].count()))

    def semi(self, target: str, source: str, clauses: Iterable[Clause] | None = None, via: str = "frontier") -> None:
        """target := target semi-joined by source on all their clauses, or on the given ones."""
        from .projection import inequality_projection

        clauses = self.query.between(target, source) if clauses is None else list(clauses)
        on, name = on_clauses(clauses, target), f"step{len(self.steps)}-{target}"
        out = semi_join(self.cores[target], self.cores[source], on, self.scratch, via=via, name=name)
        source_core = self.cores[source]
        self.cores[target] = self.keep(out, name)
        self.scratch.retain(self.cores.values())
        self._record(target, source, "semi-join", on, [], lambda: inequality_projection(source_core, source_qual(on), self.scratch, name=f"{name}-measured"))

    def generalized(self, target: str, source: str, carry: list[Carry], keep: list[str], directions: dict[str, int], compact: bool = True) -> None:
        """target := target generalized-semi-joined by source; carried columns outside ``keep`` go."""
        from .projection import ProjectionQual, inequality_projection

        on, name = on_clauses(self.query.between(target, source), target), f"step{len(self.steps)}-{target}"
        own = self.core_columns(target)
        single = not carry or (compact and one_per_row(self.cores[target], self.cores[source], on, carry))
        out = generalized_semi_join(self.cores[target], self.cores[source], on, carry, self.scratch, compact, [*own, *keep], name, self.sets)
        if not single:
            self.extended.add(target)
        if compact and not (single and (target not in self.extended or set(keep) <= {c.name for c in carry})):
            extremes = any(directions[c] for c in keep)
            if extremes:
                out = self.scratch.keep(out, f"{name}-joined")
            # a few rows more do no harm where nothing but the next step reads them
            if not (extremes and self.lazy and out.count() <= COMPACT_ROWS):
                out = compacted(out, own, directions, self.scratch, f"{name}-compact")
        source_core = self.cores[source]
        self.cores[target] = self.keep(out, name)
        self.scratch.retain([*self.cores.values(), *(self.sets or {}).values()])
        parts = source_qual(on).parts + tuple((c.source, {-1: "<=", 1: ">=", 0: "="}[c.direction]) for c in carry)
        self._record(target, source, "generalized", on, carry, lambda: inequality_projection(source_core, ProjectionQual(parts), self.scratch, name=f"{name}-measured"))

    def finish(self, method: str, exact: Iterable[str] | None = None, rounds: int = 0) -> Reduction:
        return Reduction(self.query, self.cores, method, list(exact or self.cores), self.steps, self.records, rounds)


# ---- semi-join programs ----


def run_program(work: Workspace, steps: Iterable[tuple[str, str]], single: bool = False) -> None:
    """Semi-joins in order; ``single`` applies the clauses of an edge one at a time."""
    for target, source in steps:
        if single:
            for clause in work.query.between(target, source):
                work.semi(target, source, [clause])
        else:
            work.semi(target, source)


def up_down_steps(graph: QualGraph, root: str | None = None) -> list[tuple[str, str]]:
    """UP (each origin by its destination, last first), then DOWN."""
    down = qualgraph.orient(graph, root)
    if down is None:
        raise QueryError("UP and DOWN need a tree or two doublets on every cycle")
    return list(reversed(down)) + [(b, a) for a, b in down]


def up_down(query: InequalityQuery, edge: str = "multi", root: str | None = None, metrics: bool = False) -> Reduction:
    """All partial solutions of a tree or multi-doublet query by UP then DOWN.

    ``edge='single'`` compares one attribute at a time: exact for simple edges only.
    """
    graph = qualgraph.build_qual_graph(query)
    work = Workspace(query, "up-down", metrics)
    run_program(work, up_down_steps(graph, root), single=edge == "single")
    return work.finish(f"up_down_{edge}")


def up_only(query: InequalityQuery, relation: str, edge: str = "multi", metrics: bool = False) -> Reduction:
    """The partial solution of one relation of a tree or multi-doublet query: UP alone, with it as the root.

    In a tree every core is read once, so the whole program is one plan for Catalyst, and the root is reduced itself.
    """
    graph = qualgraph.build_qual_graph(query)
    down = qualgraph.orient(graph, relation)
    if down is None or down[0][0] != relation:
        return up_down(query, edge, metrics=metrics)
    tree = len({b for _, b in down}) == len(down)
    work = Workspace(query, "up", metrics, lazy=tree, distinct=False)  # a semi-join adds up its source itself
    whole = query.relations[relation]
    direct = work.lazy and not set(whole.columns) & set(work.core_columns(relation))
    if direct:
        work.cores[relation] = whole.select("*", *work.attributes[relation])
    run_program(work, list(reversed(down)), single=edge == "single")
    done = work.finish("up", [relation])
    if direct:
        done.direct[relation] = done.cores[relation].select(*whole.columns)
        done.cores[relation] = done.cores[relation].select(*work.core_columns(relation)).distinct()
    return done


def reduce_to_fixpoint(query: InequalityQuery, mode: str = "multi", via: str = "frontier", metrics: bool = False) -> Reduction:
    """Semi-joins both ways over all edges until no row count changes; rows only go, so that comes to an end.

    Keeps every row of the partial solutions; exact only for trees and multi-doublet queries.
    """
    work = Workspace(query, f"fixpoint-{mode}", metrics)
    edges = qualgraph.build_qual_graph(query).edges
    before, rounds = None, 0
    while (now := {r: c.count() for r, c in work.cores.items()}) != before:
        before, rounds = now, rounds + 1
        for a, b in edges:
            for target, source in ((a, b), (b, a)):
                if mode == "single":
                    for clause in query.between(target, source):
                        work.semi(target, source, [clause], via)
                else:
                    work.semi(target, source, via=via)
    return work.finish(f"{mode}_fixpoint", rounds=rounds)


# ---- generalized programs ----


@dataclass(frozen=True)
class Embedded:
    """A clause closed by carrying along ``path``, from its left relation to its right one."""

    clause: Clause
    path: tuple[str, ...]
    number: int
    full_sets: bool = False

    @property
    def left(self) -> str:
        return f"k{self.number}_l"

    @property
    def right(self) -> str:
        return f"k{self.number}_r"

    @property
    def directions(self) -> dict[str, int]:
        """A left value that is to be small is carried as a minimum, and so on."""
        d = 0 if self.full_sets else direction_of(self.clause.op)
        return {self.left: d, self.right: -d}

    def crossing(self, target: str, source: str) -> tuple[str, str, str] | None:
        """(column shipped, the target's other column, operator from that column's side) on this tree edge."""
        for a, b in zip(self.path, self.path[1:], strict=False):
            if (source, target) == (a, b):
                return self.left, self.right, self.clause.flip().op
            if (source, target) == (b, a):
                return self.right, self.left, self.clause.op
        return None


def run_embedded(query: InequalityQuery, tree: dict[str, str], embedded: list[Embedded], steps: list[tuple[str, str]], label: str, metrics: bool = False, compact: bool = True) -> Workspace:
    """Generalized semi-joins along tree edges; a value is tested where its counterpart has arrived.

    Where every core is read by one step only, the steps make one plan.
    """
    edges = {frozenset(e) for e in tree.items()}
    real = [c for c in query.clauses if c.pair in edges]
    closing = [e.clause for e in embedded]
    if sorted(real + closing) != sorted(query.clauses):
        raise QueryError("tree and embedded clauses do not make up the query")
    work = Workspace(query, label, metrics, lazy=len({source for _, source in steps}) == len(steps) and len({frozenset(s) for s in steps}) == len(steps))
    work.query = query.with_clauses(real)
    directions = {c: d for e in embedded for c, d in e.directions.items()}
    have: dict[str, set[str]] = {r: set() for r in query.aliases}
    for e in embedded:
        for relation, attr, name in ((e.clause.left, e.clause.left_attr, e.left), (e.clause.right, e.clause.right_attr, e.right)):
            work.cores[relation] = work.cores[relation].withColumn(name, F.col(column(relation, attr)))
            have[relation].add(name)

    def needed_later(relation: str, after: int) -> set[str]:
        out: set[str] = set()
        for target, source in steps[after + 1 :]:
            for e in embedded:
                found = e.crossing(target, source)
                if found and source == relation:
                    out.add(found[0])
                if found and target == relation:
                    out.add(found[1])
        return out

    for k, (target, source) in enumerate(steps):
        carry = []
        for e in embedded:
            found = e.crossing(target, source)
            if found and found[0] in have[source]:
                shipped, other, op = found
                carry.append(Carry(shipped, shipped, directions[shipped], (other, op) if other in have[target] else None))
        later = needed_later(target, k)
        keep = sorted((have[target] | {c.name for c in carry}) & later)
        work.generalized(target, source, carry, keep, directions, compact)
        have[target] = set(keep)
    work.query = query
    for r in query.aliases:
        own = work.core_columns(r)
        if set(work.cores[r].columns) != set(own):
            work.cores[r] = work.keep(work.cores[r].select(*own).distinct(), f"end-{r}")
    work.scratch.retain(work.cores.values())
    return work


def _tree_steps(parent: dict[str, str], root: str, order: list[str]) -> list[tuple[str, str]]:
    """Leaf to root, then root to leaf."""
    depth = {root: 0}

    def of(n: str) -> int:
        if n not in depth:
            depth[n] = of(parent[n]) + 1
        return depth[n]

    nodes = sorted(parent, key=lambda n: (of(n), order.index(n)))
    return [(parent[n], n) for n in reversed(nodes)] + [(n, parent[n]) for n in nodes]


def embed(query: InequalityQuery, tree: dict[str, str], full_sets: bool = False) -> list[Embedded]:
    """The clauses outside the tree with the tree paths that they are spread over."""
    edges = {frozenset(e) for e in tree.items()}
    outside = [c for c in query.clauses if c.pair not in edges]
    return [Embedded(c, tuple(qualgraph.tree_path(tree, c.left, c.right)), k, full_sets) for k, c in enumerate(outside)]


def crossing_width(query: InequalityQuery, tree: dict[str, str]) -> int:
    """Most embedded clauses over one tree edge."""
    count: dict[frozenset[str], int] = {}
    for e in embed(query, tree):
        for a, b in zip(e.path, e.path[1:], strict=False):
            count[frozenset((a, b))] = count.get(frozenset((a, b)), 0) + 1
    return max(count.values(), default=0)


def expected_sizes(query: InequalityQuery) -> dict[str, int]:
    """Bytes of every relation's join attributes, as Catalyst expects them."""
    return {r: expected_bytes(df.select(*query.attributes(r))) if query.attributes(r) else 1 for r, df in query.relations.items()}


def choose_root(query: InequalityQuery, sizes: dict[str, int] | None = None) -> str:
    """The largest relation, which is then rewritten at the turn only; of equal ones the best connected."""
    graph, sizes = qualgraph.build_qual_graph(query), sizes or expected_sizes(query)
    return max(query.aliases, key=lambda r: (sizes.get(r, 0), len(graph.neighbours(r)), -query.aliases.index(r)))


#: How many times as many rows as the fewest a tree may be expected to extend its relations to, to be chosen for other reasons.
ROWS_FACTOR = 4


class Expected:
    """Rows that carried values are expected to take, from rows and about how many different values each join attribute has."""

    def __init__(self, query: InequalityQuery):
        self.query, self.rows, self.different = query, {}, {}
        for r, df in query.relations.items():
            attrs = query.attributes(r)
            got = df.agg(F.count("*"), *[F.approx_count_distinct(a) for a in attrs]).first()
            self.rows[r], self.different[r] = max(1, got[0]), {a: max(1, n) for a, n in zip(attrs, got[1:], strict=True)}

    def partners(self, a: str, b: str) -> float:
        """Rows of ``b`` that a row of ``a`` meets."""
        out = float(self.rows[b])
        equal = [c.oriented(a) for c in self.query.between(a, b) if c.op == "="]
        for c in equal:
            out /= max(self.different[a][c.left_attr], self.different[b][c.right_attr])
        return max(1.0, out)

    def extended(self, tree: dict[str, str]) -> float:
        """Rows of all relations once whole sets of equality values have come over them, from either side; an extreme is one value."""
        out = {r: float(n) for r, n in self.rows.items()}
        for e in embed(self.query, tree):
            if e.clause.op == "=":
                for path, attr in ((e.path, e.clause.left_attr), (e.path[::-1], e.clause.right_attr)):
                    carried = 1.0
                    for a, b in zip(path, path[1:], strict=False):
                        carried = min(carried * self.partners(b, a), self.different[path[0]][attr])
                        out[b] = max(out[b], self.rows[b] * carried)
        return sum(out.values())

    def round_trip(self, cycle: list[str]) -> float:
        """Rows of the others once whole sets of the last relation's closing attributes have come over them, from either side."""
        last, out = cycle[-1], 0.0
        attrs = {c.attr(last) for c in self.query.between(last, cycle[0])}
        values = float(min(self.rows[last], math.prod(self.different[last][a] for a in attrs)))
        for path in ([last, *cycle[:-1]], cycle[::-1]):
            carried = 1.0
            for a, b in zip(path, path[1:], strict=False):
                known = a == last and attrs <= {c.attr(last) for c in self.query.between(a, b) if c.op == "="}  # the set is the one value that is met
                carried = 1.0 if known else min(carried * self.partners(b, a), values)
                out += self.rows[b] * carried
        return out


def _few_rows(query: InequalityQuery, trees: list[dict[str, str]], preferred: dict[str, str]) -> list[dict[str, str]]:
    """The trees that are not expected to extend relations to many more rows than another; none goes where the preferred one carries extremes only."""
    if len(trees) < 2 or all(e.clause.op != "=" for e in embed(query, preferred)):
        return trees
    expected = Expected(query)
    rows = [expected.extended(t) for t in trees]
    return [t for t, n in zip(trees, rows, strict=True) if n <= ROWS_FACTOR * min(rows)]


def choose_tree(query: InequalityQuery, root: str, sizes: dict[str, int] | None = None) -> dict[str, str]:
    """Of trees that prefer equality edges and multiply no rows, the one with the least crossing width, then the fewest bytes of extended relations."""
    graph, sizes = qualgraph.build_qual_graph(query), sizes or expected_sizes(query)
    weight = {p: 0.0 if any(c.op == "=" for c in v) else 1.0 for p, v in graph.labels.items()}
    found = [qualgraph.spanning_tree(graph, root, weight)]
    for pair in graph.labels:
        found.append(qualgraph.spanning_tree(graph, root, weight | {pair: weight[pair] + 2}))
    extended = lambda t: sum(sizes.get(r, 0) for e in embed(query, t) for r in e.path)
    rank = lambda t: (crossing_width(query, t), sum(weight[frozenset(e)] for e in t.items()), extended(t))
    return min(_few_rows(query, found, min(found, key=rank)), key=rank)


def spanning_tree_reduce(query: InequalityQuery, tree: dict[str, str] | None = None, root: str | None = None, sizes: dict[str, int] | None = None, metrics: bool = False, compact: bool = True, only_root: bool = False) -> Reduction:
    """All partial solutions of any connected query: embed what is outside a tree, then up and down it.

    ``only_root`` stops at the turn, where the root's solution is exact.
    """
    sizes = sizes or expected_sizes(query)
    root = root or choose_root(query, sizes)
    tree = tree or choose_tree(query, root, sizes)
    steps = _tree_steps(tree, root, query.aliases)
    work = run_embedded(query, tree, embed(query, tree), steps[: len(tree)] if only_root else steps, "spanning-tree", metrics, compact)
    return work.finish("spanning_tree", [root] if only_root else None)


def _cycle_of(query: InequalityQuery, closing: tuple[str, str] | None) -> list[str]:
    """Relations of a simple cycle so that the closing edge joins the last to the first."""
    graph = qualgraph.build_qual_graph(query)
    found = qualgraph.cycles(graph) or []
    if len(found) != 1 or len(found[0]) != len(query.aliases):
        raise QueryError("the query's graph is not one cycle")
    cycle = found[0]
    if closing is None:
        # open where it costs least: keep equalities inside, close an inequality, and carry no sets that multiply rows
        edges = [(cycle[k - 1], cycle[k]) for k in range(len(cycle))]
        rank = lambda e: (all(c.op != "=" for c in graph.label(*e)), -len(graph.label(*e)))
        opened = {e: _path_tree(_turned(cycle, e)) for e in edges}
        few = _few_rows(query, list(opened.values()), opened[max(edges, key=rank)])
        closing = max((e for e in edges if opened[e] in few), key=rank)
        if closing == (cycle[-1], cycle[0]):
            return cycle
    last, first = closing
    if frozenset(closing) not in graph.labels:
        raise QueryError(f"no edge between {last} and {first}")
    return _turned(cycle, closing)


def _turned(cycle: list[str], closing: tuple[str, str]) -> list[str]:
    """The cycle from the closing edge's second relation on to its first."""
    last, first = closing
    at = cycle.index(first)
    turned = cycle[at:] + cycle[:at]
    return turned if turned[-1] == last else [turned[0], *reversed(turned[1:])]


def with_fewest_closing(query: InequalityQuery) -> InequalityQuery:
    """A simple cycle whose relations share equal attributes, with those equalities laid along all edges but one, where that leaves fewer clauses to close.

    Any chain through an equality class says the same; one inequality is closed by one extreme, two may take whole sets.
    """
    found = qualgraph.cycles(qualgraph.build_qual_graph(query)) or []
    if len(found) != 1 or len(found[0]) != len(query.aliases):
        return query
    cycle = found[0]
    classes = [dict(part) for part in joingraph.equality_classes(joingraph.build_join_graph(query.clauses)) if len(part) == len(cycle) == len({r for r, _ in part})]
    others = [c for c in query.clauses if c.op != "=" or not any(of.get(r) == a for of in classes for r, a in c.nodes)]
    edges = [(cycle[k - 1], cycle[k]) for k in range(len(cycle))]

    def laid(edge: tuple[str, str]) -> InequalityQuery:
        path = _turned(cycle, edge)
        return query.with_clauses(others + [Clause(a, of[a], "=", b, of[b]) for of in classes for a, b in zip(path, path[1:], strict=False)])

    def rank(q: InequalityQuery, edge: tuple[str, str]) -> tuple[bool, int]:
        return any(c.op == "=" for c in q.between(*edge)), len(q.between(*edge))

    now = min(rank(query, e) for e in edges)
    ways = [(rank(q, e), k) for k, e in enumerate(edges) if (q := laid(e)).between(*e)] if classes else []
    return laid(edges[min(ways)[1]]) if ways and min(ways)[0] < now else query


def _smallest_sets(query: InequalityQuery) -> list[str]:
    """The cycle opened at the edge, and ending in the relation, whose closing values are expected to take the fewest rows as sets."""
    cycle, expected = _cycle_of(query, None), Expected(query)
    edges = [(cycle[k - 1], cycle[k]) for k in range(len(cycle))]
    return min((_turned(cycle, e) for a, b in edges for e in ((a, b), (b, a))), key=expected.round_trip)


def _path_tree(cycle: list[str]) -> dict[str, str]:
    return dict(zip(cycle, cycle[1:], strict=False))


def cycle_adjacent(query: InequalityQuery, closing_edge: tuple[str, str] | None = None, order: str = "forward-backward", seed: int = 0, metrics: bool = False, compact: bool = True) -> Reduction:
    """A simple cycle, closed over the two relations at its opened edge (last, first).

    The forward program hands on values of the first relation, the backward one those of the
    last; any interleaving of the two gives all partial solutions.
    """
    cycle = _cycle_of(query, closing_edge)
    tree = _path_tree(cycle)
    forward = [(b, a) for a, b in zip(cycle, cycle[1:], strict=False)]
    backward = [(a, b) for a, b in reversed(list(zip(cycle, cycle[1:], strict=False)))]
    steps = forward + backward if order == "forward-backward" else backward + forward if order == "backward-forward" else interleaved(forward, backward, seed)
    return run_embedded(query, tree, embed(query, tree), steps, "cycle-adjacent", metrics, compact).finish("cycle_adjacent")


def interleaved(a: list, b: list, seed: int) -> list:
    """A random merge that keeps both orders."""
    a, b, rng, out = list(a), list(b), random.Random(seed), []
    while a or b:
        out.append(a.pop(0) if a and (not b or rng.random() < len(a) / (len(a) + len(b))) else b.pop(0))
    return out


def cycle_target(query: InequalityQuery, relation: str, reduce: bool = True, closing_edge: tuple[str, str] | None = None, metrics: bool = False) -> Reduction:
    """The partial solution of one relation of a simple cycle; others are not finished.

    ``reduce=False`` carries whole value sets (nested ones by their places in one table), ``True`` only the deciding extremes.
    """
    cycle = _cycle_of(query, closing_edge)
    tree, at = _path_tree(cycle), cycle.index(relation)
    steps = [(cycle[k + 1], cycle[k]) for k in range(at)] + [(cycle[k - 1], cycle[k]) for k in range(len(cycle) - 1, at, -1)]
    work = run_embedded(query, tree, embed(query, tree, full_sets=not reduce), steps, "cycle-target", metrics, compact=reduce)
    return work.finish("cycle_target" + ("" if reduce else "_full"), [relation])


def each_target(query: InequalityQuery, metrics: bool = False) -> Reduction:
    """Baseline: all partial solutions of a simple cycle by one single-target program per relation."""
    runs = {r: cycle_target(query, r, metrics=metrics) for r in query.aliases}
    steps = [s for done in runs.values() for s in done.steps]
    return Reduction(query, {r: done.cores[r] for r, done in runs.items()}, "each_target", query.aliases, steps, [x for done in runs.values() for x in done.records])


#: From the closing operator (first relation's side) to the test of the two carried copies of the last relation's value.
EXTREME_LABEL = {"=": "=", "<=": ">=", "<": ">=", ">=": "<=", ">": "<="}


def extreme_label(op: str) -> str:
    return EXTREME_LABEL[op]


def cycle_single_relation(query: InequalityQuery, compare: str = "extreme", closing_edge: tuple[str, str] | None = None, x: list[str] | None = None, order: str = "forward-backward", seed: int = 0, metrics: bool = False) -> Reduction:
    """A simple cycle, closed by comparing values of its last relation that come round both ways.

    ``compare='equality'``: whole sets of the last relation's closing attributes (or of ``x``,
    any of its join attributes that include them) must meet; without a given edge the one
    with the smallest sets is closed.  ``'extreme'``: one copy per closing clause and way,
    compared by :data:`EXTREME_LABEL`.
    """
    cycle = _smallest_sets(query) if compare == "equality" and closing_edge is None and x is None else _cycle_of(query, closing_edge)
    first, last = cycle[0], cycle[-1]
    closing = query.between(first, last)
    work = Workspace(query, "cycle-single", metrics)
    if compare == "equality":
        attrs = list(dict.fromkeys(x or [c.right_attr for c in closing]))
        if not {c.right_attr for c in closing} <= set(attrs):
            raise QueryError("x must hold the closing attributes of the last relation")
        copies = [(a, "=", 0, 0) for a in attrs]
    else:
        # for `first < last` the near copy is a minimum of the last relation's values, the far one a maximum
        copies = [(c.right_attr, extreme_label(c.op), direction_of(c.op), -direction_of(c.op)) for c in closing]
    # copies: attribute, test "far op near", direction of the near copy (way over the first relation), of the far copy
    near, far = [f"near{k}" for k in range(len(copies))], [f"far{k}" for k in range(len(copies))]
    directions = {**{n: c[2] for n, c in zip(near, copies, strict=True)}, **{n: c[3] for n, c in zip(far, copies, strict=True)}}
    base = work.cores[last]
    for name, (attr, *_) in zip(far, copies, strict=True):
        base = base.withColumn(name, F.col(column(last, attr)))
    work.cores[last] = base
    have = {r: set() for r in cycle}
    have[last] = set(far)
    way1 = [(cycle[0], last)] + [(b, a) for a, b in zip(cycle, cycle[1:], strict=False)]
    way2 = [(a, b) for a, b in reversed(list(zip(cycle, cycle[1:], strict=False)))]
    tagged = [[("near", *s) for s in way1], [("far", *s) for s in way2]]
    steps = tagged[0] + tagged[1] if order == "forward-backward" else tagged[1] + tagged[0] if order == "backward-forward" else interleaved(*tagged, seed)

    def far_needed(relation: str, after: int) -> bool:
        return any(r == relation and way == "far" for way, _, r in steps[after + 1 :])

    for k, (way, target, source) in enumerate(steps):
        mine, other = (near, far) if way == "near" else (far, near)
        carry = []
        for n, o, (attr, op, *_) in zip(mine, other, copies, strict=True):
            origin = column(last, attr) if source == last and (way == "near" or n not in have[source]) else n
            test = None
            if o in have[target]:
                test = (o, op) if way == "near" else (o, {"=": "=", ">=": "<=", "<=": ">="}[op])
            carry.append(Carry(origin, n, directions[n], test))
        later = steps[k + 1 :]
        keep = set()
        for n in (have[target] | set(mine)):
            kind = "near" if n in near else "far"
            ships = any(w == kind and s == target for w, _, s in later)
            tests = any(w != kind and t == target for w, t, _ in later)
            if ships or tests:
                keep.add(n)
        work.generalized(target, source, carry, sorted(keep), directions)
        have[target] = keep
    for r in cycle:
        own = work.core_columns(r)
        if set(work.cores[r].columns) != set(own):
            work.cores[r] = work.scratch.keep(work.cores[r].select(*own).distinct(), f"end-{r}")
    work.scratch.retain(work.cores.values())
    return work.finish(f"cycle_single_{compare}")


# ---- shortcuts, baselines and the planner ----


def one_doublet_reduce(query: InequalityQuery, metrics: bool = False) -> Reduction:
    """A simple cycle of simple edges with one doublet: semi-joins solve every relation but the doublet's own."""
    graph = qualgraph.build_qual_graph(query)
    found = qualgraph.cycles(graph) or []
    where = qualgraph.doublets(graph, found[0]) if len(found) == 1 else []
    if len(found) != 1 or len(found[0]) != len(query.aliases) or graph.has_multiple or len(where) != 1:
        raise QueryError("the query's graph is not one cycle of simple edges with one doublet")
    fixed = reduce_to_fixpoint(query, "multi", metrics=metrics)
    special = cycle_target(query, where[0], metrics=metrics)
    cores = fixed.cores | {where[0]: special.cores[where[0]]}
    return Reduction(query, cores, "one_doublet", list(query.aliases), fixed.steps + special.steps, fixed.records + special.records, fixed.rounds)


def try_semijoin_only(query: InequalityQuery) -> Reduction | None:
    """By semi-joins alone where an equivalent graph is a tree or has two doublets per cycle, else None."""
    found = qualgraph.classify(qualgraph.build_qual_graph(query))
    if found.kind == "weak-1-doublet":
        return None
    same = query.with_clauses([c for v in found.graph.labels.values() for c in v])
    return up_down(same, "multi" if found.multiple_edges else "single")


def _joined(query: InequalityQuery, frames: dict[str, DataFrame]) -> DataFrame:
    """Join of all frames, whose columns are named by relation, on the query's clauses."""
    from .semijoin import compare

    left = [r for r in query.aliases]
    done, out = [left[0]], frames[left[0]]
    todo = left[1:]
    while todo:
        nxt = next((r for r in todo if any(query.between(d, r) for d in done)), todo[0])
        todo.remove(nxt)
        test = F.lit(True)
        for d in done:
            for c in query.between(d, nxt):
                test = test & compare(F.col(column(d, c.left_attr)), c.op, F.col(column(nxt, c.right_attr)))
        out = out.join(frames[nxt], test)
        done.append(nxt)
    return out


def join_then_project(query: InequalityQuery, relation: str) -> Reduction:
    """Baseline: join all cores, project on one relation."""
    work = Workspace(query, "join-project")
    full = _joined(query, work.cores)
    work.cores[relation] = work.scratch.keep(full.select(*work.core_columns(relation)).distinct(), f"end-{relation}")
    return work.finish("join_then_project", [relation])


def answer(query: InequalityQuery, target: list[str] | None = None, reduction: Reduction | None = None) -> DataFrame:
    """The query's answer (a bag) on ``alias.column`` targets, joined from reduced relations."""
    target = target or query.target
    reduction = reduction or reduce(query)
    frames = {}
    for r in query.aliases:
        shown = [t.split(".")[1] for t in target if t.split(".")[0] == r]
        attrs = list(dict.fromkeys(query.attributes(r) + shown))
        frames[r] = reduction.solution(r).select(*[F.col(a).alias(column(r, a)) for a in attrs])
    return _joined(query, frames).select(*[F.col(t.replace(".", "__")).alias(t.split(".")[1]) for t in target])


def reduce(query: InequalityQuery, strategy: str = "auto", metrics: bool = False, sizes: dict[str, int] | None = None, strict_product: bool = True, allow_non_natural: bool = True, target: str | None = None, **options) -> Reduction:
    """Partial solutions of all relations of any query, by the procedure that its class calls for.

    With a ``target`` only that relation's is found, which takes half the steps or fewer.
    Parts that are not connected are reduced one by one; with ``strict_product`` an empty
    part empties the others too.
    """
    norm = joingraph.normalise(query)
    if not norm.natural and not allow_non_natural:
        raise QueryError("a chain of comparisons joins two attributes of one relation")
    if norm.contradictions:
        return Reduction(query, {}, "contradiction", list(query.aliases), [], empty=True)
    whole = norm.query
    if len(norm.parts) > 1:
        parts, cores, steps, records = [], {}, [], []
        for aliases in norm.parts:
            some = InequalityQuery({a: whole.relations[a] for a in aliases}, [c for c in whole.clauses if c.left in aliases])
            parts.append(_reduce_connected(some, strategy, metrics, sizes, target if target in aliases else None, **options))
            cores |= parts[-1].cores
            steps += parts[-1].steps
            records += parts[-1].records
        empty = strict_product and any(p.cores[p.exact[0]].isEmpty() for p in parts)
        exact = [r for p in parts for r in p.exact]
        direct = {} if empty else {r: df for p in parts for r, df in p.direct.items()}
        return Reduction(whole, cores, "+".join(p.method for p in parts), [r for r in query.aliases if r in exact], steps, records, empty=empty, direct=direct)
    return _reduce_connected(whole, strategy, metrics, sizes, target, **options)


def _reduce_connected(query: InequalityQuery, strategy: str, metrics: bool, sizes: dict[str, int] | None, target: str | None = None, **options) -> Reduction:
    if len(query.aliases) == 1:
        return Workspace(query, "single", metrics).finish("scan")
    if strategy == "auto":
        found = qualgraph.classify(qualgraph.build_qual_graph(query))
        query = query.with_clauses([c for v in found.graph.labels.values() for c in v])
        strategy = strategy_for(found)
        if strategy == "cycle_adjacent":
            query = with_fewest_closing(query)
        if target:
            if strategy in ("up_down", "up_down_single"):
                return up_only(query, target, "single" if strategy == "up_down_single" else "multi", metrics)
            if strategy in ("cycle_adjacent", "one_doublet"):
                return cycle_target(query, target, metrics=metrics)
            return spanning_tree_reduce(query, root=target, sizes=sizes, metrics=metrics, only_root=True)
    plans: dict[str, Callable[..., Reduction]] = {
        "up_down": lambda: up_down(query, metrics=metrics, **options),
        "up_down_single": lambda: up_down(query, "single", metrics=metrics, **options),
        "cycle_adjacent": lambda: cycle_adjacent(query, metrics=metrics, **options),
        "cycle_single": lambda: cycle_single_relation(query, metrics=metrics, **options),
        "one_doublet": lambda: one_doublet_reduce(query, metrics=metrics),
        "spanning_tree": lambda: spanning_tree_reduce(query, sizes=sizes, metrics=metrics, **options),
        "single_fixpoint": lambda: reduce_to_fixpoint(query, "single", metrics=metrics, **options),
        "multi_fixpoint": lambda: reduce_to_fixpoint(query, "multi", metrics=metrics, **options),
    }
    if strategy not in plans:
        raise QueryError(f"no strategy {strategy!r}; there are auto, {', '.join(plans)}")
    return plans[strategy]()


def strategy_for(found: QueryClass) -> str:
    if found.kind != "weak-1-doublet":
        return "up_down" if found.multiple_edges else "up_down_single"
    if found.simple_cycle:
        return "one_doublet" if found.doublets == 1 and not found.multiple_edges else "cycle_adjacent"
    return "spanning_tree"
