import random

import pytest

from ineqreduce.plans import joingraph as J
from ineqreduce.plans import qualgraph as Q
from ineqreduce.plans.query import Clause, InequalityQuery, QueryError, parse_where


def graph(text):
    clauses = parse_where(text)
    return Q.qual_graph_of(sorted({r for c in clauses for r in c.pair}), clauses)


def test_clause_flips_and_orients():
    c = Clause.parse("a.x <= b.y")
    assert c.flip() == Clause("b", "y", ">=", "a", "x")
    assert (c.attr("b"), c.op_from("b"), c.label) == ("y", ">=", (("x", "y"), "<="))
    assert c.oriented("b").flip() == c


@pytest.mark.parametrize("text", ["a.x <> b.y", "a.x != b.y", "a.x < 3", "a.x < a.y"])
def test_bad_clauses(text):
    with pytest.raises(QueryError):
        parse_where(text)


def test_binding_checks_names_and_types(spark):
    a = spark.createDataFrame([(1, {"k": 1})], "x int, m map<string,int>")
    b = spark.createDataFrame([("u",)], "y string")
    for text in ("a.z = b.y", "c.x = b.y", "a.m = b.y", "a.x = b.y"):
        with pytest.raises(QueryError):
            InequalityQuery({"a": a, "b": b}, parse_where(text)).bind()


def test_equality_by_chains_and_contradictions():
    g = J.build_join_graph(parse_where("a.x <= b.y, b.y <= c.z, c.z <= a.x"))
    assert J.equality_classes(g) == [{("a", "x"), ("b", "y"), ("c", "z")}]
    assert not J.find_contradictions(g)
    assert J.find_contradictions(J.build_join_graph(parse_where("a.x < b.y, b.y <= c.z, c.z < a.x")))


def test_attributes_of_one_relation_are_merged(spark):
    p = spark.createDataFrame([(1,), (2,)], "size int")
    left = spark.createDataFrame([(1, 1, 0), (1, 2, 1), (2, 2, 2)], "n int, q int, id int")
    merged = J.merge_same_relation(InequalityQuery({"p": p, "l": left}, parse_where("p.size = l.n, p.size = l.q")))
    assert len(merged.clauses) == 1
    assert sorted(r.id for r in merged.relations["l"].collect()) == [0, 2]


def test_naturalness():
    assert J.is_natural(J.build_join_graph(parse_where("a.x < b.y, b.z = c.w")))
    faults = J.naturalness_faults(J.build_join_graph(parse_where("a.x < b.y, b.y < a.z")))
    assert faults == [{("a", "x"), ("a", "z"), ("b", "y")}]
    names = J.natural_names(J.build_join_graph(parse_where("a.x < b.y, b.z = c.w")))
    assert names["a", "x"] == names["b", "y"] != names["b", "z"] == names["c", "w"]


def test_implied_and_redundant_clauses():
    given = parse_where("a.x < b.y, b.y <= c.z, a.x <= c.z")
    assert Clause("a", "x", "<", "c", "z") in J.implied_clauses(given)
    assert set(J.reduce_clauses(given)) == set(given[:2])
    assert [c.op for c in J.reduce_clauses(parse_where("a.x <= b.y, a.x >= b.y"))] == ["="]
    assert [c.op for c in J.reduce_clauses(parse_where("a.x <= b.y, a.x < b.y"))] == ["<"]


def test_two_doublets_and_their_program():
    g = graph("r1.a > r2.b, r2.c >= r3.d, r4.e > r3.d, r1.a > r4.f")
    (cycle,) = Q.cycles(g)
    assert sorted(Q.doublets(g, cycle)) == ["r1", "r3"]
    found = Q.classify(g)
    assert (found.kind, found.doublets) == ("multi-doublet", 2)
    down = Q.orient(g, "r1")
    assert set(down) == {("r1", "r2"), ("r2", "r3"), ("r1", "r4"), ("r4", "r3")}
    from ineqreduce.operators.programs import up_down_steps

    steps = up_down_steps(g, "r1")
    assert len(steps) == 8
    assert steps.index(("r2", "r3")) < steps.index(("r1", "r2"))


def test_one_doublet_cannot_be_oriented():
    g = graph("s.a < c.b, c.cc >= p.d, l.e > p.d, s.g > l.f")
    assert Q.graph_doublets(g) == 1
    assert Q.orient(g) is None
    assert Q.procedure_for(Q.classify(g)) == "one-doublet shortcut"


def test_multiple_edges_form_no_doublet():
    g = graph("a.x < b.y, a.z < b.w, b.y > c.u, c.v = a.q")
    (cycle,) = Q.cycles(g)
    assert Q.count_doublets(g, cycle) == 0
    assert g.edge_kind("a", "b") == "multiple"


def test_a_triangle_of_equal_attributes_is_a_tree():
    g = graph("n.k = c.k, c.k = s.k, s.k = n.k")
    assert Q.graph_doublets(g) == 0
    assert Q.query_doublets(g) is None
    assert len(Q.find_tree_equivalent(g).labels) == 2
    assert Q.classify(g).kind == "tree"


def test_classes_of_the_capability_table():
    cases = {
        "a.x = b.x": "up-down with single-attribute semi-joins",
        "a.x <= b.x, a.y <= b.y": "up-down with multi-attribute semi-joins",
        "a.x >= b.x, b.y >= c.y, a.z < c.z": "cycle by generalized semi-joins",
        "a.x >= b.x, b.y >= c.y, a.z < c.z, c.w = d.w, d.v > b.v": "spanning tree by generalized semi-joins",
    }
    for text, procedure in cases.items():
        assert Q.procedure_for(Q.classify(graph(text))) == procedure


def test_tree_paths_and_components():
    parent = {"b": "a", "c": "b", "d": "a"}
    assert Q.tree_path(parent, "c", "d") == ["c", "b", "a", "d"]
    assert Q.tree_path(parent, "c", "a") == ["c", "b", "a"]
    q = InequalityQuery({k: None for k in "abcd"}, parse_where("a.x < b.x, c.y = d.y"))
    assert J.components(q) == [["a", "b"], ["c", "d"]]


# ---- graphs with very many cycles ----


def test_bound_of_walks_is_never_above_the_cycles():
    rng = random.Random(0)
    for _ in range(300):
        names = [f"r{k}" for k in range(rng.randint(3, 6))]
        edges = [(a, b) for k, a in enumerate(names) for b in names[k + 1 :] if rng.random() < 0.7]
        if len(edges) < len(names):
            continue
        g = graph(", ".join(f"{a}.{rng.choice('xy')} {rng.choice('<>')} {b}.{rng.choice('xy')}" for a, b in edges))
        least = Q.graph_doublets(g)
        if least is not None:
            assert Q.least_doublets_of_walks(g) <= least


def test_a_complete_graph_is_classified_soundly(monkeypatch):
    rng = random.Random(1)
    names = [f"r{k}" for k in range(12)]
    text = ", ".join(f"{a}.p{j} {rng.choice('<>')} {b}.q{k}" for k, a in enumerate(names) for j, b in enumerate(names) if k < j)
    found = Q.classify(graph(text))
    assert found.kind == "weak-1-doublet"
    assert "cycles" in found.caution
    # a limit never turns a weak query into a tractable one
    small = graph(", ".join(f"{a}.p{j} < {b}.q{k}" for k, a in enumerate(names[:5]) for j, b in enumerate(names[:5]) if k < j))
    exact = Q.classify(small)
    monkeypatch.setattr(Q, "MAX_CYCLES", 3)
    assert exact.kind == Q.classify(small).kind == "weak-1-doublet"


def test_orientation_of_long_cycles():
    rng = random.Random(2)
    for n in (8, 12, 16):
        order = list(range(n))
        rng.shuffle(order)
        g = graph(", ".join(f"r{order[k]}.a {'<' if k % 2 else '>'} r{order[(k + 1) % n]}.a" for k in range(n)))
        steps = Q.orient(g)
        assert len(steps) == n
        into = {}
        for a, b in steps:
            into.setdefault(b, []).append(a)
        assert all(len(v) == 1 or Q._is_doublet(g, v[0], b, v[1]) for b, v in into.items())
        assert len(into) == n - 1


def test_closure_against_plain_chains():
    rng = random.Random(5)
    for _ in range(100):
        clauses = parse_where(", ".join(f"r{a}.x {rng.choice(['<', '<=', '=', '>', '>='])} r{b}.x" for a, b in (rng.sample(range(5), 2) for _ in range(rng.randint(1, 6)))))
        joined = J.build_join_graph(clauses)
        if J.find_contradictions(joined):
            continue
        reach = dict(joined.edges)
        for _ in range(6):
            for (a, b), s in list(reach.items()):
                for (c, d), t in list(reach.items()):
                    if b == c and a != d:
                        reach[a, d] = reach.get((a, d), False) or s or t
        assert J.closure(joined) == reach
