import itertools
import random

import numpy as np
import pytest

from brute import OPS
from ineqreduce.operators import blocks
from ineqreduce.operators.projection import ProjectionQual, dominance_covers, dominated, inequality_projection, pareto
from ineqreduce.plans.query import CLOSED, parse_where


def rows_of(df):
    return sorted(tuple(r) for r in df.collect())


def brute(rows, qual, mode):
    """Minimal rows: no other row compares as smaller in every part."""
    out = []
    for t in set(rows):
        beaten = False
        for o in set(rows):
            ops = [op if mode == "literal" else CLOSED[op] for op in qual]
            strict = any(op in "<>" for op in ops)
            if (strict or o != t) and all(OPS[op](a, b) for op, a, b in zip(ops, o, t, strict=True)):
                beaten = True
        if not beaten:
            out.append(t)
    return sorted(out)


def test_printed_frontier(spark, scratch):
    r = spark.createDataFrame([(3, 100), (2, 200), (5, 300), (4, 300)], "a int, b int")
    qual = ProjectionQual((("a", ">="), ("b", "<")))
    assert rows_of(inequality_projection(r, qual, scratch)) == [(3, 100), (5, 300)]
    assert rows_of(inequality_projection(r, qual, scratch, "literal", "f2")) == [(3, 100), (4, 300), (5, 300)]


def test_group_extreme(spark, scratch):
    r = spark.createDataFrame([(1, 5), (1, 7), (2, 4), (2, None), (None, 9)], "a int, c int")
    assert rows_of(inequality_projection(r, [("a", "="), ("c", ">")], scratch)) == [(1, 7), (2, 4)]


@pytest.mark.parametrize("ops", [("<",), ("=", "<"), ("<=", ">"), ("=", ">", "<="), ("<", ">=", "<="), ("=", "<", "<", ">"), ("<", ">", "<", ">=")])
@pytest.mark.parametrize("mode", ["tight", "literal"])
def test_frontiers_against_enumeration(spark, scratch, ops, mode):
    rng = random.Random(str((ops, mode)))
    rows = [tuple(rng.randint(0, 4) for _ in ops) for _ in range(40)]
    names = [f"c{k}" for k in range(len(ops))]
    df = spark.createDataFrame(rows, ", ".join(f"{n} int" for n in names)).repartition(3)
    if len(ops) == 1 or (ops[0] == "=" and len(ops) == 2):
        mode = "tight"  # one inequality has the same minimum either way
    got = rows_of(inequality_projection(df, list(zip(names, ops, strict=True)), scratch, mode))
    assert got == brute(rows, ops, mode)


def test_merge_law(spark, scratch):
    rng = random.Random(3)
    qual = [("g", "="), ("a", "<="), ("b", ">="), ("c", "<")]
    make = lambda n: spark.createDataFrame([tuple(rng.randint(0, 3 if k == 0 else 9) for k in range(4)) for _ in range(n)], "g int, a int, b int, c int")
    x, y = make(60), make(60)
    whole = rows_of(inequality_projection(x.unionByName(y), qual, scratch, name="whole"))
    fx, fy = inequality_projection(x, qual, scratch, name="x"), inequality_projection(y, qual, scratch, name="y")
    assert whole == rows_of(inequality_projection(fx.unionByName(fy), qual, scratch, name="both"))


def test_infinite_and_nan_values_keep_their_order(spark, scratch):
    nan, inf = float("nan"), float("inf")
    rows = [(1.0, 1.0, 1.0), (nan, 2.0, 1.0), (inf, 2.0, 1.0), (1.0, 0.0, 1.0)]
    df = spark.createDataFrame(rows, "a double, b double, c double")
    got = inequality_projection(df, [("a", ">="), ("b", ">="), ("c", ">=")], scratch)
    assert [str(r.a) for r in got.collect()] == ["nan"]


def test_a_column_compared_both_ways_counts_as_equality():
    eq, ineqs = ProjectionQual((("a", "<"), ("a", ">="), ("b", "<="), ("b", "<"))).split()
    assert (eq, ineqs) == (["a"], [("b", "<")])


def test_qualification_of_clauses():
    clauses = parse_where("r.a <= s.b, s.c > r.d")
    assert ProjectionQual.of(clauses, "s").parts == (("b", ">="), ("c", ">"))
    assert ProjectionQual.of(clauses, "s").mirrored().parts == (("b", "<="), ("c", "<"))


def test_covers(spark):
    df = spark.createDataFrame(list(itertools.product(range(3), range(2))), "a int, b int")
    got = {(tuple(r.lower), tuple(r.upper)) for r in dominance_covers(df, [("a", "<="), ("b", "<=")]).collect()}
    assert got == {((a, b), (a + 1, b)) for a in range(2) for b in range(2)} | {((a, 0), (a, 1)) for a in range(3)}


def test_pareto_in_numpy():
    rng = np.random.default_rng(1)
    points = rng.integers(0, 30, (3000, 3)).astype(float)
    points = np.unique(points, axis=0)
    kept = set(pareto(points, np.zeros(3, bool)).tolist())
    bad = dominated(points, points, np.zeros(3, bool))
    assert kept == set(np.flatnonzero(~bad).tolist())


def test_many_blocks(spark, scratch, monkeypatch):
    monkeypatch.setattr(blocks, "HELD_ROWS", 0)
    monkeypatch.setattr(blocks, "BLOCK_ROWS", 20)
    rng = random.Random(5)
    rows = [tuple(rng.randint(0, 30) for _ in range(3)) for _ in range(200)]
    df = spark.createDataFrame(rows, "a int, b int, c int").repartition(5)
    got = rows_of(inequality_projection(df, [("a", "<="), ("b", "<="), ("c", ">=")], scratch))
    assert got == brute(rows, ("<=", "<=", ">="), "tight")


@pytest.mark.parametrize("parts", [(("g", "="), ("x", "<="), ("y", ">="), ("z", "<=")), (("x", "<"), ("y", "<="), ("z", ">"))])
@pytest.mark.parametrize("mode", ["tight", "literal"])
def test_frontiers_by_blocks_against_enumeration(spark, scratch, monkeypatch, parts, mode):
    monkeypatch.setattr(blocks, "HELD_ROWS", 0)
    monkeypatch.setattr(blocks, "FIRST_ROWS", 4)
    monkeypatch.setattr(blocks, "BLOCK_ROWS", 30)
    rng = random.Random(str(parts))
    rows = [tuple(rng.randint(0, 12) for _ in range(4)) for _ in range(400)]
    df = spark.createDataFrame(rows, "g int, x int, y int, z int").repartition(5)
    got = inequality_projection(df, list(parts), scratch, mode, f"many{len(parts)}{mode}")
    names = [a for a, _ in parts]
    seen = {tuple(r["gxyz".index(a)] for a in names) for r in rows}
    ops = [op if mode == "literal" else {"<": "<=", ">": ">="}.get(op, op) for _, op in parts]
    test = {"=": lambda o, t: o == t, "<": lambda o, t: o < t, ">": lambda o, t: o > t, "<=": lambda o, t: o <= t, ">=": lambda o, t: o >= t}
    strict = any(op in ("<", ">") for op in ops)
    want = [t for t in seen if not any((strict or o != t) and all(test[op](x, y) for op, x, y in zip(ops, o, t, strict=True)) for o in seen)]
    assert sorted(tuple(r) for r in got.collect()) == sorted(want)


@pytest.mark.parametrize("parts", [(("a", "<="), ("b", ">=")), (("g", "="), ("a", "<"), ("b", "<=")), (("a", "<="), ("b", ">="), ("c", "<=")), (("g", "="), ("a", ">")), (("g", "="),)])
def test_covers_by_blocks(spark, monkeypatch, parts):
    monkeypatch.setattr(blocks, "COVER_BLOCK_ROWS", 12)
    rng = random.Random(11)
    rows = [tuple(rng.randint(0, 9) for _ in "gabc") for _ in range(90)] + [(0, None, 1, 1)]
    df = spark.createDataFrame([(g % 2, a, b, c) for g, a, b, c in rows], "g int, a int, b int, c int")
    names = [a for a, _ in parts]
    points = {tuple(r) for r in df.dropna().select(*names).collect()}
    below = lambda x, y: x != y and all(p == q if op == "=" else p <= q if op[0] == "<" else p >= q for p, q, (_, op) in zip(x, y, parts, strict=True))
    expected = {(x, y) for x in points for y in points if below(x, y) and not any(below(x, z) and below(z, y) for z in points)}
    got = [(tuple(r.lower), tuple(r.upper)) for r in dominance_covers(df, parts).collect()]
    assert len(got) == len(set(got)) and set(got) == expected


def test_covers_form_no_chains(spark):
    """A lower row's next ones are found block by block, not by taking chains of three rows out of all pairs."""
    df = spark.createDataFrame([(k % 5, 7 * k % 31) for k in range(30)], "a int, b int")
    assert "LeftAnti" not in dominance_covers(df, [("a", "<="), ("b", ">=")])._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("parts", [(("g", "="), ("a", ">"), ("b", "<")), (("a", "<="), ("b", "<")), (("a", ">"), ("b", ">="))])
def test_literal_of_two_is_swept(spark, scratch, monkeypatch, parts):
    """No row is compared with every other of its group, and none is written first."""
    monkeypatch.setattr("ineqreduce.operators.projection._many_dimensions", None)
    rng = random.Random(5)
    df = spark.createDataFrame([(rng.randint(0, 2), rng.randint(0, 8), rng.randint(0, 8)) for _ in range(120)] + [(0, None, 0)], "g int, a int, b int")
    names = [a for a, _ in parts]
    points = {tuple(r) for r in df.dropna().select(*names).collect()}
    expected = sorted(t for t in points if not any(all(OPS[op](x, y) for x, y, (_, op) in zip(o, t, parts, strict=True)) for o in points))
    assert rows_of(inequality_projection(df, ProjectionQual(parts), scratch, "literal")) == expected
