import os
import random

import pytest

from brute import frame, ids, members, query
from ineqreduce.operators import metrics, semijoin
from ineqreduce.operators import programs as P
from ineqreduce.plans.query import InequalityQuery, QueryError, parse_where

TRIANGLE = "r1.a >= r2.b, r2.c >= r3.d, r1.e {} r3.f"
FIVE = "r1.a = r2.b, r2.c <= r3.d, r3.e < r4.f, r5.g <= r4.h, r1.i < r5.j"
GENERAL = "a.x = b.y, a.z < c.w, b.u <= c.v, b.q > d.r, c.s = d.t, a.m >= d.n, b.y <= e.k, e.l = d.o"


def agree(q, expected, reduction):
    for r in reduction.exact:
        assert ids(reduction.solution(r)) == expected[r], (reduction.method, r)


@pytest.mark.parametrize("op", ["=", "<", "<=", ">", ">="])
def test_triangle_under_every_closing_operator(spark, op):
    q, expected = query(spark, TRIANGLE.format(op), seed=f"tri{op}", n=5, domain=4)
    agree(q, expected, P.cycle_adjacent(q, ("r3", "r1")))
    agree(q, expected, P.cycle_single_relation(q, "extreme", ("r3", "r1")))


@pytest.mark.parametrize("op", ["=", "<"])
def test_equality_form_and_single_targets(spark, op):
    q, expected = query(spark, TRIANGLE.format(op), seed=f"eq{op}", n=5, domain=4)
    agree(q, expected, P.cycle_single_relation(q, "equality", ("r3", "r1"), x=["f", "d"]))
    for reduce in (True, False):
        agree(q, expected, P.cycle_target(q, "r2", reduce))


def test_interleavings(spark):
    q, expected = query(spark, TRIANGLE.format("<"), seed=11, n=5, domain=4)
    for seed in (1, 2):
        agree(q, expected, P.cycle_adjacent(q, order="interleave", seed=seed))
        agree(q, expected, P.cycle_single_relation(q, order="interleave", seed=seed))
    agree(q, expected, P.cycle_single_relation(q, order="backward-forward"))


def test_cycle_of_five(spark):
    q, expected = query(spark, FIVE, seed=5, n=4, domain=4)
    done = P.cycle_adjacent(q, ("r5", "r1"))
    assert len(done.steps) == 8
    agree(q, expected, done)
    single = P.cycle_single_relation(q, closing_edge=("r5", "r1"))
    assert len(single.steps) == 9
    agree(q, expected, single)


def test_several_closing_clauses(spark):
    q, expected = query(spark, "r1.a >= r2.b, r2.c >= r3.d, r1.e < r3.f, r1.g >= r3.h", seed=8, n=5, domain=4)
    agree(q, expected, P.cycle_adjacent(q, ("r3", "r1")))
    agree(q, expected, P.spanning_tree_reduce(q, root="r2"))


def test_general_graph_from_several_roots(spark):
    q, expected = query(spark, GENERAL, seed=4, n=4, domain=3, nulls=0)
    for root in ("a", "d"):
        agree(q, expected, P.spanning_tree_reduce(q, root=root))


def test_opposite_use_of_one_attribute(spark):
    text = "a.x = b.x, b.y = c.y, c.z = d.z, a.v < c.w, d.u < a.v"
    for seed in range(2):
        q, expected = query(spark, text, seed=seed, n=5, domain=3, nulls=0)
        agree(q, expected, P.spanning_tree_reduce(q, tree={"b": "a", "c": "b", "d": "c"}, root="a"))


def test_one_doublet_cycle(spark):
    text = "s.a < c.b, c.cc >= p.d, l.e > p.d, s.g > l.f"
    q, expected = query(spark, text, seed=21, n=5, domain=4)
    agree(q, expected, P.one_doublet_reduce(q))
    agree(q, expected, P.reduce(q))


def test_two_doublets_by_single_attributes(spark):
    q, expected = query(spark, "r1.a > r2.b, r2.c >= r3.d, r4.e > r3.d, r1.a > r4.f", seed=3, n=5, domain=5)
    done = P.up_down(q, "single")
    assert len(done.steps) == 8
    agree(q, expected, done)
    agree(q, expected, P.reduce_to_fixpoint(q, "single"))


def test_semi_joins_keep_too_much_on_a_triangle(spark):
    rows = {
        "r1": [{"a": 1, "e": 5, "id": 0}, {"a": 9, "e": 9, "id": 1}],
        "r2": [{"b": 1, "c": 9, "id": 0}, {"b": 9, "c": 1, "id": 1}],
        "r3": [{"d": 1, "f": 6, "id": 0}, {"d": 9, "f": 10, "id": 1}, {"d": 9, "f": 6, "id": 2}],
    }
    clauses = parse_where("r1.a = r2.b, r2.c >= r3.d, r1.e < r3.f")
    q = InequalityQuery({n: frame(spark, r) for n, r in rows.items()}, clauses)
    loose, exact = P.reduce_to_fixpoint(q), P.reduce(q)
    agree(q, members(rows, clauses), exact)
    table = {r.relation: r for r in metrics.accuracy(spark, loose, exact).collect()}
    assert sum(r.excess for r in table.values()) > 0
    assert all(r.missed == 0 for r in table.values())


def test_duplicates_nulls_and_dangling_rows(spark):
    a = spark.createDataFrame([(1, "u"), (1, "u"), (5, "v"), (None, "w")], "x int, name string")
    b = spark.createDataFrame([(2,), (3,)], "y int")
    done = P.reduce(InequalityQuery({"a": a, "b": b}, parse_where("a.x < b.y")))
    assert sorted(tuple(r) for r in done.solution("a").collect()) == [(1, "u"), (1, "u")]
    assert sorted((tuple(r) for r in done.dangling("a").collect()), key=str) == [(5, "v"), (None, "w")]
    assert done.solution("a").columns == a.columns


def test_empty_contradicting_and_disconnected_queries(spark):
    a, b = spark.range(3).toDF("x"), spark.range(0).toDF("y")
    c = spark.range(3).toDF("z")
    q = InequalityQuery({"a": a, "b": b}, parse_where("a.x < b.y"))
    assert P.reduce(q).solution("a").count() == 0
    q = InequalityQuery({"a": a, "c": c}, parse_where("a.x < c.z, c.z < a.x"))
    assert P.reduce(q).solution("c").count() == 0
    q = InequalityQuery({"a": a, "b": b, "c": c}, parse_where("a.x <= c.z"))
    assert P.reduce(q).solution("a").count() == 0
    assert P.reduce(q, strict_product=False).solution("a").count() == 3


def test_mixed_types_and_nan(spark):
    a = spark.createDataFrame([(1,), (3,)], "x int")
    b = spark.createDataFrame([(2.5,), (float("nan"),)], "y double")
    done = P.reduce(InequalityQuery({"a": a, "b": b}, parse_where("a.x < b.y")))
    assert [r.x for r in done.solution("a").collect()] == [1, 3]
    assert done.solution("b").count() == 2


def test_reducing_again_changes_nothing(spark):
    q, expected = query(spark, TRIANGLE.format("<"), seed=2, n=6, domain=5)
    once = P.reduce(q)
    twice = P.reduce(InequalityQuery(once.solutions(), q.clauses))
    agree(q, expected, twice)


def test_answers_of_reduced_relations(spark):
    q, _ = query(spark, "a.x = b.y, b.z <= c.w", seed=6, n=6, domain=3)
    got = P.answer(q, ["a.id", "b.z", "c.w"])
    rows = {n: df.collect() for n, df in q.relations.items()}
    want = sorted((r.id, s.z, t.w) for r in rows["a"] for s in rows["b"] for t in rows["c"] if None not in (r.x, s.y, s.z, t.w) and r.x == s.y and s.z <= t.w)
    assert sorted(tuple(r) for r in got.collect()) == want


def test_strategies_are_checked(spark):
    q, _ = query(spark, TRIANGLE.format("<"), seed=1)
    for bad in ("nothing", "up_down"):
        with pytest.raises(QueryError):
            P.reduce(q, bad)
    with pytest.raises(QueryError):
        P.one_doublet_reduce(q)


def test_labels_added_for_closing_operators():
    assert [P.extreme_label(op) for op in ("=", "<=", "<", ">=", ">")] == ["=", ">=", ">=", "<=", "<="]


def test_carried_values_are_measured(spark):
    q, _ = query(spark, TRIANGLE.format("<"), seed=9, n=12, domain=9)
    done = P.cycle_adjacent(q, metrics=True)
    rows = metrics.shipping(spark, done).collect()
    assert len(rows) == 4
    assert all(r.shipped_rows <= r.full_rows for r in rows)
    assert metrics.totals(metrics.shipping(spark, done)).where("method is null").first()["steps"] == 4


@pytest.mark.parametrize("text", [
    "a.x = b.y, b.z < c.w, c.u = d.t",
    "a.x <= b.y, a.z >= b.w, b.q = c.p",
    "r1.a > r2.b, r2.c >= r3.d, r4.e > r3.d, r1.a > r4.f",
    TRIANGLE.format("<"),
    "s.a < c.b, c.cc >= p.d, l.e > p.d, s.g > l.f",
    "a.x = b.y, a.z < c.w, b.u <= c.v, c.s = d.t, a.m >= d.n",
])
def test_one_relation_alone(spark, text):
    """Half programs, in one plan where every core is read once, against enumeration."""
    q, expected = query(spark, text, seed=text, n=5, domain=4)
    for r in q.aliases:
        done = P.reduce(q, target=r)
        assert done.exact == [r]
        assert len(done.steps) <= 2 * len(q.aliases)
        assert ids(done.solution(r)) == expected[r]
        assert ids(done.dangling(r)) == ids(q.relations[r]) - expected[r]


def test_parts_without_a_clause_between_them(spark):
    q, expected = query(spark, "a.x = b.y, c.z < d.w", seed=6, n=4, domain=3)
    for r in q.aliases:
        assert ids(P.reduce(q, target=r).solution(r)) == expected[r]
    none = InequalityQuery({**q.relations, "d": q.relations["d"].where("false")}, q.clauses)
    assert P.reduce(none, target="a").solution("a").count() == 0
    assert P.reduce(none, target="a", strict_product=False).solution("a").count() == len(expected["a"])


def test_one_program_per_relation_takes_more_steps(spark):
    q, expected = query(spark, TRIANGLE.format("<="), seed=14, n=5, domain=4)
    each = P.each_target(q)
    agree(q, expected, each)
    assert len(each.steps) == 3 * 2
    assert len(P.cycle_adjacent(q).steps) == 2 * 2


def test_sizes_choose_root_and_tree(spark, tmp_path):
    for name, n in (("a", 10), ("b", 20_000), ("c", 500)):
        spark.range(n).selectExpr("id AS x", "id % 7 AS y").write.parquet(f"{tmp_path}/{name}")
    q = InequalityQuery({r: spark.read.parquet(f"{tmp_path}/{r}") for r in "abc"}, parse_where("a.x < b.x, b.y <= c.y, c.x < a.y"))
    sizes = P.expected_sizes(q)
    assert sizes["b"] > sizes["c"] > 0
    assert P.choose_root(q) == "b"
    assert P.choose_root(q, {"a": 9, "b": 1, "c": 2}) == "a"
    assert len(P.choose_tree(q, "b")) == 2


def test_costs_are_counted(spark):
    with metrics.cost(spark) as took:
        spark.range(100_000).selectExpr("id % 1000 AS k").groupBy("k").count().repartition(7, "k").collect()
    assert took.seconds > 0
    assert took.shuffle_written > 1000
    assert took.shuffle_read > 1000


@pytest.fixture
def foreign_keys(spark):
    """A ring of keys where one edge joins many rows to many: values carried over it would multiply rows."""
    where = "c.ck = o.ck, o.ok = l.ok, l.sk = s.sk, s.nk = c.nk, o.d < l.d, s.b < c.b"
    c = spark.range(60).selectExpr("id AS ck", "id % 2 AS nk", "id % 7 AS b")
    o = spark.range(120).selectExpr("id AS ok", "id % 60 AS ck", "id % 11 AS d")
    l = spark.range(240).selectExpr("id % 120 AS ok", "id % 50 AS sk", "id % 13 AS d")  # noqa: E741
    s = spark.range(50).selectExpr("id AS sk", "id % 2 AS nk", "id % 5 AS b")
    return InequalityQuery({"c": c, "o": o, "l": l, "s": s}, parse_where(where))


def test_no_values_are_carried_over_an_edge_of_many_to_many(foreign_keys):
    assert set(P._cycle_of(foreign_keys, None)[::3]) == {"c", "s"}
    tree = P.choose_tree(foreign_keys, "c")
    assert {"c", "s"} not in [set(e) for e in tree.items()]


def test_programs_drop_tables_that_nobody_reads(foreign_keys):
    for method in (P.spanning_tree_reduce, lambda q: P.cycle_single_relation(q, "equality"), P.reduce_to_fixpoint):
        done = method(foreign_keys)
        files = [f for core in done.cores.values() for f in core.inputFiles()]
        root = files[0].removeprefix("file:").rsplit("/", 2)[0]
        assert {f"{root}/{n}".replace("//", "/") for n in os.listdir(root.replace("//", "/"))} == {f.removeprefix("file:").rsplit("/", 1)[0].replace("//", "/") for f in files}


def test_a_target_of_a_ring_of_keys_is_not_multiplied(foreign_keys):
    """Each of o's rows meets one customer; nothing that reaches it may come round in sets."""
    done = P.cycle_target(foreign_keys, "o", metrics=True)
    assert max(r.rows for r in done.records) <= 240


BAND = "v.u = c.u, c.u = p.u, v.t < c.t, c.w < p.w, v.t < p.t, p.t < v.e"


def test_one_class_leaves_one_clause_to_close(spark):
    q, expected = query(spark, BAND, seed="band", n=6, domain=3)
    laid = P.with_fewest_closing(q)
    cycle = P._cycle_of(laid, None)
    assert [c.op for c in laid.between(cycle[0], cycle[-1])] in (["<"], [">"])
    agree(q, expected, P.reduce(q))
    for r in q.aliases:
        agree(q, expected, P.reduce(q, target=r))


def test_small_groups_are_shipped_whole(spark, monkeypatch):
    """Three inequalities beside an equality: no frontier is looked for, row against row, where groups are small."""
    monkeypatch.setattr("ineqreduce.operators.projection._many_dimensions", None)
    q, expected = query(spark, "a.u = b.u, a.x < b.x, a.y <= b.y, a.z > b.z", seed="groups", n=8, domain=3)
    agree(q, expected, P.up_down(q))


def test_whole_sets_are_tested_without_a_join(spark, monkeypatch):
    """The last step of a program that carries whole sets keeps none of the other side's values."""
    joins = []
    inner = P.generalized_semi_join
    monkeypatch.setattr(P, "generalized_semi_join", lambda *a, **b: joins.append(inner(*a, **b)) or joins[-1])
    q, expected = query(spark, TRIANGLE.format("<"), seed="sets", n=6, domain=4)
    done = P.cycle_target(q, "r2", reduce=False)
    agree(q, expected, done)
    assert "LeftSemi" in joins[-1]._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("target", ["r1", "r2", "r3"])
def test_whole_sets_take_no_row_for_each_value(spark, monkeypatch, target):
    """Sets that come over an inequality are nested, so a row has one place in their table; a row for each value would be some 1,000 rows."""
    rows_out, inner = [], P.generalized_semi_join

    def counted(*args, **options):
        out = inner(*args, **options)
        rows_out.append(out.count())
        return out

    monkeypatch.setattr(P, "generalized_semi_join", counted)
    q, expected = query(spark, TRIANGLE.format("<"), seed="nested", n=60, domain=60)
    done = P.cycle_target(q, target, reduce=False)
    agree(q, expected, done)
    assert len(rows_out) == 2 and max(rows_out) <= 60


@pytest.mark.parametrize("op", ["=", "<"])
def test_nested_sets_meet_in_the_middle_of_a_cycle(spark, op):
    """Sets come over two edges from either side; where they cannot stay nested they are listed."""
    q, expected = query(spark, f"r1.a >= r2.b, r2.c < r3.d, r3.e < r4.f, r4.g <= r5.h, r1.i {op} r5.j", seed=f"middle{op}", n=6, domain=6)
    assert all(expected.values())
    agree(q, expected, P.cycle_target(q, "r3", reduce=False))
    agree(q, expected, P.cycle_adjacent(q, compact=False))


def test_sets_come_from_the_attribute_with_the_fewest_values(spark):
    """Of all ways round a cycle the equality form takes the one that hands on few values; another would extend 40 rows by up to 40 values each."""
    clauses = parse_where(TRIANGLE.format("="))
    rows = {"r1": [{"a": k, "e": k % 20, "id": k} for k in range(40)], "r2": [{"b": k, "c": 7 * k % 40 - 3, "id": k} for k in range(40)], "r3": [{"d": k % 3, "f": k % 20 + 5, "id": k} for k in range(40)]}
    q = InequalityQuery({n: frame(spark, r) for n, r in rows.items()}, clauses)
    done = P.cycle_single_relation(q, "equality", metrics=True)
    assert max(r.rows for r in done.records) <= 3 * 40
    agree(q, members(rows, clauses), done)


def test_band_within_crowded_groups(spark, monkeypatch):
    """A whole program over a band sweeps groups with many pairs, asks for no frontier of three sides, and gives what enumeration gives."""
    monkeypatch.setattr(semijoin, "TINY_BYTES", 0)
    monkeypatch.setattr(semijoin, "PAIRS_PER_ROW", 0)
    monkeypatch.setattr(semijoin, "_small_groups", lambda *_: pytest.fail("the rows of a group are to be joined or put into a frontier"))
    clauses = parse_where("v.k = c.k, c.k = p.k, v.ts < c.ts, c.x < p.x, v.ts < p.ts, p.ts < v.until")
    rng = random.Random(5)
    rows = {n: [{"k": i % 2, "ts": (ts := rng.randint(0, 200)), "until": ts + 12, "x": rng.randint(0, 200), "id": i} for i in range(36)] for n in "vcp"}
    want = members(rows, clauses)
    done = P.reduce(InequalityQuery({n: frame(spark, r) for n, r in rows.items()}, clauses))
    assert done.method == "cycle_adjacent" and all(0 < len(want[n]) < 36 for n in "vp")
    for n in "vcp":
        assert ids(done.solution(n)) == want[n]


def test_band_is_carried_in_one_pass(spark, monkeypatch):
    """A whole program over a band counts no pairs, joins none, and has nothing to compact: each row takes one extreme over."""
    monkeypatch.setattr(semijoin, "TINY_BYTES", 0)
    monkeypatch.setattr(semijoin, "SURE_BYTES", 0)
    for name in ("_many_pairs", "lookup_best", "lookup_best_of_two"):
        monkeypatch.setattr(semijoin, name, lambda *_, **__: pytest.fail("groups are to be swept in memory"))
    monkeypatch.setattr(P, "compacted", lambda *_: pytest.fail("there is one value for each row"))
    clauses = parse_where("v.k = c.k, c.k = p.k, v.ts < c.ts, c.x < p.x, v.ts < p.ts, p.ts < v.until")
    rng = random.Random(6)
    rows = {n: [{"k": i % 3, "ts": (ts := rng.randint(0, 200)), "until": ts + 15, "x": rng.randint(0, 200), "id": i} for i in range(45)] for n in "vcp"}
    want = members(rows, clauses)
    q = InequalityQuery({n: frame(spark, r) for n, r in rows.items()}, clauses)
    agree(q, want, P.reduce(q))
    assert all(0 < len(want[n]) < 45 for n in "vp")
    for n in "vcp":
        assert ids(P.reduce(q, target=n).solution(n)) == want[n]
