import random
import re

import pytest

from brute import OPS
from ineqreduce.operators import blocks, groups, sweep
from ineqreduce.operators import semijoin as S
from ineqreduce.operators.sweep import lookup_best, running_best


def expected(left, right, on, cols_l, cols_r):
    def ok(a, b):
        pairs = [(a[cols_l.index(x)], op, b[cols_r.index(y)]) for x, op, y in on]
        return all(u is not None and v is not None and OPS[op](u, v) for u, op, v in pairs)

    return sorted((a for a in left if any(ok(a, b) for b in right)), key=str)


def check(spark, scratch, on, via="frontier", n=40, seed=0):
    rng = random.Random(f"{on}{seed}")
    cl, cr = ["a", "b", "c", "d"], ["p", "q", "r", "s"]
    make = lambda: [tuple(None if rng.random() < 0.05 else rng.randint(0, 12 if k else 3) for k in range(4)) for _ in range(n)]
    left, right = make(), make()
    ldf, rdf = spark.createDataFrame(left, "a int, b int, c int, d int"), spark.createDataFrame(right, "p int, q int, r int, s int")
    got = sorted((tuple(r) for r in S.semi_join(ldf, rdf, on, scratch, via).collect()), key=str)
    assert got == expected(left, right, on, cl, cr)


CASES = [
    [("a", "=", "p")],
    [("b", "<", "q")],
    [("b", ">=", "q")],
    [("a", "=", "p"), ("b", ">", "q")],
    [("b", "<=", "q"), ("c", "<=", "r")],
    [("b", ">", "q"), ("c", "<", "r")],
    [("a", "=", "p"), ("b", "<", "q"), ("c", ">=", "r")],
    [("b", "<", "q"), ("c", ">=", "r"), ("d", ">", "s")],
    [("a", "=", "p"), ("b", "<", "q"), ("c", ">=", "r"), ("d", "<=", "s")],
]


@pytest.mark.parametrize("on", CASES)
def test_semi_joins_against_enumeration(spark, scratch, on):
    check(spark, scratch, on)


def test_full_columns_give_the_same(spark, scratch):
    check(spark, scratch, CASES[7], via="full")


def test_two_clauses_need_one_semi_join(spark, scratch):
    r1 = spark.createDataFrame([(2, 2), (1, 3), (3, 1)], "a int, b int")
    r2 = spark.createDataFrame([(1, 3), (3, 1)], "c int, d int")
    one = S.semi_join(S.semi_join(r1, r2, [("a", "<=", "c")], scratch, name="x"), r2, [("b", "<=", "d")], scratch, name="y")
    assert one.count() == 3
    both = S.semi_join(r1, r2, [("a", "<=", "c"), ("b", "<=", "d")], scratch, name="z")
    assert sorted(tuple(r) for r in both.collect()) == [(1, 3), (3, 1)]


def test_nothing_passes_an_empty_source(spark, scratch):
    left = spark.range(5).toDF("a")
    empty = spark.range(0).toDF("p")
    for k, op in enumerate(("=", "<", ">=")):
        assert S.semi_join(left, empty, [("a", op, "p")], scratch, name=f"e{k}").count() == 0


@pytest.mark.parametrize("op", ["<", "<=", ">", ">="])
def test_join_of_blocks(spark, scratch, monkeypatch, op):
    monkeypatch.setattr(blocks, "JOIN_BLOCK_ROWS", 7)
    rng = random.Random(op)
    left = [(k, rng.randint(0, 50), rng.randint(0, 9)) for k in range(60)]
    right = [(k, rng.randint(0, 50), rng.randint(0, 9)) for k in range(60)]
    ldf, rdf = spark.createDataFrame(left, "i int, x int, u int"), spark.createDataFrame(right, "j int, y int, v int")
    got = sorted((r.i, r.j) for r in blocks.joined(ldf, rdf, [("x", op, "y"), ("u", "<=", "v")], scratch, "d").collect())
    assert got == sorted((i, j) for i, x, u in left for j, y, v in right if OPS[op](x, y) and u <= v)


def test_large_frontiers_are_not_broadcast(spark, scratch, monkeypatch):
    monkeypatch.setattr(S, "BROADCAST_BYTES", 0)
    check(spark, scratch, CASES[7], seed=4)


@pytest.mark.parametrize("limit", [0, 10**9])
@pytest.mark.parametrize("op", ["<", "<=", ">", ">="])
def test_lookup_by_ranges_and_by_groups(spark, scratch, op, limit):
    rng = random.Random(op)
    asks = [(rng.randint(0, 2), rng.randint(0, 20)) for _ in range(50)]
    gives = [(rng.randint(0, 2), rng.randint(0, 20), rng.randint(0, 99)) for _ in range(50)]
    a, g = spark.createDataFrame(asks, "k int, x int"), spark.createDataFrame(gives, "k int, y int, v int")
    got = lookup_best(a, g, ["k"], "x", op, "y", "v", 1, "best", scratch, "l", group_limit=limit)
    want = {}
    for k, x in asks:
        values = [v for j, y, v in gives if j == k and OPS[op](x, y)]
        if values:
            want[k, x] = max(values)
    assert {(r.k, r.x): r.best for r in got.collect()} == want


def test_running_best_leaves_peers_out(spark, scratch):
    df = spark.createDataFrame([(1, 5), (2, 3), (3, 4), (4, 1)], "o int, v int")
    got = running_best(df, [], "o", True, "v", -1, None, "before", scratch, "r")
    assert sorted((r.o, r.before) for r in got.collect()) == [(1, None), (2, 5), (3, 3), (4, 3)]


def test_generalized_semi_join_carries_values(spark, scratch):
    left = spark.createDataFrame([(1, 5), (2, 6)], "t int, w int")
    right = spark.createDataFrame([(1, 10), (1, 20), (2, 30), (2, 5)], "s int, v int")
    on = [("t", "=", "s")]
    every = S.generalized_semi_join(left, right, on, [S.Carry("v", "v", 0)], scratch, name="g0")
    assert sorted(tuple(r) for r in every.collect()) == [(1, 5, 10), (1, 5, 20), (2, 6, 5), (2, 6, 30)]
    least = S.generalized_semi_join(left, right, on, [S.Carry("v", "v", -1)], scratch, name="g1")
    assert sorted(tuple(r) for r in least.collect()) == [(1, 5, 10), (2, 6, 5)]
    tested = S.generalized_semi_join(left, right, on, [S.Carry("v", "v", -1, ("w", ">"))], scratch, name="g2")
    assert sorted(tuple(r) for r in tested.collect()) == [(2, 6, 5)]
    loose = S.generalized_semi_join(left, right, on, [S.Carry("v", "v", -1)], scratch, compact=False, name="g3")
    assert loose.count() == 4


@pytest.mark.parametrize("op", ["<", "<=", ">", ">="])
def test_nested_sets_hold_every_value(spark, scratch, op):
    """Whole sets over one inequality: a row for each target row at first; listed, all pairs of target rows and values."""
    rng = random.Random(op)
    some = lambda: None if rng.random() < 0.1 else rng.randint(0, 20)
    left = [(k, some()) for k in range(30)]
    right = [(some(), some()) for _ in range(50)]
    sets = {}
    args = spark.createDataFrame(left, "id int, t int"), spark.createDataFrame(right, "s int, v int"), [("t", op, "s")], [S.Carry("v", "v", 0)], scratch
    got = S.generalized_semi_join(*args, compact=False, name="whole", sets=sets)
    want = {(k, t, v) for k, t in left for s, v in right if None not in (t, s, v) and OPS[op](t, s)}
    assert list(sets) == ["v"] and got.count() == len({k for k, *_ in want})
    assert sorted(tuple(r) for r in S.listed(got, sets, scratch, "listed").select("id", "t", "v").collect()) == sorted(want)


def test_plans_have_no_product_and_no_single_task_window(spark, scratch):
    left, right = spark.range(1000).selectExpr("id a", "id % 7 b"), spark.range(1000).selectExpr("id p", "id % 5 q")
    out = S.semi_join(left, right, [("a", "<", "p"), ("b", "<", "q")], scratch)
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    one = S.semi_join(left, right, [("a", "=", "p"), ("b", "<", "q")], scratch, name="k")
    plan = one._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan and "Window" not in plan


def _forced(monkeypatch, rows=40):
    """Nothing is held or broadcast: everything goes through pairs of blocks."""
    monkeypatch.setattr(S, "BROADCAST_BYTES", 0)
    monkeypatch.setattr(blocks, "HELD_ROWS", 0)
    monkeypatch.setattr(blocks, "FIRST_ROWS", 5)
    monkeypatch.setattr(blocks, "BLOCK_ROWS", rows)
    monkeypatch.setattr(blocks, "JOIN_BLOCK_ROWS", rows)


@pytest.mark.parametrize("ops", ["<,<=,>", ">=,<,<=", "<=,<=,<=,>"])
def test_semi_joins_by_blocks_against_enumeration(spark, scratch, monkeypatch, ops):
    _forced(monkeypatch)
    rng, ops = random.Random(ops), ops.split(",")
    left = [tuple(rng.randint(0, 40) for _ in ops) for _ in range(300)] + [(None,) * len(ops)]
    right = [tuple(rng.randint(0, 40) for _ in ops) for _ in range(300)]
    names, others = [f"a{k}" for k in range(len(ops))], [f"b{k}" for k in range(len(ops))]
    ldf = spark.createDataFrame(left, ", ".join(f"{n} int" for n in names))
    rdf = spark.createDataFrame(right, ", ".join(f"{n} int" for n in others))
    got = S.semi_join(ldf, rdf, list(zip(names, ops, others, strict=True)), scratch, name=f"f{len(ops)}{ops[0]}")
    want = [a for a in left if a[0] is not None and any(all(OPS[op](x, y) for x, op, y in zip(a, ops, b, strict=True)) for b in right)]
    assert sorted(tuple(r) for r in got.collect()) == sorted(want)
    assert 0 < len(want) < 300


@pytest.mark.parametrize("forced", [False, True])
def test_neighbouring_integers_stay_apart(spark, scratch, monkeypatch, forced):
    if forced:
        _forced(monkeypatch)
    big = 2**53
    left = spark.createDataFrame([(big, 1, 1), (big + 1, 2, 2), (big - 1, 0, 5)], "a long, b int, c int")
    right = spark.createDataFrame([(big + 1, 1, 1), (big, 2, 2)], "p long, q int, r int")
    on = [("a", "<", "p"), ("b", "<=", "q"), ("c", "<=", "r")]
    want = sorted(tuple(r) for r in S.theta_join(left, right, on, "left_semi").collect())
    assert (big, 1, 1) in want
    assert sorted(tuple(r) for r in S.semi_join(left, right, on, scratch, name=f"big{forced}").collect()) == want


@pytest.mark.parametrize("kind", ["decimal(30,4)", "string", "timestamp_ntz", "double", "date", "boolean"])
def test_blocks_compare_as_spark_does(spark, scratch, monkeypatch, kind):
    _forced(monkeypatch, 6)
    spark.conf.set("spark.sql.session.timeZone", "America/New_York")
    try:
        value = {
            "decimal(30,4)": "cast(concat('1234567890123456789012', id % 9, '.000', id % 7) as decimal(30,4))", "string": "concat('é', char(65 + id % 7), id % 3)",
            "timestamp_ntz": "timestamp_ntz'2024-03-10 01:50:00' + make_interval(0, 0, 0, 0, 0, id % 9 * 10)", "double": "case id % 6 when 0 then double('NaN') when 1 then double('Infinity') when 2 then -0.0 else id - 9.5 end",
            "date": "date_add(date'1969-12-28', cast(id % 9 as int))", "boolean": "id % 2 = 0",
        }[kind]
        left = spark.range(40).selectExpr(f"{value} AS a", "cast(id % 5 as int) AS b", "cast(id * 7 % 11 as int) AS c")
        right = spark.range(100, 140).selectExpr(f"{value} AS p", "cast(id % 6 as int) AS q", "cast(id * 3 % 11 as int) AS r")
        on = [("a", "<", "p"), ("b", ">=", "q"), ("c", "<=", "r")]
        want = sorted(str(r) for r in S.theta_join(left, right, on, "left_semi").collect())
        assert sorted(str(r) for r in S.semi_join(left, right, on, scratch, name=f"k{kind[:4]}").collect()) == want
        assert len(want) > 2
    finally:
        spark.conf.set("spark.sql.session.timeZone", "UTC")


def test_few_blocks_meet(spark, scratch, monkeypatch):
    """Pairs of blocks that are compared grow far slower than all pairs."""
    _forced(monkeypatch, 50)
    rng = random.Random(4)
    # neither side dominates: an antichain against another one just below it
    left = [(x, 4000 - x + rng.randint(0, 3), rng.randint(0, 9)) for x in range(4000)]
    right = [(x, 4000 - x + rng.randint(0, 3), rng.randint(0, 9)) for x in range(4000)]
    ldf, rdf = spark.createDataFrame(left, "`__l0` int, `__l1` int, `__l2` int"), spark.createDataFrame(right, "`__r0` int, `__r1` int, `__r2` int")
    a = blocks._blocks(ldf, ldf.columns, 50, scratch, "few-a")
    b = blocks._blocks(rdf, rdf.columns, 50, scratch, "few-b")
    met = blocks._meeting(a, b, ["<=", "<=", "<="], scratch, "few")
    assert met.count() < 0.05 * 80 * 80 + 10 * 80


def test_generalized_by_blocks(spark, scratch, monkeypatch):
    rng = random.Random(9)
    left = [(rng.randint(0, 30), rng.randint(0, 30)) for _ in range(120)]
    right = [(rng.randint(0, 30), rng.randint(0, 30), rng.randint(0, 30)) for _ in range(120)]
    ldf, rdf = spark.createDataFrame(left, "a int, b int").distinct(), spark.createDataFrame(right, "p int, q int, v int")
    carry = [S.Carry("v", "got", -1)]
    on = [("a", "<", "p"), ("b", ">=", "q")]
    want = sorted(tuple(r) for r in S.generalized_semi_join(ldf, rdf, on, carry, scratch, name="g1").collect())
    _forced(monkeypatch, 20)
    assert sorted(tuple(r) for r in S.generalized_semi_join(ldf, rdf, on, carry, scratch, name="g2").collect()) == want


@pytest.mark.parametrize("limit", [0, S.TINY_BYTES])
@pytest.mark.parametrize("ops", ["<,<=", ">=,<", "<=,>"])
def test_two_inequalities_by_sweep_and_by_frontier(spark, scratch, monkeypatch, ops, limit):
    monkeypatch.setattr(S, "TINY_BYTES", limit)
    rng, ops = random.Random(ops), ops.split(",")
    left = [(rng.randint(0, 30), rng.randint(0, 30)) for _ in range(150)]
    right = [(rng.randint(0, 30), rng.randint(0, 30)) for _ in range(12)]
    ldf, rdf = spark.createDataFrame(left, "a int, b int"), spark.createDataFrame(right, "p int, q int")
    got = S.semi_join(ldf, rdf, [("a", ops[0], "p"), ("b", ops[1], "q")], scratch, name=f"two{ops[0]}{limit}")
    assert sorted(tuple(r) for r in got.collect()) == sorted(x for x in left if any(OPS[ops[0]](x[0], y[0]) and OPS[ops[1]](x[1], y[1]) for y in right))


def test_large_integers_against_doubles(spark, scratch, monkeypatch):
    """Spark compares a bigint with a double as doubles; a row that only passes so must not go by the way of blocks."""
    _forced(monkeypatch)
    big = 2**53
    left = spark.createDataFrame([(big + 1, 1, 1), (big + 3, 1, 1), (5, 9, 9), (7, 1, 1)], "a long, b int, c int")
    right = spark.createDataFrame([(float(big), 1, 1), (6.5, 2, 2)], "p double, q int, r int")
    on = [("a", "<=", "p"), ("b", "<=", "q"), ("c", "<=", "r")]
    want = sorted(tuple(r) for r in S.theta_join(left, right, on, "left_semi").collect())
    assert (big + 1, 1, 1) in want
    assert sorted(tuple(r) for r in S.semi_join(left, right, on, scratch, name="mixed").collect()) == want


@pytest.mark.parametrize("ops, direction, limit", [(("<", ">"), 1, 5), (("<=", ">="), -1, 10**6), ((">", "<="), -1, 5), ((">=", "<"), 1, 10**6)])
def test_lookup_of_two_comparisons(spark, scratch, monkeypatch, ops, direction, limit):
    """The best value under two comparisons at once, against enumeration; with small groups and with ranges."""
    monkeypatch.setattr(sweep, "SURE_BYTES", 0)
    rng = random.Random(f"{ops}{limit}")
    asks = [tuple(None if rng.random() < 0.05 else rng.randint(0, 12) for _ in range(3)) for _ in range(60)]
    gives = [tuple(None if rng.random() < 0.05 else rng.randint(0, 12) for _ in range(4)) for _ in range(90)]
    asks, gives = [(k and k % 3, *r) for k, *r in asks], [(k and k % 3, *r) for k, *r in gives]
    a, g = spark.createDataFrame(asks, "k int, x int, u int"), spark.createDataFrame(gives, "k int, y int, z int, v int")
    got = sweep.lookup_best_of_two(a, g, ["k"], [("x", ops[0], "y"), ("u", ops[1], "z")], "v", direction, "best", scratch, "of-two", group_limit=limit)
    want = {}
    for k, x, u in asks:
        met = [v for h, y, z, v in gives if None not in (k, x, u, h, y, z, v) and k == h and OPS[ops[0]](x, y) and OPS[ops[1]](u, z)]
        if met:
            want[k, x, u] = max(met) if direction > 0 else min(met)
    assert sorted(tuple(r) for r in got.collect()) == sorted((*k, v) for k, v in want.items())


def test_lookup_of_two_comparisons_without_keys(spark, scratch):
    asks, gives = spark.createDataFrame([(x, u) for x in range(9) for u in range(9)], "x int, u int"), spark.createDataFrame([(y, 3 * y % 7, y) for y in range(20)], "y int, z int, v int")
    got = sweep.lookup_best_of_two(asks, gives, [], [("x", "<", "y"), ("u", ">=", "z")], "v", -1, "best", scratch, "no-keys")
    want = {(x, u): min(y for y in range(20) if x < y and u >= 3 * y % 7) for x in range(9) for u in range(9) if any(x < y and u >= 3 * y % 7 for y in range(20))}
    assert {(r[0], r[1]): r[2] for r in got.collect()} == want


@pytest.mark.parametrize("stabbing", [False, True])
def test_crowded_groups_are_swept(spark, scratch, monkeypatch, stabbing):
    """A band with an extreme to carry compares no pairs within a group of many rows, and gives what the join gives."""
    monkeypatch.setattr(S, "TINY_BYTES", 0)
    rng = random.Random(7)
    wide = spark.createDataFrame([(k % 2, at := rng.random(), at + 0.1, rng.random()) for k in range(300)], "k int, least double, most double, w double")
    thin = spark.createDataFrame([(k % 2, rng.random(), rng.random()) for k in range(300)], "h int, at double, v double")
    on, carry = [("k", "=", "h"), ("least", "<", "at"), ("most", ">", "at")], S.Carry("v", "v", 1, ("w", "<"))
    left, right = wide, thin
    if stabbing:
        on, carry, left, right = [("h", "=", "k"), ("at", ">", "least"), ("at", "<", "most")], S.Carry("w", "w", -1, ("v", ">")), thin, wide
    got = S.generalized_semi_join(left, right, on, [carry], scratch, name=f"crowd{stabbing}")
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert not [line for line in plan.splitlines() if "Join" in line and re.search(r"\bleast#", line) and re.search(r"\bat#", line)]
    monkeypatch.setattr(S, "PAIRS_PER_ROW", 10**9)
    met = S.generalized_semi_join(left, right, on, [carry], scratch, name=f"met{stabbing}")
    key = [c for c in left.columns if c != carry.name]
    joined = {}
    for r in met.select(*key, carry.name).collect():
        own = tuple(r[:-1])
        joined[own] = r[-1] if own not in joined else (min if stabbing else max)(joined[own], r[-1])
    assert joined and {tuple(r[:-1]): r[-1] for r in got.select(*key, carry.name).collect()} == joined and got.count() == len(joined)


@pytest.mark.parametrize("large", [False, True])
@pytest.mark.parametrize("ops, direction", [(("<", ">"), 1), ((">=", "<="), -1), (("<=", ">="), 1), ((">", "<"), -1), (("<",), -1), ((">=",), 1)])
def test_groups_swept_in_memory(spark, scratch, monkeypatch, ops, direction, large):
    """The best partner's value within groups, against enumeration: groups cut by chunks, groups too large to be held, nulls, NaN, mixed types."""
    monkeypatch.setattr(S, "SURE_BYTES", 0)
    monkeypatch.setattr(S, "TINY_BYTES", 0)
    monkeypatch.setattr(groups, "CHUNK_ROWS", 40)
    if large:
        monkeypatch.setattr(groups, "GROUP_ROWS", 25)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    rng = random.Random(f"{ops}{direction}")
    some = lambda n: None if rng.random() < 0.04 else n
    number = lambda: some(rng.choice([float("nan"), -0.0, 0.0, *range(-4, 9)]))
    key = lambda: (some(rng.choice([1, 1, 1, 1, 1, 1, 2, 3, 4, 5])), some(rng.choice("ab")))
    asks = [(*key(), some(rng.randint(0, 12)), some(rng.randint(0, 12)), i) for i in range(120)]
    gives = [(*key(), number() if k % 2 else float(rng.randint(0, 12)), some(rng.randint(0, 12)), some(f"v{rng.randint(0, 99)}")) for k in range(150)]
    gives = [(h, g, None if y is None else float(y), z, v) for h, g, y, z, v in gives]
    left = spark.createDataFrame(asks, "k bigint, t string, x int, u int, id int")
    right = spark.createDataFrame(gives, "h bigint, g string, y double, z int, v string")
    on = [("t", "=", "g"), ("x", ops[0], "y"), ("k", "=", "h"), *[("u", op, "z") for op in ops[1:]]]
    try:
        assert S.one_per_row(left, right, on, [S.Carry("v", "got", direction)])
        out = S.generalized_semi_join(left, right, on, [S.Carry("v", "got", direction)], scratch, keep=["k", "x", "id", "got"], name=f"held{ops}{direction}{large}".replace(" ", ""))
        got = {r["id"]: (r["k"], r["x"], r["got"]) for r in out.collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")

    def compare(a, op, b):  # as Spark orders them: NaN is the greatest
        return OPS[op](*[(1, 0) if n != n else (0, n) for n in (a, b)])

    want = {}
    for k, t, x, u, i in asks:
        met = [v for h, g, y, z, v in gives if None not in (k, t, x, h, g, y, v) and (k, t) == (h, g) and compare(x, ops[0], y) and (len(ops) < 2 or (None not in (u, z) and compare(u, ops[1], z)))]
        if met:
            want[i] = (k, x, max(met) if direction > 0 else min(met))
    assert 0 < len(want) < 120 and got == want and out.count() == len(want)


def test_places_of_the_best_row():
    """Groups, ties on both sides and any number of rows, against enumeration."""
    rng = groups.np.random.default_rng(3)
    for n in [1, 2, 3, 7, 8, 9, 64, 100, 257]:
        group = groups.np.sort(rng.integers(0, max(1, n // 9) + 1, n))
        ask, a, b = rng.random(n) < 0.5, rng.integers(0, 9, n), rng.integers(-9, 9, n)
        worth = rng.integers(0, 50, int((~ask).sum()))
        full = groups.np.zeros(n, int)
        full[~ask] = worth
        for one, two in [(True, True), (False, True), (True, False), (False, False), (True, None), (False, None)]:
            sides = [(a, one)] if two is None else [(a, one), (b, two)]
            got = groups.best_places(group, ask, sides, worth)
            for i in range(n):
                met = [full[j] for j in range(n) if ask[i] and not ask[j] and group[i] == group[j] and all(c[j] <= c[i] if equal else c[j] < c[i] for c, equal in sides)]
                assert (got[i] >= 0 and not ask[got[i]] and full[got[i]] == max(met)) if met else got[i] == -1
