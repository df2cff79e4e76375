"""Three statements of cycle membership, each as plain enumeration, must agree with the definition."""

import pytest

from brute import OPS, members, random_rows
from ineqreduce.plans.query import parse_where

CYCLES = {
    "no doublet": "r1.a >= r2.b, r2.c >= r3.d, r3.e > r1.f",
    "mixed": "r1.a = r2.b, r2.c < r3.d, r3.e >= r4.f, r4.g <= r1.h",
    "several closing clauses": "r1.a >= r2.b, r2.c = r3.d, r3.e > r1.f, r3.g <= r1.h",
}


def join(rows, clauses, path):
    """Pairs of row numbers (first, last) that join along a path of relations."""
    pairs = {(k, k) for k in range(len(rows[path[0]]))}
    for a, b in zip(path, path[1:], strict=False):
        edge = [c.oriented(a) for c in clauses if c.pair == {a, b}]
        fits = {(i, j) for i, x in enumerate(rows[a]) for j, y in enumerate(rows[b]) if all(_ok(x[c.left_attr], c.op, y[c.right_attr]) for c in edge)}
        pairs = {(s, j) for s, i in pairs for i2, j in fits if i == i2}
    return pairs


def _ok(a, op, b):
    return a is not None and b is not None and OPS[op](a, b)


def two_path_member(rows, clauses, cycle, at, meet):
    """Rows of one relation that reach one row of another both ways round."""
    n = len(cycle)
    forward = [cycle[(at + k) % n] for k in range((meet - at) % n + 1)]
    backward = [cycle[(at - k) % n] for k in range((at - meet) % n + 1)]
    both = join(rows, clauses, forward) & join(rows, clauses, backward)
    return {rows[cycle[at]][i]["id"] for i, _ in both}


def open_cycle_member(rows, clauses, cycle, at):
    """Rows whose two end rows satisfy the clauses of the opened edge."""
    first, last = cycle[0], cycle[-1]
    closing = [c.oriented(first) for c in clauses if c.pair == {first, last}]
    to_first = join(rows, clauses, list(reversed(cycle[: at + 1])))
    to_last = join(rows, clauses, cycle[at:])
    return {
        rows[cycle[at]][i]["id"]
        for i, a in to_first
        for k, b in to_last
        if i == k and all(_ok(rows[first][a][c.left_attr], c.op, rows[last][b][c.right_attr]) for c in closing)
    }


def same_x_member(rows, clauses, cycle, at):
    """Rows that reach, both ways round, rows of the last relation with equal closing values."""
    first, last = cycle[0], cycle[-1]
    x = sorted({c.attr(last) for c in clauses if c.pair == {first, last}})
    near = join(rows, clauses, [*reversed(cycle[: at + 1]), last])
    far = join(rows, clauses, cycle[at:])
    value = lambda k: tuple(rows[last][k][a] for a in x)
    return {rows[cycle[at]][i]["id"] for i, a in near for k, b in far if i == k and value(a) == value(b)}


@pytest.mark.parametrize("name", CYCLES)
@pytest.mark.parametrize("seed", range(12))
def test_membership(name, seed):
    clauses = parse_where(CYCLES[name])
    cycle = list(dict.fromkeys(c.left for c in clauses))
    rows = random_rows(clauses, f"{name}{seed}", n=5, domain=4, nulls=0.03)
    expected = members(rows, clauses)
    for at, relation in enumerate(cycle):
        assert open_cycle_member(rows, clauses, cycle, at) == expected[relation]
        assert same_x_member(rows, clauses, cycle, at) == expected[relation]
        for meet in range(len(cycle)):
            if meet != at:
                assert two_path_member(rows, clauses, cycle, at, meet) == expected[relation]
