"""Enumeration of small databases, apart from the engine."""

import itertools
import operator
import random

from ineqreduce.plans.query import InequalityQuery, parse_where

OPS = {"=": operator.eq, "<": operator.lt, ">": operator.gt, "<=": operator.le, ">=": operator.ge}


def members(rows, clauses):
    """Ids of each relation's rows that take part in some answer."""
    names, out = list(rows), {n: set() for n in rows}
    for combo in itertools.product(*(rows[n] for n in names)):
        row = dict(zip(names, combo, strict=True))
        pairs = [(row[c.left][c.left_attr], c.op, row[c.right][c.right_attr]) for c in clauses]
        if all(a is not None and b is not None and OPS[op](a, b) for a, op, b in pairs):
            for n in names:
                out[n].add(row[n]["id"])
    return out


def random_rows(clauses, seed, n=5, domain=5, nulls=0.05):
    rng, out = random.Random(seed), {}
    for name in dict.fromkeys(x for c in clauses for x in (c.left, c.right)):
        attrs = list(dict.fromkeys(c.attr(name) for c in clauses if name in c.pair))
        out[name] = [{a: None if rng.random() < nulls else rng.randint(0, domain) for a in attrs} | {"id": k} for k in range(n)]
    return out


def frame(spark, rows):
    return spark.createDataFrame([tuple(r.values()) for r in rows], ", ".join(f"{k} int" for k in rows[0]))


def query(spark, where, seed, **options):
    clauses = parse_where(where)
    rows = random_rows(clauses, seed, **options)
    return InequalityQuery({n: frame(spark, r) for n, r in rows.items()}, clauses), members(rows, clauses)


def ids(df):
    return {r["id"] for r in df.select("id").collect()}
