"""Experiment queries on the given tables.

A relation is (table, shown and join columns, filter) in SQL that Spark and DuckDB share, so
the SQL that checks a query reads the same rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..plans.query import InequalityQuery, parse_where
from ..sources.tables import load


@dataclass(frozen=True)
class Source:
    table: str
    columns: tuple[str, ...]
    where: str = ""

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        df = load(spark, sf_dir, self.table)
        return (df.where(self.where) if self.where else df).selectExpr(*self.columns)

    def sql(self) -> str:
        return f"SELECT {', '.join(self.columns)} FROM {self.table}" + (f" WHERE {self.where}" if self.where else "")


@dataclass(frozen=True)
class Workload:
    name: str
    about: str
    sources: dict[str, Source]
    where: str

    def query(self, spark: SparkSession, sf_dir: str) -> InequalityQuery:
        return InequalityQuery({a: s.frame(spark, sf_dir) for a, s in self.sources.items()}, parse_where(self.where))

    def with_sql(self) -> str:
        return "WITH " + ", ".join(f"{a} AS ({s.sql()})" for a, s in self.sources.items())

    def exists_sql(self, relation: str) -> str:
        """Rows of a relation with partners in all others, as a user would write it."""
        others = [a for a in self.sources if a != relation]
        return f"{self.with_sql()} SELECT {relation}.* FROM {relation} WHERE EXISTS (SELECT 1 FROM {', '.join(others)} WHERE {self.where.replace(',', ' AND ')})"


def _s(table: str, *columns: str, where: str = "") -> Source:
    return Source(table, columns, where)


_RING = {
    "c": _s("customer", "c_custkey", "c_nationkey", "c_acctbal"),
    "o": _s("orders", "o_orderkey", "o_custkey", "o_orderdate"),
    "l": _s("lineitem", "l_orderkey", "l_suppkey", "l_partkey", "l_shipdate"),
    "s": _s("supplier", "s_suppkey", "s_nationkey", "s_acctbal"),
}
_RING_WHERE = "c.c_custkey = o.o_custkey, o.o_orderkey = l.l_orderkey, l.l_suppkey = s.s_suppkey, s.s_nationkey = c.c_nationkey"


def _events(kind: str, *more: str) -> Source:
    return _s("events", "event_id", "user_id", "ts", "value", *more, where=f"event_type = '{kind}'")


_TRIANGLE = {
    "s": _s("supplier", "s_suppkey", "s_acctbal AS a1", "s_acctbal / 10 + 20 * s_nationkey AS b1"),
    "c": _s("customer", "c_custkey", "c_acctbal AS b2", "c_acctbal / 400 + c_nationkey % 5 AS a2"),
    "p": _s("part", "p_partkey", "p_size AS b3", "10 * (p_retailprice - 900) AS a3"),
}
_TRIANGLE_WHOLE = {  # whole numbers, so that a closing equality finds partners
    "s": _s("supplier", "s_suppkey", "s_acctbal AS a1", "CAST(floor(s_acctbal / 100) AS BIGINT) + s_nationkey AS b1"),
    "c": _TRIANGLE["c"],
    "p": _s("part", "p_partkey", "p_size AS b3", "CAST(floor(p_retailprice - 900) AS BIGINT) AS a3"),
}

WORKLOADS: dict[str, Workload] = {
    w.name: w
    for w in [
        Workload("w01", "tree of equalities", {
            "r": _s("region", "r_regionkey", "r_name"), "n": _s("nation", "n_nationkey", "n_name", "n_regionkey"), "c": _s("customer", "c_custkey", "c_nationkey"),
            "o": _s("orders", "o_orderkey", "o_custkey"), "l": _s("lineitem", "l_orderkey", "l_linenumber", "l_partkey"),
        }, "r.r_regionkey = n.n_regionkey, n.n_nationkey = c.c_nationkey, c.c_custkey = o.o_custkey, o.o_orderkey = l.l_orderkey"),
        Workload("w02", "tree with an edge of = and <", {
            "c": _s("customer", "c_custkey"), "o": _s("orders", "o_orderkey", "o_custkey", "o_orderdate"), "l": _s("lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_shipdate"),
        }, "o.o_orderkey = l.l_orderkey, o.o_orderdate < l.l_shipdate, c.c_custkey = o.o_custkey"),
        Workload("w03", "two inequalities on one edge", {
            "c": _s("customer", "c_custkey", "c_acctbal", "c_nationkey"), "s": _s("supplier", "s_suppkey", "s_acctbal", "s_nationkey"),
        }, "c.c_acctbal <= s.s_acctbal, c.c_nationkey <= s.s_nationkey"),
        Workload("w04", "three inequalities on one edge", {
            "c": _s("customer", "c_custkey", "c_acctbal", "c_nationkey", "c_custkey % 100 AS rest"), "s": _s("supplier", "s_suppkey", "s_acctbal", "s_nationkey"),
        }, "c.c_acctbal <= s.s_acctbal, c.c_nationkey <= s.s_nationkey, c.rest >= s.s_suppkey"),
        Workload("w05", "self-relations: same conversation, later turn, shorter text", {
            "u": _s("conversations", "conv_id", "turn", "length(text) AS size", where="role = 'user'"), "a": _s("conversations", "conv_id", "turn", "length(text) AS size", where="role = 'assistant'"),
        }, "u.conv_id = a.conv_id, a.turn > u.turn, a.size < u.size"),
        Workload("w06", "cycle of four with two doublets", {
            "s": _s("supplier", "s_suppkey", "s_acctbal AS a"), "c": _s("customer", "c_custkey", "c_acctbal AS b", "c_nationkey AS cc"),
            "p": _s("part", "p_partkey", "p_size AS d"), "l": _s("lineitem", "l_orderkey", "l_linenumber", "l_quantity AS e", "l_extendedprice / 10 AS f"),
        }, "s.a > c.b, c.cc >= p.d, l.e > p.d, s.a > l.f"),
        Workload("w07", "cycle of four with one doublet", {
            "s": _s("supplier", "s_suppkey", "s_acctbal AS a", "s_nationkey AS g", where="s_acctbal / 400 >= s_nationkey - 4"),
            "c": _s("customer", "c_custkey", "c_acctbal AS b", "c_nationkey AS cc", where="c_nationkey <= 25 - c_acctbal / 400"),
            "p": _s("part", "p_partkey", "p_size AS d"),
            "l": _s("lineitem", "l_orderkey", "l_linenumber", "l_quantity AS e", "3 * l_linenumber AS f", where="l_quantity <= 6 * l_linenumber"),
        }, "s.a < c.b, c.cc >= p.d, l.e > p.d, s.g > l.f"),
        Workload("w08", "triangle without a doublet", _TRIANGLE, "s.a1 >= c.b2, c.a2 >= p.b3, s.b1 < p.a3"),
        *[Workload(f"w08_{name}", f"the triangle closed by {op}", _TRIANGLE_WHOLE, f"s.a1 >= c.b2, c.a2 >= p.b3, s.b1 {op} p.a3") for name, op in (("eq", "="), ("le", "<="), ("lt", "<"), ("ge", ">="), ("gt", ">"))],
        Workload("w09", "cycle of five", {
            "c": _s("customer", "c_custkey AS a1", "c_acctbal AS b1"), "o": _s("orders", "o_orderkey", "o_custkey AS b2", "o_totalprice / 5 AS a2", where="o_totalprice > 250000"),
            "l": _s("lineitem", "l_orderkey", "l_linenumber", "l_extendedprice AS b3", "l_quantity AS a3", where="l_shipdate < timestamp '1995-04-01 00:00:00' and l_extendedprice <= 2100 * l_quantity"),
            "p": _s("part", "p_partkey", "p_size AS b4", "900 + 2 * (50 - p_size) AS a4"), "s": _s("supplier", "s_suppkey", "900 + s_acctbal / 100 AS b5", "s_acctbal AS a5"),
        }, "c.a1 = o.b2, o.a2 <= l.b3, l.a3 < p.b4, s.b5 <= p.a4, c.b1 < s.a5"),
        Workload("w27", "the cycle of five over whole tables", {
            "c": _s("customer", "c_custkey AS a1", "c_acctbal AS b1"), "o": _s("orders", "o_orderkey", "o_custkey AS b2", "o_totalprice / 5 AS a2"),
            "l": _s("lineitem", "l_orderkey", "l_linenumber", "l_extendedprice AS b3", "l_quantity AS a3"),
            "p": _s("part", "p_partkey", "p_size AS b4", "900 + 2 * (50 - p_size) AS a4"), "s": _s("supplier", "s_suppkey", "900 + s_acctbal / 100 AS b5", "s_acctbal AS a5"),
        }, "c.a1 = o.b2, o.a2 <= l.b3, l.a3 < p.b4, s.b5 <= p.a4, c.b1 < s.a5"),
        Workload("w10", "ring of equalities", _RING, _RING_WHERE),
        Workload("w11", "ring and chords: three embedded clauses", _RING | {"p": _s("part", "p_partkey", "p_size", "p_retailprice")},
            _RING_WHERE + ", o.o_orderdate < l.l_shipdate, p.p_partkey = l.l_partkey, p.p_size <= c.c_nationkey, p.p_retailprice < s.s_acctbal"),
        Workload("w12", "ring with several closing clauses", _RING, _RING_WHERE + ", o.o_orderdate < l.l_shipdate, s.s_acctbal < c.c_acctbal"),
        Workload("w13", "a tree drawn as a triangle", {
            "n": _s("nation", "n_nationkey", "n_name"), "c": _s("customer", "c_custkey", "c_nationkey"), "s": _s("supplier", "s_suppkey", "s_nationkey"),
        }, "n.n_nationkey = c.c_nationkey, c.c_nationkey = s.s_nationkey, s.s_nationkey = n.n_nationkey"),
        Workload("w17", "events of one user: view, then click, with values in a circle", {
            "v": _events("view"), "c": _events("click"), "p": _events("purchase"),
        }, "v.user_id = c.user_id, c.user_id = p.user_id, p.user_id = v.user_id, v.ts < c.ts, c.value < p.value, p.value < v.value"),
        Workload("w18", "events with a band of a day: not natural", {
            "v": _events("view", "ts + INTERVAL '1' DAY AS until"), "c": _events("click"), "p": _events("purchase"),
        }, "v.user_id = c.user_id, c.user_id = p.user_id, v.ts < c.ts, c.value < p.value, v.ts < p.ts, p.ts < v.until"),
        Workload("w19", "documents with a good and harmless label", {
            "d": _s("documents", "doc_id", "lang", "n_chars"), "b": _s("labels", "doc_id", "quality", "toxic", where="quality > toxic"),
        }, "d.doc_id = b.doc_id"),
        Workload("w20", "two inequalities, texts by length", {
            "g": _s("pages", "page_id", "length(html) AS size"), "b": _s("benchmark", "item_id", "40 * length(text) AS size", "5 * item_id AS first"),
        }, "g.size <= b.size, g.page_id >= b.first"),
        Workload("w21", "two attributes of one relation equal to a third", {
            "p": _s("part", "p_partkey", "p_size"), "l": _s("lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity"),
        }, "p.p_size = l.l_linenumber, p.p_size = l.l_quantity"),
        Workload("w22", "a contradiction", {
            "s": _s("supplier", "s_suppkey", "s_acctbal"), "c": _s("customer", "c_custkey", "c_acctbal"), "p": _s("part", "p_partkey", "p_retailprice"),
        }, "s.s_acctbal < c.c_acctbal, c.c_acctbal <= p.p_retailprice, p.p_retailprice < s.s_acctbal"),
        Workload("w23", "two parts without a clause between them", {
            "r": _s("region", "r_regionkey", "r_name"), "n": _s("nation", "n_nationkey", "n_regionkey"),
            "d": _s("documents", "doc_id", "lang"), "b": _s("labels", "doc_id", "quality", "toxic"),
        }, "r.r_regionkey = n.n_regionkey, d.doc_id = b.doc_id"),
        Workload("w26", "two inequalities that few rows satisfy: a plain plan compares nearly all pairs", {
            "o": _s("orders", "o_orderkey", "o_custkey", "o_totalprice"), "c": _s("customer", "c_custkey", "10 * c_acctbal AS reach"),
        }, "o.o_totalprice <= c.reach, o.o_custkey >= c.c_custkey"),
    ]
}

#: Frontier workloads: table, columns, (column, operator) pairs.
FRONTIERS: dict[str, tuple[str, tuple[str, ...], tuple[tuple[str, str], ...]]] = {
    "w14_frontier": ("lineitem", ("l_suppkey", "l_quantity"), (("l_suppkey", "="), ("l_quantity", ">"))),
    "w15_frontier": ("lineitem", ("l_suppkey", "l_quantity", "l_extendedprice"), (("l_suppkey", "="), ("l_quantity", ">"), ("l_extendedprice", "<"))),
    "w16_frontier2": ("embeddings", ("label", "{0} AS e0", "{1} AS e1"), (("label", "="), ("e0", "<="), ("e1", ">="))),
    "w16_frontier3": ("embeddings", ("label", "{0} AS e0", "{1} AS e1", "{2} AS e2"), (("label", "="), ("e0", "<="), ("e1", ">="), ("e2", "<="))),
    "w16_frontier5": ("embeddings", ("label", "{0} AS e0", "{1} AS e1", "{2} AS e2", "{3} AS e3", "{4} AS e4"), (("label", "="), ("e0", "<="), ("e1", ">="), ("e2", "<="), ("e3", ">="), ("e4", "<="))),
    "w25_frontier": ("events", ("user_id", "ts", "value"), (("user_id", "="), ("ts", ">"), ("value", ">"))),
}
