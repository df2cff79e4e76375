"""SQL text in, partial solutions or answers out; functions for use in SQL."""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import programs
from ..plans import joingraph, qualgraph
from ..plans.query import InequalityQuery, QueryError, parse_where

_SELECT = re.compile(r"(?is)^\s*select\s+(?P<show>.+?)\s+from\s+(?P<tables>.+?)(?:\s+where\s+(?P<where>.+?))?\s*;?\s*$")
_TABLE = re.compile(r"^\s*([\w.]+)(?:\s+(?:as\s+)?(\w+))?\s*$", re.IGNORECASE)


_TOKEN = re.compile(r"'(?:[^'\\]|\\.|'')*'|\"(?:[^\"\\]|\\.)*\"|`[^`]*`|\w+|\s+|.", re.DOTALL)


def conditions(where: str) -> list[str]:
    """The parts of a conjunction: cut at ANDs outside quotes, brackets, CASE and BETWEEN."""
    parts, depth, between = [""], 0, False
    for token in _TOKEN.findall(where):
        word = token.lower()
        depth += (word in ("(", "case")) - (word in (")", "end"))
        if depth == 0 and word == "and" and not between:
            parts.append("")
            continue
        if depth == 0 and word in ("between", "and"):
            between = word == "between"
        parts[-1] += token
    return [p.strip() for p in parts if p.strip()]


def parse_select(spark: SparkSession, text: str) -> InequalityQuery:
    """``SELECT a.x, ... FROM t a, u b WHERE a.x < b.y AND ...``; conditions on one alias alone filter it."""
    found = _SELECT.match(text)
    if not found:
        raise QueryError("expected SELECT ... FROM ... [WHERE ...]")
    relations: dict[str, DataFrame] = {}
    for part in found["tables"].split(","):
        table = _TABLE.match(part)
        if not table:
            raise QueryError(f"not a table: {part.strip()!r}")
        relations[table[2] or table[1]] = spark.table(table[1])
    clauses = []
    for part in conditions(found["where"] or ""):
        bare = " ".join(t for t in _TOKEN.findall(part) if t[0] not in "'\"")
        aliases = {a for a in re.findall(r"\b([^\W\d]\w*)\s*\.\s*\w+", bare) if a in relations}
        if len(aliases) == 1:
            alias = aliases.pop()
            relations[alias] = relations[alias].alias(alias).where(part)
        else:
            clauses += parse_where(part)
    target = [] if found["show"].strip() == "*" else [t.strip() for t in found["show"].split(",")]
    for t in target:
        if t.count(".") != 1 or t.split(".")[0] not in relations:
            raise QueryError(f"not alias.column: {t!r}")
    return InequalityQuery(relations, clauses, target)


def reduce_sql(spark: SparkSession, text: str, strategy: str = "auto", **options) -> programs.Reduction:
    """Partial solutions of a query given as SQL text over tables and views."""
    return programs.reduce(parse_select(spark, text), strategy, **options)


def answer_sql(spark: SparkSession, text: str) -> DataFrame:
    """The answer itself, joined from the partial solutions."""
    return programs.answer(parse_select(spark, text))


def staircase_lookup(frontier: DataFrame, x: str, y: str, op: str, direction: int):
    """A vectorised function x -> best y over frontier rows with ``x op row.x``.

    For a two-column frontier without equality, whose size the caller has checked: its rows
    go into the function.
    """
    rows = frontier.select(F.col(x).cast("double").alias("x"), F.col(y).cast("double").alias("y")).toPandas().sort_values("x")
    xs, ys = rows["x"].to_numpy(), rows["y"].to_numpy()
    run = np.maximum.accumulate if direction > 0 else np.minimum.accumulate
    up = run(ys) if len(ys) else ys
    down = run(ys[::-1])[::-1] if len(ys) else ys

    @F.pandas_udf("double")
    def lookup(values: pd.Series) -> pd.Series:
        v = values.to_numpy(dtype=float, na_value=np.nan)
        if op in (">", ">="):
            at = np.searchsorted(xs, v, "right" if op == ">=" else "left") - 1
            good = at >= 0
            out = np.where(good, up[np.maximum(at, 0)] if len(up) else np.nan, np.nan)
        else:
            at = np.searchsorted(xs, v, "left" if op == "<=" else "right")
            good = at < len(xs)
            out = np.where(good, down[np.minimum(at, len(xs) - 1)] if len(down) else np.nan, np.nan)
        return pd.Series(np.where(np.isnan(v), np.nan, out))

    return lookup


class ExplainInequalityQuery:
    """Table function: classes, cycles, doublets and procedure of a conjunction given as text."""

    def eval(self, where: str):
        clauses = parse_where(where)
        wrong = joingraph.find_contradictions(joingraph.build_join_graph(clauses))
        if wrong:
            yield "contradiction", "query", ", ".join(".".join(n) for part in wrong for n in sorted(part))
            return
        clauses = joingraph.reduce_clauses(clauses)
        graph = qualgraph.qual_graph_of(sorted({r for c in clauses for r in c.pair}), clauses)
        for c in clauses:
            yield "clause", f"{c.left}-{c.right}", str(c)
        for c in qualgraph.cycles(graph) or []:
            yield "cycle", "-".join(c), f"{qualgraph.count_doublets(graph, c)} doublets"
        found = qualgraph.classify(graph)
        yield "class", "query", found.name
        yield "procedure", "query", qualgraph.procedure_for(found)
        if found.caution:
            yield "caution", "query", found.caution


def register(spark: SparkSession) -> None:
    """Make ``explain_inequality_query(text)`` known to SQL."""
    from ..sources.workspace import ship

    ship(spark)
    spark.udtf.register("explain_inequality_query", F.udtf(ExplainInequalityQuery, returnType="item string, subject string, detail string"))
