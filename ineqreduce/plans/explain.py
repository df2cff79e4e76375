"""What the planner sees in a query, as rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import programs
from ..operators.sweep import no_nulls
from ..sources.workspace import local_frame
from . import joingraph, qualgraph
from .query import InequalityQuery

FIELDS = "item string, subject string, detail string"


def facts(query: InequalityQuery) -> list[tuple[str, str, str]]:
    """(item, subject, detail) of classes, cycles, doublets and the chosen program."""
    norm = joingraph.normalise(query)
    graph = joingraph.build_join_graph(norm.query.clauses)
    out = [("clause", str(k), str(c)) for k, c in enumerate(norm.query.clauses)]
    out += [("equal attributes", str(k), ", ".join(".".join(n) for n in sorted(part))) for k, part in enumerate(joingraph.equality_classes(graph))]
    out += [("contradiction", str(k), ", ".join(".".join(n) for n in sorted(part))) for k, part in enumerate(norm.contradictions)]
    out.append(("natural", "query", str(norm.natural).lower()))
    out += [("part", str(k), ", ".join(p)) for k, p in enumerate(norm.parts)]
    if norm.contradictions:
        return [*out, ("program", "query", "empty result")]
    for part in norm.parts:
        if len(part) < 2:
            continue
        some = InequalityQuery({a: norm.query.relations[a] for a in part}, [c for c in norm.query.clauses if c.left in part])
        qual = qualgraph.build_qual_graph(some)
        name = "-".join(part)
        out += [("edge", f"{a}-{b}", qual.edge_kind(a, b)) for a, b in qual.edges]
        out += [("cycle", "-".join(c), f"{qualgraph.count_doublets(qual, c)} doublets") for c in qualgraph.cycles(qual) or []]
        found = qualgraph.classify(qual)
        out += [("class", name, found.name), ("procedure", name, qualgraph.procedure_for(found)), ("program", name, programs.strategy_for(found))]
        out += [("caution", name, found.caution)] if found.caution else []
    return out


def rows_taking_part(query: InequalityQuery) -> DataFrame:
    """(item, subject, detail) of each relation's rows that have all their join attributes; only these can be in an answer."""
    out = None
    for r, df in query.relations.items():
        one = no_nulls(df.select(*query.attributes(r))).agg(F.count("*").alias("n")).select(F.lit("rows").alias("item"), F.lit(r).alias("subject"), F.col("n").cast("string").alias("detail"))
        out = one if out is None else out.unionByName(one)
    return out


def explain_query(spark, query: InequalityQuery, rows: bool = False) -> DataFrame:
    """The facts; with ``rows`` also those that take a pass over the relations."""
    out = local_frame(spark, facts(query), FIELDS)
    return out.unionByName(rows_taking_part(query)) if rows else out
