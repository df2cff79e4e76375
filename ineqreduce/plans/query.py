"""Clauses and queries: relations joined by comparisons of one attribute each."""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import types as T

OPERATORS = ("=", "<", ">", "<=", ">=")
MIRROR = {"=": "=", "<": ">", ">": "<", "<=": ">=", ">=": "<="}
STRICT = {"<", ">"}
#: Non-strict form of each operator.
CLOSED = {"=": "=", "<": "<=", ">": ">=", "<=": "<=", ">=": ">="}

Node = tuple[str, str]


class QueryError(ValueError):
    """A query that cannot be bound or planned."""


@dataclass(frozen=True, order=True)
class Clause:
    """``left.left_attr op right.right_attr``."""

    left: str
    left_attr: str
    op: str
    right: str
    right_attr: str

    def __post_init__(self):
        if self.op not in OPERATORS:
            raise QueryError(f"operator {self.op!r} is not one of {', '.join(OPERATORS)}")
        if self.left == self.right:
            raise QueryError(f"{self}: both sides name {self.left}; filter the relation instead")

    def __str__(self) -> str:
        return f"{self.left}.{self.left_attr} {self.op} {self.right}.{self.right_attr}"

    def flip(self) -> Clause:
        return Clause(self.right, self.right_attr, MIRROR[self.op], self.left, self.left_attr)

    def oriented(self, relation: str) -> Clause:
        """The same clause with ``relation`` on the left."""
        return self if self.left == relation else self.flip()

    def attr(self, relation: str) -> str:
        return self.oriented(relation).left_attr

    def op_from(self, relation: str) -> str:
        return self.oriented(relation).op

    @property
    def pair(self) -> frozenset[str]:
        return frozenset((self.left, self.right))

    @property
    def nodes(self) -> tuple[Node, Node]:
        return (self.left, self.left_attr), (self.right, self.right_attr)

    @property
    def label(self) -> tuple[tuple[str, str], str]:
        return (self.left_attr, self.right_attr), self.op

    @classmethod
    def parse(cls, text: str) -> Clause:
        found = re.fullmatch(r"\s*(\w+)\.(\w+)\s*(<=|>=|<>|!=|=|<|>)\s*(\w+)\.(\w+)\s*", text)
        if not found:
            raise QueryError(f"not a comparison of two attributes: {text.strip()!r}")
        left, a, op, right, b = found.groups()
        if op in ("<>", "!="):
            raise QueryError(f"{text.strip()!r}: 'not equal' is not allowed between relations")
        return cls(left, a, op, right, b)


def parse_where(text: str) -> list[Clause]:
    """Clauses of a conjunction."""
    return [Clause.parse(part) for part in re.split(r"(?i)\s+and\s+|,", text.strip()) if part.strip()]


@dataclass
class InequalityQuery:
    """Relations by alias, a conjunction of clauses, and what an answer shows (``alias.column``)."""

    relations: dict[str, DataFrame]
    clauses: list[Clause] = field(default_factory=list)
    target: list[str] = field(default_factory=list)

    def where(self, text: str) -> InequalityQuery:
        return InequalityQuery(self.relations, [*self.clauses, *parse_where(text)], self.target)

    def with_clauses(self, clauses: Iterable[Clause], relations: dict[str, DataFrame] | None = None) -> InequalityQuery:
        return InequalityQuery(self.relations if relations is None else relations, list(clauses), self.target)

    @property
    def aliases(self) -> list[str]:
        return list(self.relations)

    def attributes(self, relation: str) -> list[str]:
        """Join attributes of a relation, in order of first use."""
        return list(dict.fromkeys(c.attr(relation) for c in self.clauses if relation in c.pair))

    def between(self, a: str, b: str) -> list[Clause]:
        """Clauses between two relations, ``a`` on the left."""
        return [c.oriented(a) for c in self.clauses if c.pair == {a, b}]

    def bind(self) -> InequalityQuery:
        """Check names and types against the relations' schemas."""
        for c in self.clauses:
            for relation, attr in c.nodes:
                if relation not in self.relations:
                    raise QueryError(f"{c}: no relation {relation}")
                if attr not in self.relations[relation].columns:
                    raise QueryError(f"{c}: {relation} has no column {attr}")
                kind = self.relations[relation].schema[attr].dataType
                if isinstance(kind, (T.MapType, T.VariantType)):
                    raise QueryError(f"{c}: {relation}.{attr} has type {kind.simpleString()}, which has no order")
            left, right = (self.relations[r].schema[a].dataType for r, a in c.nodes)
            if left != right and not (isinstance(left, T.NumericType) and isinstance(right, T.NumericType)):
                dates = (T.DateType, T.TimestampType, T.TimestampNTZType)
                if not (isinstance(left, dates) and isinstance(right, dates)):
                    raise QueryError(f"{c}: types {left.simpleString()} and {right.simpleString()} do not compare")
        return self

    def common_type(self, nodes: Iterable[Node]) -> T.DataType:
        """One type in which all of these attributes compare as Spark compares them in pairs."""
        kinds = [self.relations[r].schema[a].dataType for r, a in nodes]
        if all(k == kinds[0] for k in kinds):
            return kinds[0]
        if any(isinstance(k, (T.DateType, T.TimestampType, T.TimestampNTZType)) for k in kinds):
            return T.TimestampType() if any(isinstance(k, T.TimestampType) for k in kinds) else T.TimestampNTZType()
        if any(isinstance(k, (T.FloatType, T.DoubleType)) for k in kinds):
            return T.DoubleType()
        decimals = [k for k in kinds if isinstance(k, T.DecimalType)]
        if decimals:
            scale = max(k.scale for k in decimals)
            whole = max([k.precision - k.scale for k in decimals] + ([20] if len(decimals) < len(kinds) else []))
            return T.DecimalType(min(38, whole + scale), scale)
        return T.LongType()
