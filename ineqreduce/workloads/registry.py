"""Registered queries of the reducer: one per workload, relation and strategy that differ."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import sqlapi
from ..operators import metrics, programs
from ..operators.projection import ProjectionQual, dominance_covers, frontier_agg, frontier_levels, inequality_projection, staircase
from ..operators.semijoin import theta_join
from ..operators.sweep import lookup_best
from ..plans.explain import explain_query, rows_taking_part
from ..plans.query import parse_where
from ..sources.tables import load
from ..sources.workspace import Scratch, local_frame
from ..streaming.frontier import FrontierTable, LatestGroups, streaming_extreme, streaming_frontier
from . import oracles
from .definitions import FRONTIERS, WORKLOADS

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def _add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def _solution(workload: str, relation: str, method: Callable) -> Query:
    return lambda spark, sf_dir: method(WORKLOADS[workload].query(spark, sf_dir)).solution(relation)


AUTO = {
    "w01": "rncol", "w02": "col", "w03": "cs", "w04": "cs", "w05": "ua", "w06": "scpl", "w07": "scpl", "w08": "scp", "w08_eq": "cp", "w08_le": "p", "w08_lt": "s", "w08_ge": "p", "w08_gt": "sc",
    "w09": "colps", "w10": "cols", "w11": "colsp", "w12": "cols", "w13": "ncs", "w17": "vcp", "w18": "vcp", "w19": "db", "w20": "gb", "w21": "pl", "w23": "rndb", "w26": "oc", "w27": "colps",
}
for _w, _relations in AUTO.items():
    for _r in _relations:
        _add(f"{_w}_{_r}", _solution(_w, _r, lambda q, r=_r: programs.reduce(q, target=r)), oracles.partial_solution_sql(_w, _r))
# whole programs, for all relations at once, read at one that their second half has reached
for _w, _r in (("w01", "r"), ("w02", "c"), ("w03", "s"), ("w04", "s"), ("w05", "a"), ("w06", "l"), ("w07", "l"), ("w09", "s"), ("w10", "s"), ("w11", "o"), ("w12", "o"), ("w17", "p"), ("w18", "p"), ("w23", "n")):
    _add(f"{_w}_{_r}_whole_program", _solution(_w, _r, programs.reduce), oracles.partial_solution_sql(_w, _r))



def _takes_part(workload: str, relation: str) -> Query:
    """All rows of a relation: those of the partial solution and the others, told apart."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        done = programs.reduce(WORKLOADS[workload].query(spark, sf_dir), target=relation)
        return done.solution(relation).withColumn("takes_part", F.lit(True)).unionByName(done.dangling(relation).withColumn("takes_part", F.lit(False)))

    return run


# where nothing takes part, the rows that do not
for _r in "scp":
    _add(f"w22_{_r}", _takes_part("w22", _r), oracles.takes_part_sql("w22", _r))

_METHODS: dict[str, Callable] = {
    "adjacent": programs.cycle_adjacent,
    "adjacent_backward_first": lambda q: programs.cycle_adjacent(q, order="backward-forward"),
    "adjacent_interleaved": lambda q: programs.cycle_adjacent(q, order="interleave", seed=7),
    "single_extreme": programs.cycle_single_relation,
    "single_interleaved": lambda q: programs.cycle_single_relation(q, order="interleave", seed=7),
    "single_equality": lambda q: programs.cycle_single_relation(q, "equality"),
    "spanning_tree": programs.spanning_tree_reduce,
}
for _w, _r, _names in (
    ("w08", "p", list(_METHODS)),
    ("w08_eq", "p", ["adjacent", "single_extreme", "single_equality"]),
    ("w08_gt", "p", ["single_extreme"]),
    ("w09", "o", ["adjacent", "single_extreme", "spanning_tree"]),
    ("w10", "l", ["adjacent", "single_equality"]),
    ("w12", "c", ["adjacent", "single_extreme", "spanning_tree"]),
    ("w17", "v", ["spanning_tree"]),
):
    for _m in _names:
        _add(f"{_w}_{_r}_{_m}", _solution(_w, _r, _METHODS[_m]), oracles.partial_solution_sql(_w, _r))

for _w, _r in (("w08", "c"), ("w09", "l")):
    _add(f"{_w}_{_r}_target_extreme", _solution(_w, _r, lambda q, r=_r: programs.cycle_target(q, r)), oracles.partial_solution_sql(_w, _r))
_add("w08_c_target_full", _solution("w08", "c", lambda q: programs.cycle_target(q, "c", reduce=False)), oracles.partial_solution_sql("w08", "c"))
_add("w10_l_join_then_project", _solution("w10", "l", lambda q: programs.join_then_project(q, "l")), oracles.partial_solution_sql("w10", "l"))
_add("w03_c_join_then_project", _solution("w03", "c", lambda q: programs.join_then_project(q, "c")), oracles.partial_solution_sql("w03", "c"))
_add("w06_p_single_fixpoint", _solution("w06", "p", lambda q: programs.reduce_to_fixpoint(q, "single")), oracles.partial_solution_sql("w06", "p"))
_add("w03_c_full_columns", _solution("w03", "c", lambda q: programs.reduce_to_fixpoint(q, "multi", via="full")), oracles.partial_solution_sql("w03", "c"))
_add("w13_c_semijoins_only", _solution("w13", "c", programs.try_semijoin_only), oracles.partial_solution_sql("w13", "c"))
_add("w07_p_one_doublet", _solution("w07", "p", programs.one_doublet_reduce), oracles.partial_solution_sql("w07", "p"))


def _plain_exists(workload: str, relation: str, bounds: bool = False) -> Query:
    """The EXISTS as a user would write it; ``bounds`` says beside it what it implies: no row lies beyond all of another relation's values."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        w = WORKLOADS[workload]
        text = w.exists_sql(relation)
        for c in (c.oriented(relation) for c in parse_where(w.where) if bounds and relation in c.pair and c.op != "="):
            text += f" AND {relation}.{c.left_attr} {c.op} (SELECT {'max' if c.op[0] == '<' else 'min'}({c.right_attr}) FROM {c.right})"
        for alias, source in w.sources.items():
            text = text.replace(f"FROM {source.table}", f"FROM {{{alias}_table}}", 1)
        return spark.sql(text, **{f"{a}_table": load(spark, sf_dir, s.table) for a, s in w.sources.items()})

    return run


_add("w02_l_plain_exists", _plain_exists("w02", "l"), oracles.partial_solution_sql("w02", "l"))
_add("w26_o_plain_exists", _plain_exists("w26", "o", bounds=True), oracles.partial_solution_sql("w26", "o"))
for _r in "scp":
    _add(f"w08_{_r}_each_target", _solution("w08", _r, programs.each_target), oracles.partial_solution_sql("w08", _r))
_add("w03_c_plain_exists", _plain_exists("w03", "c"), oracles.partial_solution_sql("w03", "c"))


def _dangling(workload: str, relation: str) -> Query:
    return lambda spark, sf_dir: programs.reduce(WORKLOADS[workload].query(spark, sf_dir)).dangling(relation)


_add("w11_p_dangling", _dangling("w11", "p"), f"SELECT * FROM ({WORKLOADS['w11'].sources['p'].sql()}) EXCEPT ALL SELECT * FROM ({oracles.partial_solution_sql('w11', 'p')})")

_TARGET = ["c.c_custkey", "o.o_orderkey", "p.p_partkey"]
_add("w24_answer", lambda spark, sf_dir: programs.answer(WORKLOADS["w11"].query(spark, sf_dir), _TARGET), oracles.answer_sql("w11", _TARGET))


# ---- frontiers ----


def frontier_input(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, ProjectionQual]:
    table, columns, parts = FRONTIERS[name]
    columns = [c.format(*[f"embedding[{k}]" for k in range(5)]) for c in columns]
    return load(spark, sf_dir, table).selectExpr(*columns), ProjectionQual(parts)


def _frontier(name: str, mode: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, qual = frontier_input(spark, sf_dir, name)
        return inequality_projection(rows, qual, Scratch(spark, "frontier"), mode)

    return run


for _name in FRONTIERS:
    _add(_name, _frontier(_name, "tight"), oracles.frontier_sql(_name))
_add("w15_frontier_literal", _frontier("w15_frontier", "literal"), oracles.frontier_sql("w15_frontier", "literal"))
_COVERS = (("s_nationkey", "<="), ("s_acctbal", ">="))
_add(
    "frontier_covers",
    lambda spark, sf_dir: dominance_covers(load(spark, sf_dir, "supplier"), ProjectionQual(_COVERS)).select(
        F.col("lower.s_nationkey").alias("low_key"), F.col("lower.s_acctbal").alias("low_bal"), F.col("upper.s_nationkey").alias("high_key"), F.col("upper.s_acctbal").alias("high_bal")
    ),
    "WITH t AS (SELECT DISTINCT s_nationkey AS k, s_acctbal AS b FROM supplier), e AS (SELECT x.k AS low_key, x.b AS low_bal, y.k AS high_key, y.b AS high_bal FROM t x, t y "
    "WHERE x.k <= y.k AND x.b >= y.b AND (x.k <> y.k OR x.b <> y.b)) SELECT e.* FROM e WHERE NOT EXISTS (SELECT 1 FROM t z WHERE e.low_key <= z.k AND e.low_bal >= z.b "
    "AND z.k <= e.high_key AND z.b >= e.high_bal AND (z.k <> e.low_key OR z.b <> e.low_bal) AND (z.k <> e.high_key OR z.b <> e.high_bal))",
)


_LEVELS = 3
_add("w15_levels", lambda spark, sf_dir: frontier_levels(*frontier_input(spark, sf_dir, "w15_frontier"), _LEVELS, Scratch(spark, "levels")), oracles.levels_sql("w15_frontier", _LEVELS))


def _frontier_agg(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = frontier_agg(*frontier_input(spark, sf_dir, "w15_frontier"), Scratch(spark, "agg"))
    points = F.transform("frontier", lambda p: F.concat_ws("/", p["l_quantity"].cast("long").cast("string"), F.round(100 * p["l_extendedprice"]).cast("long").cast("string")))
    return got.select("l_suppkey", F.size("frontier").cast("long").alias("n"), F.array_join(points, " ").alias("points"))


_add("w15_frontier_agg", _frontier_agg, f"SELECT l_suppkey, count(*) AS n, string_agg(CAST(l_quantity AS BIGINT) || '/' || CAST(round(100 * l_extendedprice) AS BIGINT), ' ' ORDER BY l_quantity, l_extendedprice) AS points FROM ({oracles.frontier_sql('w15_frontier')}) GROUP BY l_suppkey")


def _staircase(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, qual = frontier_input(spark, sf_dir, "w15_frontier")
    return staircase(inequality_projection(rows, qual, Scratch(spark, "stairs")), qual)


_add("w15_staircase", _staircase, f"SELECT *, row_number() OVER o AS place, lead(l_quantity) OVER o - l_quantity AS step, lead(l_extendedprice) OVER o - l_extendedprice AS rise FROM ({oracles.frontier_sql('w15_frontier')}) WINDOW o AS (PARTITION BY l_suppkey ORDER BY l_quantity DESC)")


# ---- joins of other kinds, and reports by threshold ----


def _join(how: str, hint: str | None = None) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        q = WORKLOADS["w05"].query(spark, sf_dir)
        u, a = (q.relations[r].select(*[F.col(c).alias(f"{r}_{c}") for c in ("conv_id", "turn", "size")]) for r in "ua")
        return theta_join(u, a, [("u_conv_id", "=", "a_conv_id"), ("u_turn", "<", "a_turn"), ("u_size", ">", "a_size")], how, hint)

    return run


for _how in ("left", "right", "full"):
    _add(f"w05_{_how}_outer", _join(f"{_how}_outer", {"left": "broadcast", "right": "shuffle_hash"}.get(_how)),
        f"{WORKLOADS['w05'].with_sql()} SELECT u.conv_id AS u_conv_id, u.turn AS u_turn, u.size AS u_size, a.conv_id AS a_conv_id, a.turn AS a_turn, a.size AS a_size FROM u {_how} OUTER JOIN a ON u.conv_id = a.conv_id AND u.turn < a.turn AND u.size > a.size")
_add("cross_join", lambda spark, sf_dir: theta_join(load(spark, sf_dir, "region").select("r_regionkey"), load(spark, sf_dir, "nation").select("n_nationkey"), []), "SELECT r_regionkey, n_nationkey FROM region, nation")


def _tightest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The customers of W03 whose balance comes closest to the largest one within reach."""
    q, scratch = WORKLOADS["w03"].query(spark, sf_dir), Scratch(spark, "tightest")
    best = lookup_best(q.relations["c"], q.relations["s"], [], "c_nationkey", "<=", "s_nationkey", "s_acctbal", 1, "bound", scratch, "tightest")
    slack = q.relations["c"].join(best, "c_nationkey").where("c_acctbal <= bound").select("c_custkey", (F.col("bound") - F.col("c_acctbal")).alias("slack"))
    return slack.orderBy("slack", "c_custkey").limit(20)


_add("w03_tightest", _tightest, f"{WORKLOADS['w03'].with_sql()} SELECT c_custkey, bound - c_acctbal AS slack FROM (SELECT *, (SELECT max(s_acctbal) FROM s WHERE s_nationkey >= c_nationkey) AS bound FROM c) WHERE c_acctbal <= bound ORDER BY slack, c_custkey LIMIT 20")


# ---- classes, plans and measures ----

_CLASS = {
    "w01": "tree", "w03": "tree", "w06": "multi-doublet", "w07": "weak-1-doublet", "w08": "weak-1-doublet", "w09": "weak-1-doublet", "w10": "weak-1-doublet", "w11": "weak-1-doublet", "w13": "tree", "w17": "weak-1-doublet",
}
_PROGRAM = {
    "w01": "up_down_single", "w03": "up_down", "w06": "up_down_single", "w07": "one_doublet", "w08": "cycle_adjacent", "w09": "cycle_adjacent", "w10": "cycle_adjacent", "w11": "spanning_tree", "w13": "up_down_single", "w17": "cycle_adjacent",
}


def _classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in _CLASS:
        query = WORKLOADS[name].query(spark, sf_dir)
        facts = explain_query(spark, query).where("item in ('class', 'program')")
        row = facts.groupBy().pivot("item", ["class", "program"]).agg(F.first("detail"))
        row = row.select(F.lit(name).alias("workload"), F.regexp_extract("class", r"^(\S+)", 1).alias("class"), "program")
        row = row.crossJoin(rows_taking_part(query).agg(F.sum(F.col("detail").cast("long")).alias("rows")))  # a row each
        out = row if out is None else out.unionByName(row)
    return out


_add("classes_and_programs", _classes, " UNION ALL ".join(f"SELECT '{w}' AS workload, '{c}' AS class, '{_PROGRAM[w]}' AS program, CAST(sum(CAST(detail AS BIGINT)) AS BIGINT) AS rows FROM ({oracles.rows_sql(w)})" for w, c in _CLASS.items()))
_add("explain_w11", lambda spark, sf_dir: explain_query(spark, WORKLOADS["w11"].query(spark, sf_dir), rows=True).where("item in ('natural', 'part', 'edge', 'class', 'procedure', 'program', 'rows')"),
    "SELECT * FROM (VALUES ('natural', 'query', 'true'), ('part', '0', 'c, o, l, s, p'), ('edge', 'c-o', 'simple'), ('edge', 'c-s', 'simple'), ('edge', 'c-p', 'simple'), ('edge', 'o-l', 'multiple'), ('edge', 'l-s', 'simple'), ('edge', 'l-p', 'simple'), ('edge', 's-p', 'simple'), "
    "('class', 'c-o-l-s-p', 'weak-1-doublet (multiple edges, 0 doublets)'), ('procedure', 'c-o-l-s-p', 'spanning tree by generalized semi-joins'), ('program', 'c-o-l-s-p', 'spanning_tree')) AS t(item, subject, detail) UNION ALL " + oracles.rows_sql("w11"))  # fmt: skip
_add("explain_w22", lambda spark, sf_dir: explain_query(spark, WORKLOADS["w22"].query(spark, sf_dir), rows=True).where("item in ('contradiction', 'program', 'natural', 'rows')"),
    "SELECT * FROM (VALUES ('contradiction', '0', 'c.c_acctbal, p.p_retailprice, s.s_acctbal'), ('natural', 'query', 'true'), ('program', 'query', 'empty result')) AS t(item, subject, detail) UNION ALL " + oracles.rows_sql("w22"))


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A cycle of the four kinds of events that came last, its text made of the table and explained where that is."""
    sqlapi.register(spark)
    return spark.sql(
        "WITH latest AS (SELECT event_type, max(ts) AS last FROM {events} GROUP BY event_type), k AS (SELECT transform(slice(array_sort(collect_list(struct(last, event_type)), "
        "(a, b) -> CASE WHEN a.last > b.last THEN -1 WHEN a.last < b.last THEN 1 WHEN a.event_type < b.event_type THEN -1 ELSE 1 END), 1, 4), e -> e.event_type) AS t FROM latest), "
        "n AS (SELECT 's_' || t[0] AS s, 'c_' || t[1] AS c, 'p_' || t[2] AS p, 'l_' || t[3] AS l FROM k) "
        "SELECT e.* FROM n, LATERAL explain_inequality_query(s || '.ts > ' || c || '.ts and ' || c || '.value >= ' || p || '.value and ' || l || '.value > ' || p || '.value and ' || s || '.ts > ' || l || '.ts') e",
        events=load(spark, sf_dir, "events"),
    )


_add("explain_table_function", _udtf, "WITH k AS (SELECT event_type, row_number() OVER (ORDER BY max(ts) DESC, event_type) AS n FROM events GROUP BY event_type), "
    "n AS (SELECT 's_' || max(event_type) FILTER (n = 1) AS s, 'c_' || max(event_type) FILTER (n = 2) AS c, 'p_' || max(event_type) FILTER (n = 3) AS p, 'l_' || max(event_type) FILTER (n = 4) AS l FROM k) "
    "SELECT 'clause' AS item, s || '-' || c AS subject, s || '.ts > ' || c || '.ts' AS detail FROM n UNION ALL SELECT 'clause', c || '-' || p, c || '.value >= ' || p || '.value' FROM n UNION ALL SELECT 'clause', l || '-' || p, l || '.value > ' || p || '.value' FROM n "
    "UNION ALL SELECT 'clause', s || '-' || l, s || '.ts > ' || l || '.ts' FROM n UNION ALL SELECT 'cycle', c || '-' || p || '-' || l || '-' || s, '2 doublets' FROM n UNION ALL "
    "SELECT * FROM (VALUES ('class', 'query', 'multi-doublet (simple edges, 2 doublets, simple cycle of 4)'), ('procedure', 'query', 'up-down with single-attribute semi-joins')) AS t(item, subject, detail)")  # fmt: skip


def _shipping_w03(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = programs.up_down(WORKLOADS["w03"].query(spark, sf_dir), metrics=True)
    return metrics.shipping(spark, done).where("step = 0").select("target", "source", "shipped_rows", "full_rows")


_add("measure_shipping_w03", _shipping_w03,
    WORKLOADS["w03"].with_sql() + ", t AS (SELECT DISTINCT s_acctbal, s_nationkey FROM s) SELECT 'c' AS target, 's' AS source, "
    "(SELECT count(*) FROM t WHERE NOT EXISTS (SELECT 1 FROM t o WHERE o.s_acctbal >= t.s_acctbal AND o.s_nationkey >= t.s_nationkey AND (o.s_acctbal <> t.s_acctbal OR o.s_nationkey <> t.s_nationkey))) AS shipped_rows, "
    "(SELECT count(*) FROM t) AS full_rows")  # fmt: skip


def _excess(workload: str, mode: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        query = WORKLOADS[workload].query(spark, sf_dir)
        return metrics.accuracy(spark, programs.reduce_to_fixpoint(query, mode), programs.reduce(query)).select("relation", "kept_rows", "excess", "missed")

    return run


for _w, _mode in (("w03", "single"), ("w07", "multi"), ("w08", "multi"), ("w10", "multi")):
    _add(f"measure_excess_{_w}_{_mode}", _excess(_w, _mode), oracles.excess_sql(_w))


def _rounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(w, m, programs.reduce_to_fixpoint(WORKLOADS[w].query(spark, sf_dir), m).rounds) for w, m in _ROUNDS]
    return local_frame(spark, rows, "workload string, mode string, rounds long")


_ROUNDS = (("w03", "single"), ("w08", "multi"), ("w10", "multi"))
_add("measure_rounds", _rounds, " UNION ALL ".join(f"SELECT * FROM ({oracles.rounds_sql(w, m)})" for w, m in _ROUNDS))


def _selectivity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.accuracy(spark, programs.reduce(WORKLOADS["w08"].query(spark, sf_dir))).select("relation", "input_rows", "kept_rows", "selectivity")


_add("measure_selectivity_w08", _selectivity, " UNION ALL ".join(
    f"SELECT '{r}' AS relation, n AS input_rows, k AS kept_rows, CAST(k AS DOUBLE) / n AS selectivity FROM (SELECT (SELECT count(*) FROM ({src.sql()})) AS n, (SELECT count(*) FROM ({oracles.partial_solution_sql('w08', r)})) AS k)"
    for r, src in WORKLOADS["w08"].sources.items()))


def _statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    query = WORKLOADS["w11"].query(spark, sf_dir)
    got = metrics.plan_statistics(spark, query)
    exact = None
    for r, df in query.relations.items():
        for a in query.attributes(r):
            one = df.agg(F.count_distinct(a).alias("n")).select(F.lit(r).alias("relation"), F.lit(a).alias("attribute"), "n")
            exact = one if exact is None else exact.unionByName(one)
    close = F.abs(F.col("about_distinct") - F.col("n")) <= 0.15 * F.col("n") + 1
    return got.join(exact, ["relation", "attribute"]).select("relation", "attribute", "kept_rows", close.alias("close"))


_add("plan_statistics_w11", _statistics, " UNION ALL ".join(
    f"SELECT '{r}' AS relation, '{a}' AS attribute, (SELECT count({a}) FROM ({src.sql()})) AS kept_rows, true AS close"
    for r, src in WORKLOADS["w11"].sources.items() for a in sorted({c.attr(r) for c in parse_where(WORKLOADS["w11"].where) if r in c.pair})))


def _missed(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in ("w03", "w08", "w10"):
        for mode in ("single", "multi"):
            one = _excess(name, mode)(spark, sf_dir).agg(F.sum("missed").alias("missed")).select(F.lit(name).alias("workload"), F.lit(mode).alias("mode"), "missed")
            out = one if out is None else out.unionByName(one)
    return out


_add("measure_missed", _missed, "SELECT w AS workload, m AS mode, CAST(0 AS BIGINT) AS missed FROM (VALUES ('w03'), ('w08'), ('w10')) AS a(w), (VALUES ('single'), ('multi')) AS b(m)")


def _totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Steps of three programs by method and kind; where one extreme is carried, no extended relation outgrows its core."""
    query = WORKLOADS["w08"].query(spark, sf_dir)
    done = [m(query, metrics=True) for m in (programs.cycle_adjacent, programs.cycle_single_relation, programs.spanning_tree_reduce)]
    rows = metrics.shipping(spark, done[0])
    for d in done[1:]:
        rows = rows.unionByName(metrics.shipping(spark, d))
    largest = max(df.select(*query.attributes(r)).distinct().count() for r, df in query.relations.items())
    return metrics.totals(rows).select("method", "kind", "steps", (F.col("largest_extended") <= largest).alias("one_value_each"))


_add("measure_totals_w08", _totals,
    "WITH t AS (SELECT * FROM (VALUES ('cycle_adjacent', 4), ('cycle_single_extreme', 5), ('spanning_tree', 4)) AS v(method, n)), k AS (SELECT 'generalized' AS kind) "
    "SELECT method, kind, CAST(sum(n) AS BIGINT) AS steps, true AS one_value_each FROM t, k GROUP BY CUBE (method, kind)")  # fmt: skip


def _totals_w03(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.totals(metrics.shipping(spark, programs.up_down(WORKLOADS["w03"].query(spark, sf_dir), root="c", metrics=True)))


_ENDS = {"s": ">=", "c": "<="}


def _front(table: str, alias: str) -> str:
    a, b, op = f"{alias}_acctbal", f"{alias}_nationkey", _ENDS[alias]
    return f"(SELECT count(*) FROM {table} t WHERE NOT EXISTS (SELECT 1 FROM {table} o WHERE o.{a} {op} t.{a} AND o.{b} {op} t.{b} AND (o.{a} <> t.{a} OR o.{b} <> t.{b})))"


_add("measure_totals_w03", _totals_w03,
    WORKLOADS["w03"].with_sql() + ", s0 AS (SELECT DISTINCT s_acctbal, s_nationkey FROM s), c0 AS (SELECT DISTINCT c_acctbal, c_nationkey FROM c), "
    "c1 AS (SELECT * FROM c0 WHERE EXISTS (SELECT 1 FROM s0 WHERE c_acctbal <= s_acctbal AND c_nationkey <= s_nationkey)), s1 AS (SELECT * FROM s0 WHERE EXISTS (SELECT 1 FROM c1 WHERE c_acctbal <= s_acctbal AND c_nationkey <= s_nationkey)), "
    f"n AS (SELECT {_front('s0', 's')} AS a, {_front('c1', 'c')} AS b, (SELECT count(*) FROM s0) AS x, (SELECT count(*) FROM c1) AS y, (SELECT count(*) FROM s1) AS z), "
    "r AS (SELECT 'up_down_multi' AS method, 'semi-join' AS kind, CAST(2 AS BIGINT) AS steps, a + b AS shipped_rows, 32 * (a + b) AS shipped_bytes, x + y AS full_rows, greatest(y, z) AS largest_extended FROM n) "
    "SELECT method, kind, sum(steps)::BIGINT AS steps, sum(shipped_rows)::BIGINT AS shipped_rows, sum(shipped_bytes)::BIGINT AS shipped_bytes, sum(full_rows)::BIGINT AS full_rows, max(largest_extended) AS largest_extended FROM r GROUP BY CUBE (method, kind)")  # fmt: skip


def _steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operators used, which depends on the query's shape alone: run on the first tables' schemas."""
    rows = []
    for name, method, run in (
        ("w06", "up_down", programs.up_down), ("w09", "cycle_adjacent", programs.cycle_adjacent), ("w09", "cycle_single_extreme", programs.cycle_single_relation),
        ("w11", "spanning_tree", programs.spanning_tree_reduce), ("w08", "each_target", programs.each_target), ("w08", "cycle_adjacent", programs.cycle_adjacent),
    ):
        rows.append((name, method, len(run(WORKLOADS[name].query(spark, sf_dir)).steps)))
    return local_frame(spark, rows, "workload string, method string, steps long")


_add("measure_steps", _steps, "SELECT * FROM (VALUES ('w06', 'up_down', CAST(8 AS BIGINT)), ('w09', 'cycle_adjacent', 8), ('w09', 'cycle_single_extreme', 9), ('w11', 'spanning_tree', 8), ('w08', 'each_target', 6), ('w08', 'cycle_adjacent', 4)) AS t(workload, method, steps)")


# ---- SQL text and streams ----


def _reduce_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    for t in ("customer", "supplier"):
        load(spark, sf_dir, t).createOrReplaceTempView(f"ineq_{t}")
    text = "SELECT c.c_custkey FROM ineq_customer c, ineq_supplier s WHERE c.c_acctbal <= s.s_acctbal AND c.c_nationkey <= s.s_nationkey AND s.s_acctbal < 9000"
    return sqlapi.reduce_sql(spark, text).solution("c").select("c_custkey", "c_acctbal", "c_nationkey")


_add("reduce_sql_text", _reduce_sql, "SELECT c_custkey, c_acctbal, c_nationkey FROM customer c WHERE EXISTS (SELECT 1 FROM supplier s WHERE c_acctbal <= s_acctbal AND c_nationkey <= s_nationkey AND s_acctbal < 9000)")


def _stream(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        import uuid

        from ..sources.tables import stream_events

        scratch = Scratch(spark, "stream")
        stream = stream_events(spark, sf_dir).select("user_id", "ts", "value")
        qual = ProjectionQual(FRONTIERS["w25_frontier"][2])
        at = f"{scratch.root}/checkpoint-{uuid.uuid4().hex}"
        if kind == "table":
            table = FrontierTable(scratch, qual)
            table.start(stream, at).awaitTermination()
            return table.state
        name = f"ineq_{kind}_{uuid.uuid4().hex}"
        if kind == "extreme":
            out = streaming_extreme(stream, ["user_id"], "value", ">")
            out.writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
            return spark.table(name)
        latest = LatestGroups(scratch, qual.split()[0])
        latest.start(streaming_frontier(stream, qual), at, "update").awaitTermination()
        return latest.state.select("user_id", "ts", "value")

    return run


_add("w25_stream_table", _stream("table"), oracles.frontier_sql("w25_frontier"))
_add("w25_stream_state", _stream("state"), oracles.frontier_sql("w25_frontier"))
_add("w25_stream_extreme", _stream("extreme"), "SELECT user_id, max(value) AS value FROM events GROUP BY user_id")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers with a supplier at least as rich in a nation of at least their number."""
    return QUERIES["w03_c"](spark, sf_dir)


__all__ = ["ORACLES", "QUERIES", "flagship"]
