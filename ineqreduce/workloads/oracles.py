"""SQL that checks the workloads, written apart from the engine.

Where a relation's partners are bound by inequalities alone, a plain EXISTS over all others
is out of reach; there the best value along each side of the cycle is computed per distinct
middle value, and membership is read from those.
"""

from __future__ import annotations

from ..plans.qualgraph import qual_graph_of
from ..plans.query import CLOSED, Clause, parse_where
from .definitions import FRONTIERS, WORKLOADS

_BEST = {
    "w06": ", d AS (SELECT d, (SELECT min(b) FROM c WHERE cc >= p.d) AS mb, (SELECT min(f) FROM l WHERE e > p.d) AS mf FROM (SELECT DISTINCT d FROM p) p), top AS (SELECT max(a) AS a FROM s)",
    "w07": ", d AS (SELECT d, (SELECT max(b) FROM c WHERE cc >= p.d) AS mb, (SELECT min(f) FROM l WHERE e > p.d) AS mf FROM (SELECT DISTINCT d FROM p) p)",
    "w08": ", m AS (SELECT c.*, (SELECT min(b1) FROM s WHERE a1 >= b2) AS mb1, (SELECT max(a3) FROM p WHERE b3 <= a2) AS ma3 FROM c)",
    "w09": (
        ", fo AS (SELECT o.*, (SELECT min(b1) FROM c WHERE a1 = b2) AS f FROM o)"
        ", fl AS (SELECT l.*, (SELECT min(f) FROM fo WHERE a2 <= b3) AS f FROM l)"
        ", fp AS (SELECT p.*, (SELECT min(f) FROM fl WHERE a3 < b4) AS f FROM p)"
        ", fs AS (SELECT s.*, (SELECT min(f) FROM fp WHERE b5 <= a4) AS f FROM s)"
        ", bp AS (SELECT p.*, (SELECT max(a5) FROM s WHERE b5 <= a4) AS t FROM p)"
        ", bl AS (SELECT l.*, (SELECT max(t) FROM bp WHERE a3 < b4) AS t FROM l)"
        ", bo AS (SELECT o.*, (SELECT max(t) FROM bl WHERE a2 <= b3) AS t FROM o)"
        ", bc AS (SELECT c.*, (SELECT max(t) FROM bo WHERE a1 = b2) AS t FROM c)"
    ),
}
_MEMBER = {
    ("w06", "s"): "SELECT s.* FROM s WHERE EXISTS (SELECT 1 FROM d WHERE s.a > mb AND s.a > mf)",
    ("w06", "c"): "SELECT c.* FROM c, top WHERE top.a > c.b AND EXISTS (SELECT 1 FROM d WHERE d.d <= c.cc AND top.a > mf)",
    ("w06", "p"): "SELECT p.* FROM p JOIN d USING (d), top WHERE top.a > mb AND top.a > mf",
    ("w06", "l"): "SELECT l.* FROM l, top WHERE top.a > l.f AND EXISTS (SELECT 1 FROM d WHERE d.d < l.e AND top.a > mb)",
    ("w07", "s"): "SELECT s.* FROM s WHERE EXISTS (SELECT 1 FROM d WHERE s.a < mb AND s.g > mf)",
    ("w07", "c"): "SELECT c.* FROM c WHERE EXISTS (SELECT 1 FROM s, d WHERE d.d <= c.cc AND s.a < c.b AND s.g > mf)",
    ("w07", "p"): "SELECT p.* FROM p JOIN d USING (d) WHERE EXISTS (SELECT 1 FROM s WHERE s.a < d.mb AND s.g > d.mf)",
    ("w07", "l"): "SELECT l.* FROM l WHERE EXISTS (SELECT 1 FROM s, d WHERE d.d < l.e AND s.g > l.f AND s.a < mb)",
    ("w08", "s"): "SELECT s.* FROM s WHERE EXISTS (SELECT 1 FROM m WHERE a1 >= b2 AND b1 < ma3)",
    ("w08", "c"): "SELECT c.* FROM m JOIN c USING (c_custkey) WHERE mb1 < ma3",
    ("w08", "p"): "SELECT p.* FROM p WHERE EXISTS (SELECT 1 FROM m WHERE a2 >= b3 AND mb1 < a3)",
    ("w09", "c"): "SELECT c.* FROM c JOIN bc USING (a1) WHERE bc.b1 < t",
    ("w09", "o"): "SELECT o.* FROM o JOIN fo USING (o_orderkey) JOIN bo USING (o_orderkey) WHERE f < t",
    ("w09", "l"): "SELECT fl.l_orderkey, fl.l_linenumber, fl.b3, fl.a3 FROM fl WHERE f < (SELECT max(t) FROM bp WHERE fl.a3 < b4)",
    ("w09", "p"): "SELECT fp.p_partkey, fp.b4, fp.a4 FROM fp WHERE f < (SELECT max(a5) FROM s WHERE b5 <= fp.a4)",
    ("w09", "s"): "SELECT fs.s_suppkey, fs.b5, fs.a5 FROM fs WHERE f < a5",
}


#: On whole tables the best value on one side of each price is a running one, looked up by an as-of join.
_BEST["w27"] = _BEST["w09"].replace(
    "fl AS (SELECT l.*, (SELECT min(f) FROM fo WHERE a2 <= b3) AS f FROM l)",
    "fr AS (SELECT a2, min(f) OVER (ORDER BY a2) AS f FROM fo WHERE f IS NOT NULL), fl AS (SELECT l.*, fr.f FROM l ASOF LEFT JOIN fr ON l.b3 >= fr.a2)",
).replace(
    "bo AS (SELECT o.*, (SELECT max(t) FROM bl WHERE a2 <= b3) AS t FROM o)",
    "br AS (SELECT b3, max(t) OVER (ORDER BY b3 DESC) AS t FROM bl WHERE t IS NOT NULL), bo AS (SELECT o.*, br.t FROM o ASOF LEFT JOIN br ON o.a2 <= br.b3)",
)
_MEMBER |= {("w27", r): sql for (w, r), sql in list(_MEMBER.items()) if w == "w09"}


def _closed(name: str, relation: str) -> str:
    """The triangle under any closing operator: per supplier the best reach over customers."""
    op = WORKLOADS[name].where.rsplit("s.b1 ", 1)[1].split()[0]
    reach = ", m AS (SELECT s.*, (SELECT max(a2) FROM c WHERE b2 <= a1) AS reach FROM s)"
    pairs = f", q AS (SELECT DISTINCT a1, min(b3) OVER (PARTITION BY a1) AS b3 FROM m JOIN p ON m.b1 {op} p.a3)"
    member = {
        "s": f"SELECT s.* FROM s JOIN m USING (s_suppkey) WHERE EXISTS (SELECT 1 FROM p WHERE m.b1 {op} p.a3 AND reach >= p.b3)",
        "c": "SELECT c.* FROM c WHERE EXISTS (SELECT 1 FROM q WHERE q.a1 >= c.b2 AND c.a2 >= q.b3)",
        "p": f"SELECT p.* FROM p WHERE EXISTS (SELECT 1 FROM m WHERE m.b1 {op} p.a3 AND reach >= p.b3)",
    }
    return reach + pairs + " " + member[relation]


def partial_solution_sql(workload: str, relation: str) -> str:
    w = WORKLOADS[workload]
    if workload.startswith("w08_"):
        return w.with_sql() + _closed(workload, relation)
    if (workload, relation) in _MEMBER:
        return f"{w.with_sql()}{_BEST[workload]} {_MEMBER[workload, relation]}"
    if workload == "w22":
        return f"{w.with_sql()} SELECT {relation}.* FROM {relation} WHERE false"
    if workload == "w23":
        near = {"r": "n", "n": "r", "d": "b", "b": "d"}[relation]
        far = {"r": "d, b", "n": "d, b", "d": "r, n", "b": "r, n"}[relation]
        keys = ("r.r_regionkey = n.n_regionkey", "d.doc_id = b.doc_id")
        own, other = keys if relation in "rn" else keys[::-1]
        return f"{w.with_sql()} SELECT {relation}.* FROM {relation} WHERE EXISTS (SELECT 1 FROM {near} WHERE {own}) AND EXISTS (SELECT 1 FROM {far} WHERE {other})"
    return w.exists_sql(relation)


def frontier_sql(name: str, mode: str = "tight") -> str:
    """Distinct rows that no other row is at least as good as."""
    table, columns, parts = FRONTIERS[name]
    columns = tuple(c.format(*[f"embedding[{k + 1}]" for k in range(5)]) for c in columns)
    names = [a for a, _ in parts]
    test = [f"o.{a} {CLOSED[op] if mode == 'tight' else op} t.{a}" for a, op in parts]
    if mode == "tight" or not any(op in ("<", ">") for _, op in parts):
        test.append("(" + " OR ".join(f"o.{a} <> t.{a}" for a in names) + ")")
    return f"WITH t AS (SELECT DISTINCT {', '.join(columns)} FROM {table}) SELECT t.* FROM t WHERE NOT EXISTS (SELECT 1 FROM t o WHERE {' AND '.join(test)})"


def answer_sql(workload: str, target: list[str]) -> str:
    w = WORKLOADS[workload]
    return f"{w.with_sql()} SELECT {', '.join(target)} FROM {', '.join(w.sources)} WHERE {w.where.replace(',', ' AND ')}"


def _reached(c: Clause, other: str) -> str:
    """A clause against a set of rows, one clause alone: by membership or by the best value."""
    if c.op == "=":
        return f"{c.left_attr} IN (SELECT {c.right_attr} FROM {other})"
    return f"{c.left_attr} {c.op} (SELECT {'max' if c.op[0] == '<' else 'min'}({c.right_attr}) FROM {other})"


def fixpoint_with(workload: str, rounds: int) -> tuple[str, list[dict[str, str]]]:
    """Rounds of single-clause semi-joins written out, and the name of each relation's table after each round."""
    w, now = WORKLOADS[workload], {}
    clauses = parse_where(w.where)
    graph = qual_graph_of(list(w.sources), clauses)
    text, after = w.with_sql(), []
    now = {a: a for a in w.sources}
    after.append(dict(now))
    for k in range(rounds):
        for a, b in graph.edges:
            for target, source in ((a, b), (b, a)):
                for c in graph.label(target, source):
                    name = f"{target}_{k}_{len(text)}"
                    text += f", {name} AS MATERIALIZED (SELECT * FROM {now[target]} WHERE {_reached(c, now[source])})"
                    now[target] = name
        after.append(dict(now))
    return text, after


def excess_sql(workload: str, rounds: int = 6) -> str:
    """relation, kept_rows, excess, missed of the fixpoint of semi-joins."""
    text, after = fixpoint_with(workload, rounds)
    each = [f"SELECT '{r}' AS relation, (SELECT count(*) FROM {t}) AS kept_rows, (SELECT count(*) FROM {t}) - (SELECT count(*) FROM ({partial_solution_sql(workload, r)})) AS excess, CAST(0 AS BIGINT) AS missed" for r, t in after[-1].items()]
    return f"{text} {' UNION ALL '.join(each)}"


def rounds_sql(workload: str, mode: str, rounds: int = 6) -> str:
    """Rounds until no count changes, the one that shows it included."""
    text, after = fixpoint_with(workload, rounds)
    # distinct join-attribute rows are what a program works on
    attrs = {r: sorted({c.attr(r) for c in parse_where(WORKLOADS[workload].where) if r in c.pair}) for r in WORKLOADS[workload].sources}
    count = lambda r, t: f"(SELECT count(*) FROM (SELECT DISTINCT {', '.join(attrs[r])} FROM {t}))"
    changed = [" OR ".join(f"{count(r, x[r])} <> {count(r, y[r])}" for r in x) for x, y in zip(after, after[1:], strict=False)]
    return f"{text} SELECT '{workload}' AS workload, '{mode}' AS mode, CAST(1 + {' + '.join(f'CASE WHEN {c} THEN 1 ELSE 0 END' for c in changed)} AS BIGINT) AS rounds"


def levels_sql(name: str, levels: int) -> str:
    table, columns, parts = FRONTIERS[name]
    names = ", ".join(a for a, _ in parts)
    better = " AND ".join(f"o.{a} {CLOSED[op]} t.{a}" for a, op in parts) + " AND (" + " OR ".join(f"o.{a} <> t.{a}" for a, _ in parts) + ")"
    text = f"WITH t0 AS (SELECT DISTINCT {', '.join(columns)} FROM {table})"
    for k in range(1, levels + 1):
        text += f", f{k} AS MATERIALIZED (SELECT t.* FROM t{k - 1} t WHERE NOT EXISTS (SELECT 1 FROM t{k - 1} o WHERE {better})), t{k} AS MATERIALIZED (SELECT {names} FROM t{k - 1} ANTI JOIN f{k} USING ({names}))"
    return text + " " + " UNION ALL ".join(f"SELECT {names}, {k} AS level FROM f{k}" for k in range(1, levels + 1))


def rows_sql(workload: str) -> str:
    """item, subject, detail: rows of each relation without a null in its join attributes."""
    w = WORKLOADS[workload]
    attrs = {r: sorted({c.attr(r) for c in parse_where(w.where) if r in c.pair}) for r in w.sources}
    return " UNION ALL ".join(f"SELECT 'rows' AS item, '{r}' AS subject, CAST(count(*) AS VARCHAR) AS detail FROM ({src.sql()}) WHERE {' AND '.join(f'{a} IS NOT NULL' for a in attrs[r])}" for r, src in w.sources.items())


def takes_part_sql(workload: str, relation: str) -> str:
    """All rows of a relation, and whether they are in some answer."""
    w = WORKLOADS[workload]
    others = ", ".join(a for a in w.sources if a != relation)
    return f"{w.with_sql()} SELECT {relation}.*, EXISTS (SELECT 1 FROM {others} WHERE {w.where.replace(',', ' AND ')}) AS takes_part FROM {relation}"
