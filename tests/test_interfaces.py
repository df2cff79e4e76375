import re
import subprocess
import sys
from pathlib import Path

import pytest

from ineqreduce.functions import sqlapi
from ineqreduce.operators.projection import ProjectionQual, inequality_projection
from ineqreduce.plans.explain import explain_query
from ineqreduce.plans.query import InequalityQuery, QueryError, parse_where
from ineqreduce.sources import tables
from ineqreduce.streaming import frontier as F

ROOT = Path(__file__).resolve().parent.parent


@pytest.fixture
def views(spark):
    spark.createDataFrame([(1, 10), (2, 20), (3, 30)], "k int, v int").createOrReplaceTempView("left_t")
    spark.createDataFrame([(1, 15), (2, 15)], "k int, w int").createOrReplaceTempView("right_t")


def test_sql_text(spark, views):
    text = "SELECT a.k, b.w FROM left_t a, right_t AS b WHERE a.v < b.w AND a.k <= b.k AND b.k > 1"
    q = sqlapi.parse_select(spark, text)
    assert len(q.clauses) == 2
    assert [r.k for r in sqlapi.reduce_sql(spark, text).solution("a").collect()] == [1]
    assert [tuple(r) for r in sqlapi.answer_sql(spark, text).collect()] == [(1, 15)]
    for bad in ("DELETE FROM a", "SELECT k FROM left_t a, right_t b WHERE a.k = b.k", "SELECT a.k FROM left_t a, right_t b WHERE a.k <> b.k"):
        with pytest.raises(QueryError):
            sqlapi.parse_select(spark, bad)


def test_table_function(spark):
    sqlapi.register(spark)
    rows = spark.sql("SELECT * FROM explain_inequality_query('a.x < b.y and b.y < c.z and c.z < a.x')").collect()
    assert [r.item for r in rows] == ["contradiction"]


def test_staircase_lookup(spark):
    front = spark.createDataFrame([(1.0, 9.0), (3.0, 5.0), (6.0, 2.0)], "x double, y double")
    values = spark.createDataFrame([(0.0,), (1.0,), (4.0,), (9.0,), (None,)], "v double")
    low = sqlapi.staircase_lookup(front, "x", "y", ">=", -1)
    assert [r[0] for r in values.select(low("v")).collect()] == [None, 9.0, 5.0, 2.0, None]
    high = sqlapi.staircase_lookup(front, "x", "y", "<", 1)
    assert [r[0] for r in values.select(high("v")).collect()] == [9.0, 5.0, 2.0, None, None]


def test_explain_rows(spark, views):
    q = InequalityQuery({"a": spark.table("left_t"), "b": spark.table("right_t")}, parse_where("a.v < b.w, a.k <= b.k"))
    facts = {(r.item, r.subject): r.detail for r in explain_query(spark, q).collect()}
    assert facts["edge", "a-b"] == "multiple"
    assert facts["program", "a-b"] == "up_down"


def test_sources(spark, tmp_path, views):
    df = spark.table("left_t")
    for kind in ("parquet", "orc", "json", "csv"):
        df.write.format(kind).save(f"{tmp_path}/{kind}")
        got = tables.read(spark, f"{tmp_path}/{kind}", kind, "k int, v int" if kind in ("json", "csv") else None)
        assert got.count() == 3
    with pytest.raises(ValueError):
        tables.read(spark, "x", "csv")
    with pytest.raises(ValueError):
        tables.load(spark, "x", "nothing")
    tables.write_reduced({"a": df}, f"{tmp_path}/out", partition_by={"a": ["k"]})
    assert spark.read.parquet(f"{tmp_path}/out/a").count() == 3
    assert tables.from_view(spark, "left_t").count() == 3


def _stream(spark, tmp_path, batches):
    for k, rows in enumerate(batches):
        spark.createDataFrame(rows, "u int, t int, v int").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    return spark.readStream.schema("u int, t int, v int").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")


BATCHES = [[(1, 1, 5), (2, 2, 9)], [(1, 2, 4), (1, 0, 7), (2, 3, 9)], [(1, 2, 6)]]


def test_stream_table_equals_batch(spark, tmp_path, scratch):
    qual = ProjectionQual((("u", "="), ("t", ">"), ("v", ">")))
    table = F.FrontierTable(scratch, qual)
    table.start(_stream(spark, tmp_path, BATCHES), f"{tmp_path}/cp").awaitTermination()
    assert table.batches == 3
    batch = inequality_projection(spark.read.parquet(f"{tmp_path}/in"), qual, scratch, name="batch")
    assert sorted(map(tuple, table.state.collect())) == sorted(map(tuple, batch.collect())) == [(1, 0, 7), (1, 2, 6), (2, 3, 9)]


def test_stream_state_and_extreme(spark, tmp_path, scratch):
    qual = ProjectionQual((("u", "="), ("t", ">"), ("v", ">")))
    latest = {}

    def take(df, k):
        rows = [tuple(r) for r in df.collect()]
        for u in {r[0] for r in rows}:
            latest[u] = sorted(r for r in rows if r[0] == u)

    stream = _stream(spark, tmp_path, BATCHES)
    F.streaming_frontier(stream, qual).writeStream.foreachBatch(take).outputMode("update").option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start().awaitTermination()
    assert latest == {1: [(1, 0, 7), (1, 2, 6)], 2: [(2, 3, 9)]}
    F.streaming_extreme(stream, ["u"], "v", "<").writeStream.format("memory").queryName("least").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    assert sorted(map(tuple, spark.table("least").collect())) == [(1, 4), (2, 9)]


def test_rejected_stream_rows_wait(spark, tmp_path, scratch):
    out = []
    static = spark.createDataFrame([(5,)], "w int")
    reduced = F.ReducedStream(static, [("v", "<", "w")], scratch, lambda df, k: out.extend(r.v for r in df.collect()))
    reduced.process(spark.createDataFrame([(1, 1, 4), (1, 1, 6)], "u int, t int, v int"), 0)
    assert out == [4]
    reduced.grow(spark.createDataFrame([(8,)], "w int"))
    reduced.process(spark.createDataFrame([(1, 1, 9)], "u int, t int, v int"), 1)
    assert out == [4, 6]
    assert [r.v for r in reduced.waiting.collect()] == [9]


def test_windows_sessions_and_bands_plan(spark, tmp_path):
    schema = "u int, ts timestamp, v int"
    (tmp_path / "none").mkdir()
    stream = spark.readStream.schema(schema).parquet(str(tmp_path / "none"))
    for df in (
        F.windowed_frontier(stream, "ts", "1 hour", ["u"], "v", ">", "10 minutes"),
        F.session_frontier(stream, "ts", "5 minutes", ["u"], "v", "<", "10 minutes"),
        F.band_join(stream, stream, ["u"], "ts", "1 day", "2 days"),
    ):
        assert df.isStreaming


def test_entry_contract_and_optional_operators(tmp_path):
    import __spark_entry__ as entry

    names, oracles = entry.queries(), entry.oracle_sql()
    assert set(oracles) <= set(names)
    code = (
        "import sys; sys.modules['ineqreduce.llm'] = None; sys.modules['ineqreduce.llm.registry'] = None\n"
        "sys.path.insert(0, '.')\n"
        "try:\n    import ineqreduce.workloads.registry as r\nexcept ImportError: raise SystemExit(3)\n"
        "assert len(r.QUERIES) > 80"
    )
    assert subprocess.run([sys.executable, "-c", code], cwd=ROOT).returncode == 0


def test_nothing_outside_names_the_optional_operators():
    for path in (ROOT / "ineqreduce").rglob("*.py"):
        if "llm" not in path.parts and path.is_file():
            assert "llm" not in re.findall(r"[A-Za-z_]+", path.read_text()), path


def test_registered_streams_merge_the_files_of_a_folder(spark, tmp_path):
    from ineqreduce.workloads.registry import QUERIES

    def at(day):
        return f"2024-01-0{day} 00:00:00"

    batches = [[(1, at(1), 5.0), (2, at(2), 9.0)], [(1, at(2), 4.0)], [(3, at(1), 1.0), (1, at(3), 2.0), (1, at(1), 3.0)]]
    for rows in batches:
        spark.createDataFrame(rows, "user_id long, ts string, value double").selectExpr("user_id", "to_timestamp(ts) AS ts", "value").coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
    want = sorted([(1, at(1), 5.0), (1, at(2), 4.0), (1, at(3), 2.0), (2, at(2), 9.0), (3, at(1), 1.0)])
    for name in ("w25_stream_state", "w25_stream_table"):
        assert sorted((r.user_id, str(r.ts), r.value) for r in QUERIES[name](spark, str(tmp_path)).collect()) == want
    assert sorted((r.user_id, r.value) for r in QUERIES["w25_stream_extreme"](spark, str(tmp_path)).collect()) == [(1, 5.0), (2, 9.0), (3, 1.0)]


def test_conditions_are_cut_at_outer_ands(spark):
    assert sqlapi.conditions("a.x BETWEEN 1 AND 5 and a.y < b.z AND c.n = 'x and y.z' and (a.q = 1 or a.r = 2 and a.s = 3)") == ["a.x BETWEEN 1 AND 5", "a.y < b.z", "c.n = 'x and y.z'", "(a.q = 1 or a.r = 2 and a.s = 3)"]
    spark.createDataFrame([(1, "p and q"), (7, "r")], "x int, n string").createOrReplaceTempView("cond_a")
    spark.createDataFrame([(3,), (5,)], "y int").createOrReplaceTempView("cond_b")
    q = sqlapi.parse_select(spark, "SELECT a.x FROM cond_a a, cond_b b WHERE a.x BETWEEN 1 AND 5 AND a.n = 'p and q' AND b.y > 1.5 AND a.x < b.y")
    assert len(q.clauses) == 1
    assert q.relations["a"].count() == 1
    assert q.relations["b"].count() == 2


# ---- streams that stop and go on ----


def _more(spark, tmp_path, rows, schema="u int, t int, v int", name="in"):
    spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/{name}")


def test_frontier_table_goes_on_after_a_restart(spark, tmp_path):
    from ineqreduce.sources.workspace import Scratch

    qual = ProjectionQual((("u", "="), ("t", ">"), ("v", ">")))
    stream = _stream(spark, tmp_path, BATCHES[:2])
    F.FrontierTable(Scratch(spark, "first"), qual, f"{tmp_path}/state").start(stream, f"{tmp_path}/cp").awaitTermination()
    _more(spark, tmp_path, BATCHES[2])
    later = F.FrontierTable(Scratch(spark, "second"), qual, f"{tmp_path}/state")  # another driver
    later.start(stream, f"{tmp_path}/cp").awaitTermination()
    assert later.batches == 1
    assert sorted(map(tuple, later.state.collect())) == [(1, 0, 7), (1, 2, 6), (2, 3, 9)]


def test_repeated_batches_change_nothing(spark, tmp_path, scratch):
    qual = ProjectionQual((("u", "="), ("t", ">"), ("v", ">")))
    table, out = F.FrontierTable(scratch, qual), []
    reduced = F.ReducedStream(spark.createDataFrame([(5,)], "w int"), [("v", "<", "w")], scratch, lambda df, k: out.append((k, sorted(r.v for r in df.collect()))))
    frames = [spark.createDataFrame(rows, "u int, t int, v int") for rows in BATCHES]
    for k in (0, 1, 1, 2, 2):
        table.merge(frames[k], k)
        reduced.process(frames[k], k)
    assert sorted(map(tuple, table.state.collect())) == [(1, 0, 7), (1, 2, 6), (2, 3, 9)]
    assert out == [(0, []), (1, [4]), (1, [4]), (2, []), (2, [])]
    assert sorted(r.v for r in reduced.waiting.collect()) == [5, 6, 7, 9, 9]


def test_waiting_rows_outlive_the_driver(spark, tmp_path):
    from ineqreduce.sources.workspace import Scratch

    out, static = [], spark.createDataFrame([(5,)], "w int")
    stream = _stream(spark, tmp_path, BATCHES[:2])

    def sink(df, k):
        out.extend(r.v for r in df.collect())

    F.ReducedStream(static, [("v", "<", "w")], Scratch(spark, "one"), sink, f"{tmp_path}/state").start(stream, f"{tmp_path}/cp").awaitTermination()
    assert out == [4]
    later = F.ReducedStream(static, [("v", "<", "w")], Scratch(spark, "two"), sink, f"{tmp_path}/state")
    later.grow(spark.createDataFrame([(8,)], "w int"))
    _more(spark, tmp_path, BATCHES[2])
    later.start(stream, f"{tmp_path}/cp").awaitTermination()
    assert sorted(out) == [4, 5, 6, 7]
    assert sorted(r.v for r in later.waiting.collect()) == [9, 9]


def test_latest_groups_goes_on(spark, tmp_path):
    from ineqreduce.sources.workspace import Scratch

    for k, rows in enumerate(([(1, 1), (2, 2)], [(2, 3), (None, 4)], [(1, 5)])):
        F.LatestGroups(Scratch(spark, "groups"), ["u"], f"{tmp_path}/state").merge(spark.createDataFrame(rows, "u int, v int"), k)
    got = F.LatestGroups(Scratch(spark, "groups"), ["u"], f"{tmp_path}/state").state
    assert sorted(map(tuple, got.collect()), key=str) == [(1, 5), (2, 3), (None, 4)]


def test_not_a_number_is_the_greatest_in_a_stream(spark, tmp_path, scratch):
    nan = float("nan")
    rows = [(1, 1.0, 5.0), (1, nan, 1.0), (1, None, 9.0), (1, 0.5, 2.0), (2, 3.0, nan)]
    _more(spark, tmp_path, rows[:2], "u int, t double, v double")
    _more(spark, tmp_path, rows[2:], "u int, t double, v double")
    stream = spark.readStream.schema("u int, t double, v double").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    qual = ProjectionQual((("u", "="), ("t", ">"), ("v", ">")))
    latest = F.LatestGroups(scratch, ["u"])
    latest.start(F.streaming_frontier(stream, qual), f"{tmp_path}/cp", "update").awaitTermination()
    batch = inequality_projection(spark.read.parquet(f"{tmp_path}/in"), qual, scratch, name="nan")
    assert sorted(str(r) for r in latest.state.select("u", "t", "v").collect()) == sorted(str(r) for r in batch.collect())
    assert batch.count() == 3


TIMED = "u int, ts timestamp, v int"


def _timed(spark, tmp_path, batches, name="in"):
    from datetime import datetime

    for rows in batches:
        _more(spark, tmp_path, [(u, datetime(2024, 1, 1, *at), v) for u, at, v in rows], TIMED, name)
    return spark.readStream.schema(TIMED).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/{name}")


def _run(df, tmp_path, name):
    query = df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", f"{tmp_path}/cp-{name}").trigger(availableNow=True).start()
    query.awaitTermination()
    return query, df.sparkSession.table(name)


EVENTS = [[(1, (10, 0), 5), (1, (10, 30), 7), (2, (10, 40), 1)], [(1, (13, 0), 9)], [(2, (13, 1), 4)], [(1, (10, 5), 99)], [(2, (20, 0), 3)], [(2, (23, 0), 1)]]


def test_windows_and_late_rows(spark, tmp_path):
    query, table = _run(F.windowed_frontier(_timed(spark, tmp_path, EVENTS), "ts", "1 hour", ["u"], "v", ">", "10 minutes"), tmp_path, "windows")
    assert sorted((r.window.start.hour, r.u, r.v) for r in table.collect()) == [(10, 1, 7), (10, 2, 1), (13, 1, 9), (13, 2, 4), (20, 2, 3)]
    assert F.late_rows(query) == 1
    _, table = _run(F.windowed_frontier(_timed(spark, tmp_path, [], "in"), "ts", "1 hour", ["u"], "v", "<", "10 minutes", "30 minutes"), tmp_path, "slides")
    assert (9, 30, 1, 5) in {(r.window.start.hour, r.window.start.minute, r.u, r.v) for r in table.collect()}


def test_sessions(spark, tmp_path):
    rows = [[(1, (10, 0), 5), (1, (10, 4), 3), (2, (10, 1), 8)], [(1, (10, 20), 4)], [(1, (12, 0), 1)], [(2, (20, 0), 3)]]
    _, table = _run(F.session_frontier(_timed(spark, tmp_path, rows), "ts", "10 minutes", ["u"], "v", "<", "10 minutes"), tmp_path, "sessions")
    got = sorted((r.u, r.session.start.hour, r.session.start.minute, r.session.end.minute, r.v) for r in table.collect())
    assert got == [(1, 10, 0, 14, 3), (1, 10, 20, 30, 4), (1, 12, 0, 10, 1), (2, 10, 1, 11, 8)]


def test_bands_against_a_batch_join(spark, tmp_path):
    left = [(1, (10, 0), 1), (1, (11, 0), 2), (2, (10, 0), 3)]
    right = [(1, (10, 30), 10), (1, (11, 0), 20), (1, (12, 1), 30), (2, (9, 0), 40), (2, (10, 59), 50)]
    a, b = _timed(spark, tmp_path, [left], "a"), _timed(spark, tmp_path, [right[:2], right[2:]], "b")
    _, table = _run(F.band_join(a, b, ["u"], "ts", "1 hour", "3 hours").selectExpr("a.v AS x", "b.v AS y"), tmp_path, "bands")
    minutes = lambda at: 60 * at[0] + at[1]
    want = sorted((x, y) for u, s, x in left for w, t, y in right if u == w and 0 < minutes(t) - minutes(s) < 60)
    assert sorted((r.x, r.y) for r in table.collect()) == want


def test_a_cluster_needs_a_shared_folder(monkeypatch):
    from types import SimpleNamespace

    from ineqreduce.sources import workspace

    conf = SimpleNamespace(get=lambda *a: None)

    def session(master):
        return SimpleNamespace(conf=conf, sparkContext=SimpleNamespace(master=master, applicationId=f"app-{master}", getConf=lambda: conf))

    with pytest.raises(ValueError):
        workspace.shared_dir(session("spark://host:7077"))
    with pytest.raises(ValueError):
        workspace.shared_dir(session("local-cluster[2,1,1024]"))
    assert workspace.shared_dir(session("local[4]")) == workspace.shared_dir(session("local[4]"))


@pytest.mark.parametrize("name, tables", [
    ("classes_and_programs", {"region", "nation", "customer", "orders", "lineitem", "supplier", "part", "events"}), ("explain_table_function", {"events"}), ("explain_w11", {"customer", "orders", "lineitem", "supplier", "part"}),
    ("explain_w22", {"customer", "supplier", "part"}), ("w22_c", {"customer"}), ("w22_p", {"part"}), ("w22_s", {"supplier"}),
])
def test_query_reads_given_tables(spark, name, tables):
    from ineqreduce.workloads.registry import QUERIES

    got = QUERIES[name](spark, "/root/testdata/sf0.001")
    assert {f.rsplit("/", 1)[1].removesuffix(".parquet") for f in got.inputFiles()} == tables
    assert not got.isEmpty()
