"""Workloads read whole tables: no relation is thinned out by its keys."""

import duckdb
import pytest

from ineqreduce.workloads.definitions import WORKLOADS
from ineqreduce.workloads.registry import ORACLES, QUERIES


@pytest.mark.parametrize("name, kept", [("w06", "TRUE"), ("w07", "l_quantity <= 6 * l_linenumber")])
def test_lineitem_is_whole(name, kept):
    con = duckdb.connect()
    con.execute("CREATE VIEW lineitem AS SELECT range AS l_orderkey, range % 7 + 1 AS l_linenumber, range % 50 AS l_quantity, 10.0 * range AS l_extendedprice FROM range(1000)")
    got = con.execute(f"SELECT l_orderkey FROM ({WORKLOADS[name].sources['l'].sql()}) ORDER BY 1").fetchall()
    assert got == con.execute(f"SELECT l_orderkey FROM lineitem WHERE {kept} ORDER BY 1").fetchall()


@pytest.mark.parametrize("customers", ["range(40)", "range(0)"])
def test_the_plain_plan_leaves_out_what_lies_beyond_all_customers(spark, tmp_path, customers):
    """The rows stay those of the SQL; orders beyond every customer's reach are not compared with each of them."""
    con = duckdb.connect()
    con.execute("CREATE TABLE orders AS SELECT range AS o_orderkey, range % 50 AS o_custkey, CASE WHEN range % 9 = 0 THEN NULL WHEN range % 11 = 0 THEN 'NaN'::DOUBLE ELSE 37.0 * range END AS o_totalprice FROM range(300)")
    con.execute(f"CREATE TABLE customer AS SELECT range + 3 AS c_custkey, CASE WHEN range % 7 = 0 THEN NULL ELSE 10.0 * range END AS c_acctbal FROM {customers}")
    for t in ("orders", "customer"):
        con.execute(f"COPY {t} TO '{tmp_path}/{t}.parquet'")
    got = QUERIES["w26_o_plain_exists"](spark, str(tmp_path))
    assert {r.o_orderkey for r in got.collect()} == {k for k, *_ in con.execute(ORACLES["w26_o_plain_exists"]).fetchall()}
    if customers != "range(0)":
        assert got._jdf.queryExecution().optimizedPlan().toString().split("LeftSemi")[1].split("Relation")[0].count("scalar-subquery") == 2
