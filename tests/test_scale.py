"""Rows that large tables would multiply: nodes that many iterations reach, results that look small on disk."""

import duckdb
import pytest
from pyspark.sql import functions as F
from test_construct import no_broadcast, shuffled_rows  # noqa: F401

import __spark_entry__ as entry
from treeseq.operators import rangejoin

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")


@pytest.fixture
def one_nation(spark, sf, tmp_path):
    """All customers, 20 times, and all suppliers, 50 times, in one nation."""
    for t in TABLES:
        rows = spark.read.parquet(f"{sf}/{t}.parquet")
        for name, key, nation, times in (("customer", "c_custkey", "c_nationkey", 20), ("supplier", "s_suppkey", "s_nationkey", 50)):
            if t == name:
                rows = rows.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).withColumns({key: F.col(key) + 100_000 * F.col("k"), nation: F.lit(7).cast(rows.schema[nation].dataType)}).drop("k")
        rows.write.parquet(f"{tmp_path}/{t}.parquet")
    return str(tmp_path)


def test_nodes_that_iterations_share_are_tested_once(spark, one_nation, no_broadcast):  # noqa: F811
    """Suppliers x customers of a nation would be rows of the test; nodes are looked up once instead."""
    db = duckdb.connect()
    for t in ("customer", "supplier"):
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{one_nation}/{t}.parquet/*.parquet'")
    pairs = db.execute("SELECT (SELECT count(*) FROM customer) * (SELECT count(*) FROM supplier)").fetchone()[0]
    got = []
    rows = shuffled_rows(spark, lambda: got.extend(r.s_suppkey for r in entry.queries()["cmp_eq_join"](spark, one_nation).collect()))
    assert sorted(got) == sorted(r[0] for r in db.execute(entry.oracle_sql()["cmp_eq_join"]).fetchall()) and len(got) > 400
    assert pairs > 1_000_000 and rows < pairs / 2, (rows, pairs)


@pytest.mark.parametrize("test", ["../name = 'ASIA'", "../nation/name != 'CHINA'", "../nation[2]/name < 'F'", "ancestor::region/name = 'AFRICA'", ".. = 'none'", "../../region/nation/../name >= 'MIDDLE'"])
def test_tests_by_node_are_those_by_iteration(spark, sf, test):
    """As without shared domains, where every iteration has its own rows."""
    from treeseq.plans.compiler import run
    from treeseq.schema import Options
    from treeseq.sources import store

    live = store.live(spark, sf, "market")
    text = f"for $n in doc('m')/regions/region/nation where $n/{test} return string($n/name)"
    by_node, by_iteration = (sorted(r.val for r in run(spark, text, live, o)[0].collect()) for o in (Options(), Options(share=False)))
    assert by_node == by_iteration


def test_many_made_nodes_are_not_broadcast(spark, sf, monkeypatch):
    """Ranks as differences take next to no room on disk, by which Spark would choose."""
    monkeypatch.setattr(rangejoin, "BROADCAST_ROWS", 1_000)
    made = entry.queries()["elem_empty"](spark, sf)
    plan = made._jdf.queryExecution().executedPlan().toString()
    joins = [line for line in plan.splitlines() if "Join [frag#" in line or "Join [c_pre#" in line]
    assert len(joins) == 2 and all("SortMergeJoin" in line for line in joins), joins
    assert {r.xml for r in made.collect()} == {"<a/>"}


def test_three_loops_keep_their_order(spark, sf):
    """Each line at its place: customers by region, nation and key, then orders, then lines; ordered by no one-task window."""
    db = duckdb.connect()
    for t in TABLES:
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got = entry.queries()["lift_depth3"](spark, sf)
    assert "Window [row_number()" not in got._jdf.queryExecution().executedPlan().toString()
    rows = sorted((r.pos, r.val) for r in got.collect())
    by_rows = db.execute("SELECT c_custkey, o_orderkey, CAST(CAST(l_quantity AS DECIMAL(18,2)) AS VARCHAR) FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey ORDER BY n_regionkey, n_nationkey, c_custkey, o_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice")
    assert [v.split(":")[:2] for _, v in rows] == [[str(c), str(o)] for c, o, _ in by_rows.fetchall()]
    assert rows == sorted(db.execute(entry.oracle_sql()["lift_depth3"]).fetchall()) and [p for p, _ in rows] == list(range(1, len(rows) + 1))
