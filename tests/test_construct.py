"""Constructors: what they move and leave behind, and that copies stay whole."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from treeseq.operators import construct, paths, rangejoin
from treeseq.plans.compiler import each, evaluate, run
from treeseq.schema import Options, facts
from treeseq.session import PLACES
from treeseq.sources import store


def shuffled_rows(spark, make) -> int:
    """Rows that the stages of a call write to shuffles."""
    jvm, status = spark.sparkContext._jvm, spark.sparkContext._jsc.sc().statusStore()
    none = spark.sparkContext._gateway.new_array(jvm.double, 0)

    def stages():
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        found = status.stageList(None, False, False, none, jvm.java.util.ArrayList())
        return {(s.stageId(), s.attemptId()): s.shuffleWriteRecords() for s in (found.apply(i) for i in range(found.size()))}

    before = stages()
    make()
    return sum(n for k, n in stages().items() if k not in before)


@pytest.fixture
def no_broadcast(spark, monkeypatch):
    """As on large tables, where items are too many for a broadcast."""
    monkeypatch.setattr(rangejoin, "BROADCAST_ROWS", 0)
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)


def test_a_copied_node_is_moved_once(spark, sf, no_broadcast):
    orders, live = run(spark, "doc('m')/orders/order", store.live(spark, sf, "market"))
    c = each(orders, live, "o")
    after, since = [], len(PLACES)
    rows = shuffled_rows(spark, lambda: after.append(evaluate("element o { $o/line, $o/date }", c)))
    made = after[0][1].deltas[-1].count()
    assert made > 70_000
    assert rows < 2.2 * made, (rows, made)  # each node, and each of its items (one of 13) a few times
    left = [p.rsplit("/", 1)[-1].split("-")[0] for p in PLACES[since:] if spark._jvm.java.io.File(p.removeprefix("file://")).exists()]
    assert "items" not in left and "delta" in left


def test_steps_from_new_roots_move_nodes_once(spark, sf, no_broadcast):
    accounts, live = run(spark, "doc('a')", store.live(spark, sf, "accounts"))
    built, after = evaluate("element entry { element label { $a/name/text() }, $a/order }", each(accounts, live, "a"))
    assert facts(built).tops
    made = after.deltas[-1].count()
    below = paths.step(built, "descendant-or-self", "node()", after, Options())
    rows = shuffled_rows(spark, lambda: below.groupBy("iter").count().write.format("noop").mode("overwrite").save())
    assert rows < 1.5 * made, (rows, made)


@pytest.mark.parametrize("name", ["elem_copy", "measure_slack", "elem_split_on", "elem_split_off"])
def test_copies_without_broadcasts_equal_their_sql(spark, sf, name, no_broadcast):
    db = duckdb.connect()
    for t in ("customer", "orders", "lineitem"):
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = db.execute(entry.oracle_sql()[name])
    got = entry.queries()[name](spark, sf).select(*(d[0] for d in want.description))
    assert sorted(map(tuple, got.collect())) == sorted(want.fetchall())


def test_wide_items_twice_and_atoms_between(spark, sf):
    """Subtrees above the block width, the same node twice, runs of atoms: as the reader of the store has them."""
    live = store.live(spark, sf, "market")
    q, after = run(spark, "let $n := doc('m')/regions/region[name='ASIA'] return element w { 1, 2, $n, 'x', $n, $n/name, 'y', 'z' }", live)
    wide = live.persistent.where("kind = 'elem' AND prop = 'region' AND level = 2").select("pre", "size")
    name = live.persistent.where("kind = 'text' AND prop = 'ASIA'").select((F.col("parent")).alias("leaf")).join(live.persistent, F.col("leaf") == F.col("pre")).select(F.col("parent").alias("pre"))
    size = wide.join(name, "pre").first().size
    assert size > 64
    delta = after.deltas[-1]
    assert delta.count() == 1 + 2 * (size + 1) + 2 + 3
    texts = [r.prop for r in delta.where("kind = 'text' AND level = 1").orderBy("pre").collect()]
    assert texts == ["1 2", "x", "y z"]
    assert delta.groupBy("pre").count().where("count > 1").isEmpty()
    assert delta.where("level > 0").join(delta.select(F.col("pre").alias("up"), F.col("level").alias("above")), F.col("parent") == F.col("up")).where("level = above + 1").count() == delta.count() - 1


def shuffled_by_stage(spark, make) -> int:
    """The most rows that one stage of a call writes to its shuffle."""
    jvm, status = spark.sparkContext._jvm, spark.sparkContext._jsc.sc().statusStore()
    none = spark.sparkContext._gateway.new_array(jvm.double, 0)

    def stages():
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        found = status.stageList(None, False, False, none, jvm.java.util.ArrayList())
        return {(s.stageId(), s.attemptId()): s.shuffleWriteRecords() for s in (found.apply(i) for i in range(found.size()))}

    before = stages()
    make()
    return max(n for k, n in stages().items() if k not in before)


@pytest.mark.parametrize("sizes", ["slot", "exact"])
def test_many_copies_are_moved_a_slice_at_a_time(spark, sf, no_broadcast, monkeypatch, sizes):
    """More than a slice holds: the same nodes, and no stage moves more than about a slice of them."""
    options = Options(sizes=sizes)
    orders, live = run(spark, "doc('m')/orders/order", store.live(spark, sf, "market"))
    make = lambda: evaluate("element o { $o/line, 'x', $o/date }", each(orders, live, "o", options))[1].deltas[-1]
    whole = sorted(map(tuple, make().collect()))
    monkeypatch.setattr(construct, "SLICE", 15_000)
    out = []
    most = shuffled_by_stage(spark, lambda: out.append(make()))
    assert sorted(map(tuple, out[0].collect())) == whole
    assert len(whole) > 70_000 and most < 20_000, most


def test_wide_copies_in_slices(spark, sf, no_broadcast, monkeypatch):
    """Subtrees above the block width that cross the slices' ends."""
    accounts, live = run(spark, "doc('a')", store.live(spark, sf, "accounts"))
    make = lambda: evaluate("element entry { $a, $a/order }", each(accounts, live, "a"))[1].deltas[-1]
    whole = sorted(map(tuple, make().collect()))
    monkeypatch.setattr(construct, "SLICE", 6_000)
    assert sorted(map(tuple, make().collect())) == whole and len(whole) > 50_000


def test_slack_leaves_no_nodes_of_its_settings(spark, sf):
    since = len(PLACES)
    rows = entry.queries()["measure_slack"](spark, sf)
    left = [p.rsplit("/", 1)[-1].split("-")[0] for p in PLACES[since:] if spark._jvm.java.io.File(p.removeprefix("file://")).exists()]
    assert not {"delta", "numbered", "domain"} & set(left)
    assert rows.count() == 2
