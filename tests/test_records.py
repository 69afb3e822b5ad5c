"""Stores of records: what is read and moved, and that nothing is lost by it."""

import pytest
from pyspark.sql import functions as F

from treeseq import functions as fn
from treeseq.operators import sequences
from treeseq.plans.compiler import run
from treeseq.schema import NODE_COLUMNS, Options, facts
from treeseq.sources import encode, store


@pytest.mark.parametrize("carrier", ["market", "accounts"])
def test_a_store_of_records_holds_the_encoded_nodes(spark, sf, carrier):
    live = store.live(spark, sf, carrier)
    made = encode.CARRIERS[carrier](spark, sf)
    assert live.persistent.columns == list(NODE_COLUMNS)
    assert live.persistent.exceptAll(made).isEmpty() and made.exceptAll(live.persistent).isEmpty()
    owner = F.coalesce(F.col("up"), F.col("prop"))
    up = live.persistent.select(F.col("pre").alias("parent"), F.col("prop").alias("up"))
    told = live.wide.where("kind = 'text'").join(up, "parent")
    assert told.where(owner != F.col("owner")).isEmpty()


def test_look_ups_read_the_named_elements_only(spark, sf):
    """Rows below an order's fields are not read, nor joined, to find an order again."""
    live = store.live(spark, sf, "market")
    orders, _ = run(spark, "doc('m')/orders/order", live)
    part, what = live.parts(True)[0], facts(orders)
    assert part.named(what.span, what.names).count() == spark.read.parquet(f"{sf}/orders.parquet").count()
    assert what.once


def test_texts_of_leaves_are_those_of_every_way(spark, sf):
    live = store.live(spark, sf, "market")
    for text in ("doc('m')/orders/order/line/qty", "(doc('m')/parts/part/name, doc('m')//supplier/name, doc('m')//region)"):
        values = [sorted(r.val for r in fn.atomise(*run(spark, text, live, o), o).collect()) for o in (Options(), Options(path="stepwise"))]
        assert values[0] == values[1] and len(values[0]) > 5


def test_a_constant_compares_item_by_item_as_a_sequence_of_one(spark):
    values = ["", "1", "01", "1.0", "2", "-3", "a", "b", "B", "NaN", "1e1"]
    rows = [(i, 1, None, v) for i, v in enumerate(values)] + [(100, p, None, v) for p, v in ((1, "1"), (2, "a"))] + [(101, p, None, "1.0") for p in (1, 2)]
    q = spark.createDataFrame(rows, "iter long, pos long, pre long, val string")
    for const in ("1", "a", "", "2.0"):
        one = q.select("iter").distinct().select("iter", F.lit(1).alias("pos"), F.lit(None).cast("long").alias("pre"), F.lit(const).alias("val"))
        for op in ("=", "!=", "<", "<=", ">", ">="):
            got = sorted(r.iter for r in sequences.against(q, op, const).collect())
            assert got == sorted(r.iter for r in sequences.general(q, one, op).collect()), (op, const)


BY_ORDER = ["cmp_equal", "cmp_ne", "cmp_order", "ebv_loop", "elem_empty", "external_variable", "external_variables", "fn_aggregates", "fn_arith", "fn_dates", "fn_distinct_values", "fn_numbers"]


@pytest.mark.parametrize("name", BY_ORDER)
def test_jobs_on_orders_have_every_order_and_equal_their_sql(spark, sf, name):
    import duckdb

    import __spark_entry__ as entry

    db = duckdb.connect()
    db.execute(f"CREATE VIEW orders AS SELECT * FROM '{sf}/orders.parquet'")
    want = db.execute(entry.oracle_sql()[name])
    columns = [d[0] for d in want.description]
    got = [tuple(r) for r in entry.queries()[name](spark, sf).select(*columns).collect()]
    assert sorted(got) == sorted(want.fetchall())
    assert len({r[0] for r in got}) == db.execute("SELECT count(*) FROM orders").fetchone()[0]
