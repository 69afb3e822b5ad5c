"""Registered queries against their SQL on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ["enc_market_stats", "enc_market_pre", "enc_accounts_size", "enc_pages_tags", "ax_following", "ax_preceding_sibling", "ax_attribute", "path_join_dyadic", "path_following_nav", "w06_by_region", "w07_prose_pages", "w13_orders", "elem_slot_size", "dup_values_kept", "map_struct", "map_twopass", "nearest_user_turn", "base_navigate", "base_interval_views", "acts_session", "acts_sliding", "acts_positions", "stream_shred", "udf_call", "udtf_shred", "json_members", "fn_string_value", "pred_position"]


@pytest.fixture(scope="module")
def db(sf):
    c = duckdb.connect()
    for t in TABLES:
        p = f"{sf}/{t}.parquet"
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_sql(spark, sf, db, name):
    got = entry.queries()[name](spark, sf)
    want = db.execute(entry.oracle_sql()[name])
    columns = [d[0] for d in want.description]
    assert sorted(columns) == sorted(got.columns)
    pick = lambda rows, names: sorted(repr(tuple(r[names.index(c)] for c in sorted(columns))) for r in rows)
    assert pick([tuple(r) for r in got.collect()], got.columns) == pick(want.fetchall(), columns)


def test_entry_runs(spark):
    assert entry.entry(spark).count() == 5


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_value_join_has_every_customer(spark, sf, db):
    got = sorted(r.val for r in entry.queries()["join_cust_nation"](spark, sf).collect())
    assert got == sorted(r[0] for r in db.execute(entry.oracle_sql()["join_cust_nation"]).fetchall())
    assert len(got) == db.execute("SELECT count(*) FROM customer").fetchone()[0]
