"""The text back end against the plans, and the same text in another SQL engine."""

import duckdb
import pytest

from treeseq.plans.compiler import run
from treeseq.plans.sqltext import keys_sql, quoted, to_sql
from treeseq.sources import store

TALKS = [
    "(1, 'x', \"it's\", 2.5)",
    "for $x in (1, 2, 3) return (10, $x)",
    "for $x in (1, 2), $y in (10, 20) return ($x, $y)",
    "for $x in (1, 2) return ($x, for $y in (10, 20) return ($x, $y))",
    "let $a := (1, 2) return (count($a), sum($a), $a)",
    "for $x at $i in ('b', 'c', 'a') return ($i, $x)",
    "for $x in ('b', 'c', 'a') order by $x descending return $x",
    "for $x in (3, 10, 'a', 2) order by $x return $x",
    "for $x in (1, 2, 3) return if ($x >= 2) then ($x, 'big') else 'small'",
    "for $x in (1, 2, 3) where $x != 2 return $x * 1.5 - 1",
    "for $x in (7, 8) return ($x div 2, $x mod 4, $x div 0)",
    "some $x in (1, 2) satisfies $x = 2.0, every $x in (1, 2) satisfies $x < 2, not((1, 2) = 3), empty(())",
    "for $t in doc('t') return count($t/turn)",
    "for $t in doc('t') return $t/turn[2]/role/text()",
    "for $t in doc('t') return $t/turn[last()]/role",
    "for $t in doc('t') return string($t/turn[1])",
    "for $t in doc('t') return count($t//text[. = ''])",
    "doc('t')/turn[role = 'assistant'][1]/text/text()",
    "count(doc('t')/turn[role/text() = 'user'])",
    "doc('t')/turn[1]/following-sibling::turn[1]/role/text()",
    "count(doc('t')//role/ancestor::talk)",
    "count(doc('t')/turn[1]/following::role), count(doc('t')/turn[3]/preceding::text())",
    "count(doc('t')//role | doc('t')//text)",
    "for $t in doc('t') where some $u in $t/turn satisfies $u/role = 'system' return count($t/turn)",
    "for $r in doc('t')/turn[1]/role order by string($r) return ($r/.., string($r))",
    "(1, 2, 3, 4)[position() > 1][2]",
]


@pytest.fixture(scope="module")
def talks(spark, sf, tmp_path_factory):
    live = store.live(spark, sf, "talks")
    live.persistent.createOrReplaceTempView("talk_nodes")
    con = duckdb.connect()
    con.register("talk_nodes", live.persistent.toPandas())
    return live, con


@pytest.mark.parametrize("text", TALKS)
def test_text_gives_the_plans_answers(spark, talks, text):
    live, con = talks
    got = [(r.pre, r.val) for r in spark.sql(to_sql(text, nodes="talk_nodes")).orderBy("pos").collect()]
    plan, after = run(spark, text, live)
    assert got == [(r.pre, r.val) for r in plan.orderBy("pos").collect()]
    other = con.execute(to_sql(text, "duckdb", "talk_nodes") + " ORDER BY pos").fetchall()
    assert got == [(p, v) for _, p, v in other]


def test_literals_and_refusals():
    assert quoted("a'b\\") == "('a' || chr(39) || 'b' || chr(92))" and quoted("") == "''"
    for text in ("element a { 1 }", "tokenize('a b', ' ')"):
        with pytest.raises(NotImplementedError):
            to_sql(text)
    with pytest.raises(NameError):
        to_sql("$x")


def test_keys_need_no_global_order(spark, talks):
    plan = spark.sql(keys_sql("for $t in doc('t') return $t/turn/role", nodes="talk_nodes"))
    assert "SinglePartition" not in plan._jdf.queryExecution().executedPlan().toString()
