"""Registered queries on sequences, scopes, conditions, order, functions and value joins."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .. import functions as fn
from ..operators import scope, sequences, serialize
from ..plans.compiler import Context, each, evaluate, run, to_rows
from ..schema import NO_OPTIMISATION, NODE, Live, Options, atoms, known, seq
from ..sources import encode, store
from . import tree

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql, name=None):
    def put(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return put


def listed(q):
    """(pos, val) of a top-level sequence."""
    w = Window.partitionBy("iter").orderBy("pos")
    return q.select(F.row_number().over(w).cast("long").alias("pos"), "val")


def listed_long(q):
    """The same of a long one: places by a range sort over the leaves of structural positions, in their order."""
    leaves = [("pos", q.schema["pos"].dataType)]
    while any(hasattr(t, "fields") for _, t in leaves):
        leaves = [one for name, t in leaves for one in ([(f"{name}.{f.name}", f.dataType) for f in t.fields] if hasattr(t, "fields") else [(name, t)])]
    keys = [f"_k{i}" for i in range(len(leaves))]
    rows = q.select(*(F.col(name).alias(k) for (name, _), k in zip(leaves, keys, strict=True)), "val")
    return fn.numbering.dense(rows, keys, "twopass", "_n").select((F.col("_n") + 1).alias("pos"), "val")


def values(*vs) -> str:
    if not vs:
        return "SELECT CAST(0 AS BIGINT) AS pos, '' AS val WHERE false"
    return "SELECT CAST(pos AS BIGINT) AS pos, CAST(val AS VARCHAR) AS val FROM (VALUES " + ", ".join(f"({i + 1}, '{v}')" for i, v in enumerate(vs)) + ") t(pos, val)"


def literal(name, text, *expected, options=Options()):
    query(values(*expected), name)(lambda spark, sf_dir: listed(run(spark, text, None, options)[0]))


PAIR, NESTED = "for $v in (1, 2, 3) return (10, $v)", "for $a in (1, 2) return ($a, for $b in (10, 20) return ($a, $b))"
PAIRS, NESTS = (10, 1, 10, 2, 10, 3), (1, 1, 10, 1, 20, 2, 2, 10, 2, 20)
literal("seq_literal", "(1.0, 'x', 'y', 2)", "1.0", "x", "y", 2)
literal("seq_concat_rank", "((1, 2), ('a', 'b', 'c'), 3)", 1, 2, "a", "b", "c", 3)
literal("seq_concat_arith", "((1, 2), ('a', 'b', 'c'), 3)", 1, 2, "a", "b", "c", 3, options=NO_OPTIMISATION)
literal("seq_empty_left", "((), 5, (), 6)", 5, 6)
literal("seq_empty_left_arith", "((), 5, (), 6)", 5, 6, options=NO_OPTIMISATION)
literal("seq_position", "(10, 20, 30)[2]", 20)
literal("seq_last", "(10, 20, 30)[last()]", 30)
literal("seq_reverse", "reverse((1, 2, 3))", 3, 2, 1)
literal("seq_subsequence", "subsequence((1, 2, 3, 4, 5), 2, 3)", 2, 3, 4)
literal("seq_edit", "(remove((1, 2, 3), 2), insert-before((7, 8), 2, ('a', 'b')), head((5, 6)), tail((5, 6, 7)))", 1, 3, 7, "a", "b", 8, 5, 6, 7)
literal("seq_index_of", "index-of(('a', 'b', 'a', '1.0'), 'a')", 1, 3)
literal("seq_singleton_is_item", "for $x in 7 return ($x, (7))", 7, 7)
literal("lift_const", "for $i in 1 to 3 return 'k'", "k", "k", "k")
literal("lift_pair_loop", PAIR, *PAIRS)
literal("lift_nested", NESTED, *NESTS)
literal("lift_siblings", "(for $a in (1, 2) return $a, for $b in (3, 4) return $b)", 1, 2, 3, 4)
literal("let_reuse", "let $x := (1, 2) return ($x, for $y in $x return ($y, $x))", 1, 2, 1, 1, 2, 2, 1, 2)
literal("free_var_two_levels", "for $a in (1, 2) return for $b in (3, 4) return for $c in (5, 6) return $a * 100 + $b * 10 + $c", 135, 136, 145, 146, 235, 236, 245, 246)
literal("for_at", "for $x at $p in ('a', 'b', 'c') where $p != 2 return ($p, $x)", 1, "a", 3, "c")
literal("order_by_value", "for $x in (3, 10, 2, 'z', 1) order by $x descending return $x", "10", "3", "2", "1", "z")
literal("if_basic", "for $i in 1 to 4 return if ($i mod 2 = 0) then ('even', $i) else 'odd'", "odd", "even", 2, "odd", "even", 4)
literal("if_empty_branch", "for $i in 1 to 3 return if ($i = 2) then () else $i", 1, 3)
literal("where_literal", "for $i in 1 to 6 where $i > 2 and not($i = 5) return $i", 3, 4, 6)
literal("quant_literal", "(some $x in () satisfies true(), every $x in () satisfies false(), some $x in (1, 2) satisfies $x = 2, every $x in (1, 2) satisfies $x = 2)", "false", "true", "true", "false")
literal("node_is", "let $a := element a {}, $b := element a {} return ($a is $a, $a is $b, $a << $b, $a >> $b)", "true", "false", "true", "false")
literal("set_ops", "let $a := element a {}, $b := element b {}, $c := element c {} return (count(($a, $b) | ($b, $c)), count(($a, $b) intersect ($b, $c)), count(($a, $b) except ($b, $c)))", 3, 1, 1)
literal("doc_order_union", "let $a := element a {}, $b := element b {} return (for $n in ($b, $a) return name($n), for $n in ($b | $a) return name($n))", "b", "a", "a", "b")
literal("fn_text", "(upper-case('ab'), string-length('abc'), normalize-space('  a   b '), concat('a', 'b', 'c'), substring('hello', 2, 3), contains('abc', 'bc'), starts-with('abc', 'b'), replace('banana', 'an', 'x'), string-join(('a', 'b'), '-'), matches('abc', '^a.c$'))", "AB", 3, "a b", "abc", "ell", "true", "false", "bxxa", "a-b", "true")
literal("fn_range", "(2 to 5, 3 to 2)", 2, 3, 4, 5)
literal("fn_tokenize", "tokenize('a,b,,c', ',')", "a", "b", "c")


# ---- an iteration an order: its key $k, customer $c, status $s and day $d are given from outside ----


def order_scope(spark, sf_dir):
    rows = encode.table(spark, sf_dir, "orders").withColumn("iter", F.col("o_orderkey"))
    given = {"k": F.col("o_orderkey"), "c": F.col("o_custkey"), "s": F.col("o_orderstatus"), "d": encode.day("o_orderdate")}
    env = {name: known(atoms(rows, value), scope.NO_NODES) for name, value in given.items()}
    return Context(env, rows.select("iter"), Live(spark.createDataFrame([], NODE)), Options(), False)


def by_order(name, text, *expected):
    """expected: in SQL, an item each; null where there is none."""
    items = " UNION ALL ".join(f"SELECT o_orderkey, {i} AS p, CAST({v} AS VARCHAR) AS val FROM orders" for i, v in enumerate(expected))
    sql = f"SELECT o_orderkey, CAST(row_number() OVER (PARTITION BY o_orderkey ORDER BY p) AS BIGINT) AS pos, val FROM ({items}) WHERE val IS NOT NULL"
    query(sql, name)(lambda spark, sf_dir: fn.numbering.ranked(evaluate(text, order_scope(spark, sf_dir))[0]).select(F.col("iter").alias("o_orderkey"), "pos", "val"))


K, C = "o_orderkey", "o_custkey"
HALF = "({0}) // 2 || CASE WHEN ({0}) % 2 = 0 THEN '' ELSE '.5' END"
by_order("ebv_loop", "for $x in ('', $s, 0, $k) return if ($x) then 'yes' else 'no'", "'no'", "'yes'", "'no'", f"CASE WHEN {K} = 0 THEN 'no' ELSE 'yes' END")
by_order("cmp_ne", "(($k, $c) != ($k, $c), $k != $k, () != $k, ($k, $k) != $k, concat($k, '.0') != $k)", f"{K} <> {C}", *["false"] * 4)
by_order("cmp_order", "(($k, $c) < $c, $c < $k, $k > 10, $s >= 'O', () < $k)", f"{K} < {C}", f"{C} < {K}", f"{K} > 10", "o_orderstatus >= 'O'", "false")
by_order("cmp_equal", "(($k, 3) = ($c, 7), concat('0', $k) = $k, $s = 'O')", f"{K} = {C} OR {K} = 7 OR {C} = 3", "true", "o_orderstatus = 'O'")
by_order("fn_arith", "($k + $c, $k - $c, $k * 6, $k div 2, $k mod 4, -$c, 1.5 + $k)", f"{K} + {C}", f"{K} - {C}", f"{K} * 6", HALF.format(K), f"{K} % 4", f"-{C}", f"{K} + 1 || '.5'")
by_order("fn_numbers", "(round($k div 2), floor($k div 2), ceiling($k div 2), abs(-$k), number(concat($k, '.50')), number($s))", f"({K} + 1) // 2", f"{K} // 2", f"({K} + 1) // 2", K, f"{K} || '.5'", "'NaN'")
by_order("fn_dates", "(year-from-date($d), month-from-date($d), days-between('1992-01-01', $d))", "year(o_orderdate)", "month(o_orderdate)", "date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))")
by_order("fn_aggregates", "(sum(($k, $c, 3.5)), avg(($k, $c)), min(($k, 10, $c)), max(($k, 10, $c)), count(()), sum(()))", f"{K} + {C} + 3 || '.5'", HALF.format(f"{K} + {C}"), f"least({K}, {C}, 10)", f"greatest({K}, {C}, 10)", "0", "0")
by_order("fn_distinct_values", "distinct-values(($k, concat($k, '.0'), $s, $c, $s))", K, "o_orderstatus", f"CASE WHEN {C} <> {K} THEN {C} END")
by_order("external_variable", "$k", K)
by_order("external_variables", "let $x := ($k, $c) return ($x, for $v in $x return $v * 2)", K, C, f"{K} * 2", f"{C} * 2")


@query("SELECT o_orderkey AS iter, '<a/>' AS xml FROM orders")
def elem_empty(spark, sf_dir):
    return serialize.to_text(*evaluate("element a {}", order_scope(spark, sf_dir)))


@query("SELECT vec_id, CAST(CAST(round(CAST(embedding[3] AS DOUBLE), 6) AS DECIMAL(18,6)) AS VARCHAR) AS val FROM embeddings")
def seq_vec_at(spark, sf_dir):
    return sequences.at(encode.vectors(spark, sf_dir), 3, dense=True).select(F.col("iter").alias("vec_id"), "val")


# ---- numbering: the same map five ways ----

MAPS = f"SELECT o_orderkey, CAST(row_number() OVER (PARTITION BY o_orderkey ORDER BY {tree.LINE_ORDER}) AS BIGINT) AS line_no FROM orders JOIN lineitem ON l_orderkey = o_orderkey"


def _map(spark, sf_dir, how):
    """Orders, then their lines: each line's place in its order, after the map back."""
    options = Options(numbering=how)
    live = store.live(spark, sf_dir, "market")
    orders, live = run(spark, "doc('m')/orders/order", live)
    if how == "arith":
        orders = orders.withColumn("pos", F.col("pre"))
    outer = scope.bind(seq(orders), options)
    lines = fn.paths.step(outer.variable, "child", "line", live)
    inner = scope.bind(lines, options)
    back = scope.back(inner.map, inner.variable, inner.structural)
    back = fn.numbering.ranked(back)
    keys = fn.atomise(fn.paths.step(outer.variable, "child", "orderkey", live), live).select("iter", F.col("val").cast("long").alias("o_orderkey"))
    return back.join(keys, "iter").select("o_orderkey", F.col("pos").alias("line_no"))


for _how, _name in (("rank", "map_rank"), ("arith", "map_arith"), ("twopass", "map_twopass"), ("struct", "map_struct"), ("ordered_id", "map_ordered_id")):
    query(MAPS, _name)(lambda spark, sf_dir, h=_how: _map(spark, sf_dir, h))


@query(f"SELECT CAST(row_number() OVER (ORDER BY n_regionkey, n_nationkey, c_custkey, o_orderkey, {tree.LINE_ORDER}) AS BIGINT) AS pos, CAST(c_custkey AS VARCHAR) || ':' || CAST(o_orderkey AS VARCHAR) || ':' || CAST(CAST(l_quantity AS DECIMAL(18,2)) AS VARCHAR) AS val FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey")
def lift_depth3(spark, sf_dir):
    """Three loops, their items in the order of all of them: customers as they lie in the tree, their orders, the orders' lines."""
    text = "for $c in doc('m')/regions/region/nation/customer for $o in doc('m')/orders/order where $c/custkey = $o/custkey return for $l in $o/line return concat(string($c/custkey), ':', string($o/orderkey), ':', string($l/qty))"
    return listed_long(run(spark, text, store.live(spark, sf_dir, "market"))[0])


# ---- conditions and comparisons on tables ----


def orders_where(spark, sf_dir, test):
    q, live = run(spark, f"for $o in doc('m')/orders/order where {test} return string($o/orderkey)", store.live(spark, sf_dir, "market"))
    return q.select(F.col("val").cast("long").alias("o_orderkey"))


for _name, _test, _sql in (
    ("every_line", "every $l in $o/line satisfies $l/qty > 10", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND NOT l_quantity > 10)"),
    ("some_line", "some $l in $o/line satisfies $l/flag = 'R'", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R')"),
    ("where_value", "$o/total > 400000", "SELECT o_orderkey FROM orders WHERE CAST(o_totalprice AS DECIMAL(18,2)) > 400000"),
    ("pred_value", "exists($o/line[qty = 50])", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity = 50)"),
    ("cmp_lt_exists", "$o/line/qty < 3", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity < 3)"),
    ("pred_no_lines", "empty($o/line)", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)"),
):
    query(_sql, _name)(lambda spark, sf_dir, t=_test: orders_where(spark, sf_dir, t))


@query("SELECT conv_id, text AS val FROM (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS r FROM conversations) WHERE r = 2")
def pred_position(spark, sf_dir):
    """A place counts per context node."""
    q, live = run(spark, "doc('t')/turn[2]/text", store.live(spark, sf_dir, "talks"))
    return fn.atomise(q, live).select(tree.key_of("pos").alias("conv_id"), "val")


@query("SELECT text AS val FROM conversations ORDER BY conv_id, turn, role, text LIMIT 1 OFFSET 1")
def seq_position_overall(spark, sf_dir):
    """A place counts per iteration once the path is closed."""
    q, live = run(spark, "(doc('t')/turn)[2]/text", store.live(spark, sf_dir, "talks"))
    return fn.atomise(q, live).select("val")


@query("SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT c_nationkey FROM customer WHERE c_mktsegment = 'BUILDING')")
def cmp_eq_join(spark, sf_dir):
    q, live = run(spark, "for $s in doc('m')//supplier where $s/../customer/segment = 'BUILDING' return string($s/suppkey)", store.live(spark, sf_dir, "market"))
    return q.select(F.col("val").cast("long").alias("s_suppkey"))


@query("SELECT conv_id, CAST(turn AS BIGINT) AS turn, (SELECT max(u.turn) FROM conversations u WHERE u.conv_id = c.conv_id AND u.role = 'user' AND u.turn < c.turn) AS nearest FROM conversations c WHERE role <> 'user'")
def nearest_user_turn(spark, sf_dir):
    """As-of: each other turn's latest user turn before it."""
    t = encode.table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("iter"), F.col("turn").alias("pos"), "role", F.col("turn").alias("t"))
    return sequences.nearest_before(t, F.col("role") == "user", "t").select(F.col("iter").alias("conv_id"), F.col("pos").alias("turn"), "nearest")


# ---- functions on tables ----


def per_order(spark, sf_dir, **columns):
    orders, live = run(spark, "doc('m')/orders/order", store.live(spark, sf_dir, "market"))
    rows = to_rows(each(orders, live, "o"), key="$o/orderkey", **columns)
    return rows.withColumn("o_orderkey", F.col("key").cast("long")).drop("key")


@query("SELECT o_orderkey, CAST(count(l_orderkey) AS BIGINT) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def fn_count_zero(spark, sf_dir):
    return per_order(spark, sf_dir, n="count($o/line)").withColumn("n", F.col("n").cast("long"))


@query("SELECT o_orderkey, CAST(coalesce(sum(CAST(l_quantity AS DECIMAL(18,2))), 0) AS DECIMAL(18,2)) AS s, CAST(min(CAST(l_quantity AS DECIMAL(18,2))) AS DECIMAL(18,2)) AS lo, CAST(max(CAST(l_quantity AS DECIMAL(18,2))) AS DECIMAL(18,2)) AS hi FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def fn_sum_min_max(spark, sf_dir):
    rows = per_order(spark, sf_dir, s="sum($o/line/qty)", lo="min($o/line/qty)", hi="max($o/line/qty)")
    return rows.withColumns({c: F.col(c).cast("decimal(18,2)") for c in ("s", "lo", "hi")})


@query("SELECT o_orderkey, CAST(round(CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) / count(*), 4) AS DECIMAL(18,4)) AS a FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def fn_avg(spark, sf_dir):
    return per_order(spark, sf_dir, a="avg($o/line/qty)").where("a IS NOT NULL").withColumn("a", F.round(F.col("a").cast("double"), 4).cast("decimal(18,4)"))


@query("SELECT o_orderkey, coalesce(string_agg(l_returnflag, '|' ORDER BY " + tree.LINE_ORDER + "), '') AS flags, CAST(year(o_orderdate) AS BIGINT) AS y FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey, o_orderdate")
def fn_string_join_date(spark, sf_dir):
    return per_order(spark, sf_dir, flags="string-join($o/line/flag, '|')", y="year-from-date($o/date)").withColumn("y", F.col("y").cast("long"))


@query("SELECT doc_id, text AS val FROM documents WHERE text IS NOT NULL")
def fn_string_value(spark, sf_dir):
    """A document's lines joined again are its text."""
    roots, live = run(spark, "doc('d')", store.live(spark, sf_dir, "docs"))
    q, _ = evaluate("string-join($d/line, '\n')", each(roots, live, "d"))
    return q.select(tree.key_of("iter.pos").alias("doc_id"), "val")


@query("SELECT CAST(pos AS BIGINT) AS pos, CAST(o_orderkey AS BIGINT) AS o_orderkey FROM (SELECT row_number() OVER (ORDER BY CAST(o_totalprice AS DECIMAL(18,2)) DESC, o_orderkey) AS pos, o_orderkey FROM orders) WHERE pos <= 10")
def topk_orders(spark, sf_dir):
    text = "for $o in doc('m')/orders/order order by $o/total descending return string($o/orderkey)"
    q, _ = run(spark, text, store.live(spark, sf_dir, "market"))
    return q.orderBy("pos").limit(10).select(F.col("pos"), F.col("val").cast("long").alias("o_orderkey"))


@query("SELECT item_id, doc_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)")
def join_items_docs(spark, sf_dir):
    """Passages found in documents. A word inside a passage, with blanks on both sides, is a word of every text that holds the
    passage: documents meet the passages whose longest such word they have, by an equi-join, and only then are compared. Passages
    of fewer than three words have none and are compared with every document."""
    items = store.live(spark, sf_dir, "items").persistent.where("kind = 'text'").select(F.col("frag").alias("item_id"), F.col("prop").alias("passage"))
    inner = F.expr("slice(split(passage, ' '), 2, greatest(size(split(passage, ' ')) - 2, 0))")
    longest = F.reduce(inner, F.lit(""), lambda best, w: F.when(F.length(w) > F.length(best), w).otherwise(best))
    items = items.withColumn("word", longest)
    docs = encode.table(spark, sf_dir, "documents").select("doc_id", "text")
    words = docs.select("*", F.explode(F.array_distinct(F.split("text", " "))).alias("word"))
    met = words.join(items.where("word <> ''"), "word").where(F.contains("text", "passage"))
    short = docs.join(items.where("word = ''"), F.contains("text", "passage"))
    return met.select("item_id", "doc_id").unionAll(short.select("item_id", "doc_id"))


@query("SELECT l.doc_id, CAST(len(string_split(coalesce(text, ''), chr(10))) AS BIGINT) AS n FROM labels l JOIN documents d ON l.doc_id = d.doc_id WHERE quality = 1")
def join_labels_docs(spark, sf_dir):
    roots, live = run(spark, "doc('d')", store.live(spark, sf_dir, "docs"))
    n, _ = evaluate("count($d/line)", each(roots, live, "d"))
    good = encode.table(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    return n.select(tree.key_of("iter.pos").alias("doc_id"), F.col("val").cast("long").alias("n")).join(good, "doc_id")


@query("SELECT c_name || '@' || n_name AS val FROM customer JOIN nation ON c_nationkey = n_nationkey")
def join_cust_nation(spark, sf_dir):
    """All customers with their nation."""
    q, _ = run(spark, "for $n in doc('m')/regions/region/nation for $c in $n/customer return concat(string($c/name), '@', string($n/name))", store.live(spark, sf_dir, "market"))
    return q.select("val")


@query("SELECT o_orderkey, c_name AS val FROM orders JOIN customer ON o_custkey = c_custkey")
def join_by_value(spark, sf_dir):
    """Two independent loops and an equality: a join of values, not a product of iterations."""
    q, _ = run(spark, "for $c in doc('m')/regions/region/nation/customer for $o in doc('m')/orders/order where $c/custkey = $o/custkey return concat(string($o/orderkey), ' ', string($c/name))", store.live(spark, sf_dir, "market"))
    return q.select(F.substring_index("val", " ", 1).cast("long").alias("o_orderkey"), F.expr("substring(val, instr(val, ' ') + 1)").alias("val"))


__all__ = ["ORACLES", "QUERIES"]
