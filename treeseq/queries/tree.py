"""Registered queries on trees: encodings, axes, tests, paths, constructors, workloads; with SQL on the source tables."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import functions as fn
from ..operators import axes, construct, paths, scope, serialize
from ..plans import compiler
from ..plans.compiler import each, evaluate, run, to_rows
from ..schema import BOTH, BUNDLING, NO_OPTIMISATION, RANKING, Live, Options
from ..sources import encode, store

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None, name: str | None = None):
    def put(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return put


def key_of(c: str = "pre"):
    """The fragment's key, which the ranks of a many-fragment carrier begin with."""
    return F.shiftright(c, encode.SHIFT)


def nodes_of(spark, sf_dir, carrier, text, options=Options()) -> tuple[DataFrame, Live]:
    return run(spark, text, store.live(spark, sf_dir, carrier), options)


def per_key(spark, sf_dir, carrier, key, text, options=Options()) -> DataFrame:
    q, _ = nodes_of(spark, sf_dir, carrier, text, options)
    return q.groupBy(key_of().alias(key)).agg(F.count("*").alias("n"))


# ---- encodings ----

FIELDS = {"region": (2, ["name"]), "nation": (3, ["name"]), "customer": (4, ["custkey", "name", "acctbal", "segment"]), "supplier": (4, ["suppkey", "name", "acctbal"]), "order": (2, ["orderkey", "custkey", "status", "total", "date", "priority"]), "line": (3, ["partkey", "suppkey", "qty", "price", "flag", "shipdate"]), "part": (2, ["partkey", "name", "brand", "type", "price"])}
TABLE = {"order": "orders", "line": "lineitem"}


def _market_stats_sql() -> str:
    rows = [f"SELECT 'elem' AS kind, '{t}' AS tag, {lv} AS level, 1 AS n" for t, lv in (("market", 0), ("regions", 1), ("orders", 1), ("parts", 1))]
    for tag, (level, fields) in FIELDS.items():
        t = TABLE.get(tag, tag)
        rows.append(f"SELECT 'elem', '{tag}', {level}, count(*) FROM {t}")
        rows += [f"SELECT 'elem', '{f}', {level + 1}, count(*) FROM {t}" for f in fields]
        rows.append(f"SELECT 'text', '', {level + 2}, {len(fields)} * count(*) FROM {t}")
    return "SELECT kind, tag, CAST(level AS INT) AS level, CAST(sum(n) AS BIGINT) AS n FROM (" + " UNION ALL ".join(rows) + ") GROUP BY kind, tag, level"


@query(_market_stats_sql())
def enc_market_stats(spark, sf_dir):
    tag = F.when(F.col("kind") == "elem", F.col("prop")).otherwise("")
    return store.live(spark, sf_dir, "market").persistent.groupBy("kind", tag.alias("tag"), "level").agg(F.count("*").alias("n"))


MARKET_PRE = """
WITH nat AS (SELECT n.*, (SELECT count(*) FROM customer WHERE c_nationkey = n_nationkey) AS nc, (SELECT count(*) FROM supplier WHERE s_nationkey = n_nationkey) AS ns FROM nation n),
n1 AS (SELECT *, 2 + 9 * nc + 7 * ns AS size FROM nat),
r1 AS (SELECT r.*, 2 + coalesce((SELECT sum(size + 1) FROM n1 WHERE n_regionkey = r_regionkey), 0) AS size FROM region r),
r2 AS (SELECT *, 2 + coalesce(sum(size + 1) OVER (ORDER BY r_regionkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS pre FROM r1),
n2 AS (SELECT n1.*, r2.pre + 3 + coalesce(sum(n1.size + 1) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS pre FROM n1 JOIN r2 ON n_regionkey = r_regionkey),
allrows AS (SELECT 'region' AS tag, r_name AS key, pre, size, 2 AS level FROM r2
UNION ALL SELECT 'nation', n_name, pre, size, 3 FROM n2
UNION ALL SELECT 'customer', CAST(c_custkey AS VARCHAR), pre + 3 + 9 * (row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) - 1), 8, 4 FROM customer JOIN n2 ON c_nationkey = n_nationkey
UNION ALL SELECT 'supplier', CAST(s_suppkey AS VARCHAR), pre + 3 + 9 * nc + 7 * (row_number() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) - 1), 6, 4 FROM supplier JOIN n2 ON s_nationkey = n_nationkey)
SELECT tag, key, CAST(pre AS BIGINT) AS pre, CAST(size AS BIGINT) AS size, CAST(level AS INT) AS level FROM allrows
"""


@query(MARKET_PRE)
def enc_market_pre(spark, sf_dir):
    n = store.live(spark, sf_dir, "market").persistent
    keys = n.where("kind = 'text'").select((F.col("pre") - 2).alias("pre"), F.col("prop").alias("key"))
    return n.where("kind = 'elem' AND prop IN ('region', 'nation', 'customer', 'supplier')").join(keys, "pre").select(F.col("prop").alias("tag"), "key", "pre", "size", "level")


def _root_sizes(carrier, key):
    def f(spark, sf_dir):
        return store.live(spark, sf_dir, carrier).persistent.where("level = 0").select(F.col("frag").alias(key), "size")

    return f


for _name, _carrier, _key, _sql in (
    ("enc_accounts_size", "accounts", "c_custkey", "SELECT c_custkey, CAST(2 + coalesce((SELECT count(*) * 5 FROM orders WHERE o_custkey = c_custkey), 0) + coalesce((SELECT count(*) * 5 FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE o_custkey = c_custkey), 0) AS BIGINT) AS size FROM customer"),
    ("enc_talks", "talks", "conv_id", "SELECT conv_id, CAST(5 * count(*) AS BIGINT) AS size FROM conversations GROUP BY conv_id"),
    ("enc_docs", "docs", "doc_id", "SELECT doc_id, CAST(4 + 2 * len(string_split(coalesce(text, ''), chr(10))) AS BIGINT) AS size FROM documents"),
    ("enc_acts", "acts", "user_id", "SELECT user_id, CAST(7 * count(*) AS BIGINT) AS size FROM events GROUP BY user_id"),
):
    query(_sql, _name)(_root_sizes(_carrier, _key))

PAGE_TAGS = {"html": (0, ""), **dict.fromkeys(("head", "body"), (1, "html")), **dict.fromkeys(("meta", "title", "style", "script"), (2, "head")), **dict.fromkeys(("nav", "div", "article", "footer"), (2, "body")), "h1": (3, "article"), "p": (3, "article"), "ul": (3, "nav"), "li": (4, "ul"), "a": (5, "li"), "b": (4, "p"), "br": (5, "b")}


@query(" UNION ALL ".join(f"SELECT '{t}' AS tag, {lv} AS level, '{up}' AS parent, CAST(sum(len(regexp_extract_all(html, '<{t}[ >]'))) AS BIGINT) AS n FROM pages HAVING sum(len(regexp_extract_all(html, '<{t}[ >]'))) > 0" for t, (lv, up) in PAGE_TAGS.items()))
def enc_pages_tags(spark, sf_dir):
    n = store.live(spark, sf_dir, "pages").persistent
    up = n.select(F.col("pre").alias("parent"), F.col("prop").alias("up"))
    return n.where("kind = 'elem'").join(up, "parent", "left").groupBy(F.col("prop").alias("tag"), "level", F.coalesce("up", F.lit("")).alias("parent")).agg(F.count("*").alias("n"))


@query("SELECT page_id, CAST(len(regexp_extract_all(html, '<html lang=')) + len(regexp_extract_all(html, '<meta charset=')) + len(regexp_extract_all(html, '<div class=')) + len(regexp_extract_all(html, '<a href=')) AS BIGINT) AS n FROM pages")
def enc_pages_attr(spark, sf_dir):
    return store.live(spark, sf_dir, "pages").persistent.where("kind = 'attr'").groupBy(F.col("frag").alias("page_id")).agg(F.count("*").alias("n"))


@query("SELECT CAST(0 AS BIGINT) AS n")
def enc_ranges_nest(spark, sf_dir):
    from ..operators.numbering import broken_axes

    return broken_axes(store.live(spark, sf_dir, "talks").persistent).agg(F.count("*").alias("n"))


# ---- axes, on conversations ----

TURNS = "SELECT conv_id, CAST({} AS BIGINT) AS n FROM (SELECT conv_id, turn, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS r, count(*) OVER (PARTITION BY conv_id) AS t FROM conversations) GROUP BY conv_id{}"

for _name, _path, _expr, _having in (
    ("ax_child", "doc('t')/turn/*", "2 * max(t)", ""),
    ("ax_descendant", "doc('t')/descendant::node()", "5 * max(t)", ""),
    ("ax_descendant_or_self", "doc('t')/descendant-or-self::node()", "5 * max(t) + 1", ""),
    ("ax_parent", "doc('t')/turn/text/parent::*", "max(t)", ""),
    ("ax_ancestor", "doc('t')/turn/role/ancestor::*", "max(t) + 1", ""),
    ("ax_ancestor_or_self", "doc('t')/turn/role/ancestor-or-self::*", "2 * max(t) + 1", ""),
    ("ax_self", "doc('t')/turn/self::turn", "max(t)", ""),
):
    query(TURNS.format(_expr, _having), _name)(lambda spark, sf_dir, p=_path: per_key(spark, sf_dir, "talks", "conv_id", p))

for _axis, _factor in (("following", 3), ("preceding", 3), ("following-sibling", 1), ("preceding-sibling", 1)):
    _after = _axis.startswith("following")
    _count = f"{_factor} * (max(t) - 2)" if _after else f"{_factor}"
    query(f"SELECT conv_id, CAST({_count} AS BIGINT) AS n FROM (SELECT conv_id, count(*) OVER (PARTITION BY conv_id) AS t FROM conversations) GROUP BY conv_id HAVING max(t) >= {3 if _after else 2}", f"ax_{_axis.replace('-', '_')}")(lambda spark, sf_dir, a=_axis: per_key(spark, sf_dir, "talks", "conv_id", f"for $t in doc('t') return $t/turn[2]/{a}::*"))


@query("SELECT page_id, CAST(len(regexp_extract_all(html, '<a href=')) AS BIGINT) AS n FROM pages WHERE len(regexp_extract_all(html, '<a href=')) > 0")
def ax_attribute(spark, sf_dir):
    return per_key(spark, sf_dir, "pages", "page_id", "doc('p')//a/@href")


@query("SELECT CAST(0 AS BIGINT) AS n")
def ax_namespace(spark, sf_dir):
    return nodes_of(spark, sf_dir, "talks", "doc('t')/namespace::*")[0].agg(F.count("*").alias("n"))


@query("SELECT CAST(0 AS BIGINT) AS n")
def ax_cross_fragment_none(spark, sf_dir):
    """No step from a fragment's last turn reaches what comes after it in another fragment."""
    return nodes_of(spark, sf_dir, "talks", "for $t in doc('t') return $t/turn[last()]/following::*")[0].agg(F.count("*").alias("n"))


@query("SELECT doc_id, CAST(len(string_split(coalesce(text, ''), chr(10))) AS BIGINT) AS n FROM documents")
def ax_reached_by_sweep(spark, sf_dir):
    """Lines below any node of their document: the sweep finds each once, without building a pair."""
    live = store.live(spark, sf_dir, "docs")
    roots = scope.constant(scope.top(spark)).unionAll(live.persistent.where("level = 0").select(F.lit(0).cast("long"), F.col("pre"), "pre", F.lit(None).cast("string")))
    found = paths.is_reached(roots, "descendant", "line", live.persistent, ["frag"])
    return found.groupBy(F.col("frag").alias("doc_id")).agg(F.count("*").alias("n"))


# ---- node tests ----

TAG_COUNT = "SELECT page_id, CAST({} AS BIGINT) AS n FROM pages WHERE {} > 0"
_tags = lambda *ts: " + ".join(f"len(regexp_extract_all(html, '<{t}[ >]'))" for t in ts)

for _name, _path, _expr in (("test_star", "doc('p')//article//*", _tags("h1", "p", "b", "br")), ("test_name", "doc('p')//li", _tags("li")), ("test_comment", "doc('p')//comment()", "len(regexp_extract_all(html, '<!--'))"), ("test_attr", "doc('p')/head/meta/@charset", _tags("meta"))):
    query(TAG_COUNT.format(_expr, _expr), _name)(lambda spark, sf_dir, p=_path: per_key(spark, sf_dir, "pages", "page_id", p))
query(TURNS.format("2 * max(t)", ""), "test_text")(lambda spark, sf_dir: per_key(spark, sf_dir, "talks", "conv_id", "doc('t')/turn/*/text()"))
query(TURNS.format("4 * max(t)", ""), "test_node")(lambda spark, sf_dir: per_key(spark, sf_dir, "talks", "conv_id", "doc('t')/turn/*/descendant-or-self::node()"))

# ---- paths: one answer, several ways ----

PATH_SQL = "SELECT CAST(c_custkey AS VARCHAR) AS val FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE n_regionkey = 2"
PATH_TEXT = "doc('m')/regions/region[name='ASIA']/nation/customer/custkey"


def _values(q, live, options=Options()):
    return fn.atomise(q, live, options).select("val")


for _mode in ("stepwise", "bundled", "backward", "pruned"):
    query(PATH_SQL, f"path_{_mode}")(lambda spark, sf_dir, m=_mode: _values(*nodes_of(spark, sf_dir, "market", PATH_TEXT, Options(path=m))))
for _how in ("frag", "dyadic", "broadcast"):
    query("SELECT conv_id, CAST(2 * count(*) AS BIGINT) AS n FROM conversations GROUP BY conv_id", f"path_join_{_how}")(lambda spark, sf_dir, h=_how: per_key(spark, sf_dir, "talks", "conv_id", "doc('t')/descendant::turn/descendant::text()", Options(join=h)))


@query(TAG_COUNT.format(_tags("p"), _tags("p")))
def path_deep_pages(spark, sf_dir):
    return per_key(spark, sf_dir, "pages", "page_id", "doc('p')/body/article/p")


@query(TAG_COUNT.format("4", _tags("li")))
def path_ancestor_of_li(spark, sf_dir):
    return per_key(spark, sf_dir, "pages", "page_id", "doc('p')//li/ancestor::*")


@query(TAG_COUNT.format(_tags("div", "article", "h1", "p", "b", "br", "footer"), _tags("nav")))
def path_following_nav(spark, sf_dir):
    return per_key(spark, sf_dir, "pages", "page_id", "doc('p')//nav/following::*")


@query(TAG_COUNT.format(_tags("a"), _tags("a")))
def path_typical_links(spark, sf_dir):
    return per_key(spark, sf_dir, "pages", "page_id", "doc('p')//nav//li/a")


# ---- workloads ----

W6 = "SELECT r_name AS region, CAST(count(*) AS BIGINT) AS n FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey GROUP BY r_name"


@query(W6)
def w06_by_region(spark, sf_dir):
    live = store.live(spark, sf_dir, "market")
    regions, live = run(spark, "doc('m')/regions/region", live)
    rows = to_rows(each(regions, live, "r"), region="$r/name", n="count($r//customer)")
    return rows.select("region", F.col("n").cast("long").alias("n"))


@query("SELECT CAST(count(*) AS BIGINT) AS n FROM customer")
def w06_count(spark, sf_dir):
    return _number(spark, sf_dir, "market", "count(doc('m')//customer)")


def _number(spark, sf_dir, carrier, text, options=Options()):
    q, _ = nodes_of(spark, sf_dir, carrier, text, options)
    return q.select(F.col("val").cast("long").alias("n"))


W1 = "SELECT CAST(1 AS BIGINT) AS pos, c_name AS val FROM customer WHERE c_custkey = 77"
W1_TEXT = "for $c in doc('m')/regions/region/nation/customer[custkey='77'] return $c/name/text()"
SETTINGS = {"none": NO_OPTIMISATION, "ranking": RANKING, "bundling": BUNDLING, "both": BOTH, "spark": Options()}


def w1(spark, sf_dir, options):
    q, live = nodes_of(spark, sf_dir, "market", W1_TEXT, options)
    return fn.atomise(q, live, options).select(F.row_number().over(_by_pos()).cast("long").alias("pos"), "val")


def _by_pos():
    from pyspark.sql import Window

    return Window.partitionBy("iter").orderBy("pos")


query(W1, "w01_name")(lambda spark, sf_dir: w1(spark, sf_dir, Options()))
for _k, _o in SETTINGS.items():
    query(W1, f"w01_{_k}")(lambda spark, sf_dir, o=_o: w1(spark, sf_dir, o))

LINE_ORDER = "l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"
FIRST_LINE = f"SELECT l_orderkey, l_quantity FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {LINE_ORDER}) AS r FROM lineitem) WHERE r = 1"


@query(f"SELECT o_orderkey, CASE WHEN l_orderkey IS NULL THEN '<first/>' ELSE '<first><qty>' || CAST(CAST(l_quantity AS DECIMAL(18,2)) AS VARCHAR) || '</qty></first>' END AS xml FROM orders LEFT JOIN ({FIRST_LINE}) ON l_orderkey = o_orderkey")
def w02_first(spark, sf_dir):
    live = store.live(spark, sf_dir, "market")
    orders, live = run(spark, "doc('m')/orders/order", live)
    c = each(orders, live, "o")
    built, after = evaluate("element first { $o/line[1]/qty }", c)
    keys, _ = evaluate("string($o/orderkey)", c)
    xml = serialize.to_text(built, after)
    return keys.join(xml, "iter").select(F.col("val").cast("long").alias("o_orderkey"), "xml")


@query("SELECT CAST((SELECT count(*) FROM lineitem) + (SELECT count(*) FROM part) + (SELECT count(*) FROM customer) AS BIGINT) AS n")
def w07_prose_market(spark, sf_dir):
    return _number(spark, sf_dir, "market", "let $d := doc('m') return count($d//line) + count($d//part) + count($d//customer)")


@query(f"SELECT page_id, CAST({_tags('p', 'li', 'h1')} AS BIGINT) AS n FROM pages")
def w07_prose_pages(spark, sf_dir):
    live = store.live(spark, sf_dir, "pages")
    roots, live = run(spark, "doc('p')", live)
    c = each(roots, live, "d")
    total, _ = evaluate("count($d//p) + count($d//li) + count($d//h1)", c)
    return total.select(key_of("iter.pos").alias("page_id"), F.col("val").cast("long").alias("n"))


@query("SELECT doc_id, CAST(len(string_split(coalesce(text, ''), chr(10))) AS BIGINT) AS n FROM documents")
def w07_prose_docs(spark, sf_dir):
    live = store.live(spark, sf_dir, "docs")
    roots, live = run(spark, "doc('d')", live)
    total, _ = evaluate("count($d/line)", each(roots, live, "d"))
    return total.select(key_of("iter.pos").alias("doc_id"), F.col("val").cast("long").alias("n"))


W13 = "SELECT c_custkey, '<entry><label>' || c_name || '</label><acctbal>' || CAST(CAST(c_acctbal AS DECIMAL(18,2)) AS VARCHAR) || '</acctbal></entry>' AS xml FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name = 'ASIA'"


def w13(spark, sf_dir, options):
    live = store.live(spark, sf_dir, "market")
    customers, live = run(spark, "doc('m')/regions/region[name='ASIA']/nation/customer", live, options)
    c = each(customers, live, "c", options)
    built, after = evaluate("element entry { element label { $c/name/text() }, $c/acctbal }", c)
    keys, _ = evaluate("$c/custkey", c)
    keys = fn.atomise(keys, live, options)
    return keys.join(serialize.to_text(built, after, options), "iter").select(F.col("val").cast("long").alias("c_custkey"), "xml")


query(W13, "w13_entry")(lambda spark, sf_dir: w13(spark, sf_dir, Options()))
query(W13, "w13_no_split")(lambda spark, sf_dir: w13(spark, sf_dir, Options(split=False)))
query(W13, "w13_slots")(lambda spark, sf_dir: w13(spark, sf_dir, Options(sizes="slot")))
query(W13, "w13_ranking")(lambda spark, sf_dir: w13(spark, sf_dir, BOTH))

ORDERS13 = "SELECT c_custkey, CAST(3 + coalesce(sum(5 + 5 * n), 0) AS BIGINT) AS n_nodes FROM customer LEFT JOIN (SELECT o_custkey, (SELECT count(*) FROM lineitem WHERE l_orderkey = o_orderkey) AS n FROM orders) ON o_custkey = c_custkey GROUP BY c_custkey"


def w13_accounts(spark, sf_dir, options):
    """Nodes of each constructed tree: root, label with its text, order subtrees."""
    live = store.live(spark, sf_dir, "accounts")
    accounts, live = run(spark, "doc('a')", live, options)
    c = each(accounts, live, "a", options)
    built, after = evaluate("element entry { element label { $a/name/text() }, $a/order }", c)
    below = paths.step(built, "descendant-or-self", "node()", after, options)
    return below.groupBy("iter").agg(F.count("*").alias("n_nodes")).select(key_of("iter.pos").alias("c_custkey"), "n_nodes")


query(ORDERS13, "w13_orders")(lambda spark, sf_dir: w13_accounts(spark, sf_dir, Options()))
query(ORDERS13, "elem_split_on")(lambda spark, sf_dir: w13_accounts(spark, sf_dir, Options()))
query(ORDERS13, "elem_split_off")(lambda spark, sf_dir: w13_accounts(spark, sf_dir, Options(split=False)))

# ---- constructors ----

TURNS5 = "SELECT conv_id, CAST(5 * count(*) AS BIGINT) AS size FROM conversations GROUP BY conv_id"


def _talk_roots(spark, sf_dir, options):
    live = store.live(spark, sf_dir, "talks")
    talks, live = run(spark, "doc('t')", live, options)
    built, after = evaluate("element all { $t/turn }", each(talks, live, "t", options))
    return built.select(key_of("iter.pos").alias("conv_id"), "pre").join(after.deltas[-1].select("pre", "size"), "pre").select("conv_id", "size")


query(TURNS5, "elem_slot_size")(lambda spark, sf_dir: _talk_roots(spark, sf_dir, Options(sizes="slot")))
query(TURNS5, "elem_exact_size")(lambda spark, sf_dir: _talk_roots(spark, sf_dir, Options()))


@query("SELECT o_orderkey, CAST(13 * (count(l_orderkey) + 1) AS BIGINT) AS size, CAST(13 * count(l_orderkey) + 2 AS BIGINT) AS true_size FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def elem_copy(spark, sf_dir):
    """Unequal content: slots as wide as the widest subtree of the call, against true sizes."""
    live = store.live(spark, sf_dir, "market")
    orders, live = run(spark, "doc('m')/orders/order", live)
    c = each(orders, live, "o")
    slot, one = evaluate("element o { $o/line, $o/date }", replace(c, options=Options(sizes="slot")))
    exact, two = evaluate("element o { $o/line, $o/date }", c)
    keys, _ = evaluate("string($o/orderkey)", c)
    size = lambda q, l, n: paths.context(q, l.parts(True)[-1]).select("iter", F.col("c_size").alias(n))
    return keys.join(size(slot, one, "size"), "iter").join(size(exact, two, "true_size"), "iter").select(F.col("val").cast("long").alias("o_orderkey"), "size", "true_size")


@query("SELECT CAST(0 AS BIGINT) AS iter, '<a><b>x</b>1 2<b>x</b></a><c/>' AS xml")
def elem_nested(spark, sf_dir):
    return serialize.to_text(*run(spark, "let $b := element b { 'x' } return (element a { $b, 1, 2, $b }, element c {})"))


@query("SELECT CAST(i AS BIGINT) AS pos, '<n>' || i || '</n>' AS xml FROM range(1, 4) t(i)")
def elem_per_iter(spark, sf_dir):
    q, live = run(spark, "for $i in 1 to 3 return element n { $i }")
    return serialize.items(fn.numbering.ranked(q), live).select("pos", "xml")


@query("SELECT CAST(2 AS BIGINT) AS n")
def elem_then_step(spark, sf_dir):
    return run(spark, "let $a := element a { element b { 'x' }, element b {}, element c {} } return count($a/b)")[0].select(F.col("val").cast("long").alias("n"))


@query("SELECT doc_id, CAST(len(string_split(coalesce(text, ''), chr(10))) AS BIGINT) AS n_nodes, CAST(len(list_distinct(string_split(coalesce(text, ''), chr(10)))) AS BIGINT) AS n_values FROM documents")
def dup_values_kept(spark, sf_dir):
    """Equal lines are distinct nodes and one value."""
    live = store.live(spark, sf_dir, "docs")
    roots, live = run(spark, "doc('d')", live)
    c = each(roots, live, "d")
    lines, _ = evaluate("$d/line", c)
    values = fn.atomise(lines, live).groupBy("iter").agg(F.count("*").alias("n_nodes"), F.countDistinct("val").alias("n_values"))
    return values.select(key_of("iter.pos").alias("doc_id"), "n_nodes", "n_values")


__all__ = ["ORACLES", "QUERIES", "axes", "compiler", "construct", "SparkSession"]
