"""Registered queries on baselines, measures, streams, JSON and user functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from .. import baselines, functions, measure, streaming
from ..operators import paths
from ..plans.compiler import run
from ..plans.sqltext import keys_sql
from ..schema import Options
from ..session import PLACES, cut, place, release, ship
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


TEXTS = "SELECT conv_id, CAST(count(*) AS BIGINT) AS n FROM conversations GROUP BY conv_id"
STEPS = [("child", "turn"), ("child", "text"), ("child", "text()")]


@query(TEXTS)
def base_navigate(spark, sf_dir):
    found = baselines.navigate(store.live(spark, sf_dir, "talks").persistent, STEPS)
    return found.groupBy(F.col("frag").alias("conv_id")).agg(F.count("*").alias("n"))


@query(TEXTS)
def base_interval_views(spark, sf_dir):
    found = baselines.interval_views(spark, store.live(spark, sf_dir, "talks"), STEPS)
    return found.groupBy(F.col("frag").alias("conv_id")).agg(F.count("*").alias("n"))


@query("SELECT CAST(count(*) AS BIGINT) AS n FROM nation")
def base_per_context(spark, sf_dir):
    regions, live = run(spark, "doc('m')/regions/region", store.live(spark, sf_dir, "market"))
    return baselines.per_context(regions, [("child", "nation"), ("child", "name")], live).agg(F.count("*").alias("n"))


@query("SELECT page_id, CAST(len(regexp_extract_all(html, '<li[ >]')) AS BIGINT) AS n FROM pages")
def base_navigate_pages(spark, sf_dir):
    found = baselines.navigate(store.live(spark, sf_dir, "pages").persistent, [("descendant", "li"), ("child", "a")])
    return found.groupBy(F.col("frag").alias("page_id")).agg(F.count("*").alias("n"))


@query(tree.ORDERS13)
def w14_memory(spark, sf_dir):
    """Query 13 on accounts by the in-memory processor; w13_orders is the relational side."""
    made = baselines.literal(store.live(spark, sf_dir, "accounts").persistent, "element entry { element label { $a/name/text() }, $a/order }", "a")
    return made.select(F.col("frag").alias("c_custkey"), "n_nodes")


def _options_sql():
    each = [f"SELECT 'w01' AS workload, '{k}' AS setting, count(*) AS n, min(val) AS least FROM ({tree.W1}) " for k in tree.SETTINGS]
    each += [f"SELECT 'w13', '{k}', count(*), min(xml) FROM ({tree.W13}) " for k in ("both", "spark", "no_split")]
    return f"SELECT workload, setting, CAST(n AS BIGINT) AS n, least FROM ({' UNION ALL '.join(each)})"


@query(_options_sql())
def base_options_agree(spark, sf_dir):
    """Settings differ in cost only: rows and the least result of queries 1 and 13 under each."""
    shown = lambda df, c, w, k: df.agg(F.count("*").alias("n"), F.min(c).alias("least")).select(F.lit(w).alias("workload"), F.lit(k).alias("setting"), "n", "least")
    out = [shown(tree.w1(spark, sf_dir, o), "val", "w01", k) for k, o in tree.SETTINGS.items()]
    out += [shown(tree.w13(spark, sf_dir, o), "xml", "w13", k) for k, o in (("both", tree.BOTH), ("spark", Options()), ("no_split", Options(split=False)))]
    whole = out[0]
    for df in out[1:]:
        whole = whole.unionAll(df)
    return whole


@query("SELECT kind, prop, CAST(count(*) AS BIGINT) AS n FROM (SELECT 'elem' AS kind, unnest(['turn', 'role', 'text']) AS prop FROM conversations UNION ALL SELECT 'text', NULL FROM conversations UNION ALL SELECT 'text', NULL FROM conversations UNION ALL SELECT 'elem', 'talk' FROM (SELECT DISTINCT conv_id FROM conversations)) GROUP BY CUBE (kind, prop)")
def cube_tags(spark, sf_dir):
    """Nodes by kind and name, and all totals; texts go without a name."""
    nodes = store.live(spark, sf_dir, "talks").persistent
    return nodes.select("kind", F.when(F.col("kind") == "elem", F.col("prop")).alias("prop")).cube("kind", "prop").agg(F.count("*").alias("n"))


@query("SELECT * FROM (VALUES ('none', 160), ('ranking', 46), ('bundling', 19), ('both', 11), ('spark', 11)) t(setting, accesses)")
def measure_reads(spark, sf_dir):
    """Node accesses of query 1 by setting: they hang on the plan alone, so their numbers are known."""
    return measure_accesses(spark, sf_dir).select("setting", F.col("accesses").cast("int").alias("accesses"))


@query("SELECT CAST(3 * count(*) AS BIGINT) AS made, CAST(2 * count(*) AS BIGINT) AS stored FROM benchmark")
def measure_share(spark, sf_dir):
    """Nodes that constructors add beside those stored."""
    from ..plans.compiler import each, evaluate

    roots, live = run(spark, "doc('i')", store.live(spark, sf_dir, "items"))
    _, after = evaluate("element kept { $i }", each(roots, live, "i"))
    made = after.deltas[-1].agg(F.count("*").alias("made"))
    return made.crossJoin(after.persistent.agg(F.count("*").alias("stored")))


@query(None)
def measure_accesses(spark, sf_dir):
    """Reads of the node relation by the four settings, and what they save."""
    live = store.live(spark, sf_dir, "market")
    rows = []
    for name, options in tree.SETTINGS.items():
        q, _ = run(spark, tree.W1_TEXT, live, options)
        shape = measure.plan_shape(q)
        rows.append((name, measure.node_accesses(q), shape["joins"], shape["aggregates"]))
    most = rows[0][1]
    return spark.createDataFrame([(*r, round(most / r[1], 2)) for r in rows], "setting string, accesses long, joins long, aggregates long, saved double")


@query("SELECT 'slot' AS sizes, CAST(count(*) AS BIGINT) AS roots, CAST(sum(13 * (n + 1) - (13 * n + 2)) AS BIGINT) AS slack FROM (SELECT o_orderkey, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey) UNION ALL SELECT 'exact', (SELECT count(*) FROM orders), 0")
def measure_slack(spark, sf_dir):
    from ..plans.compiler import each, evaluate

    orders, live = run(spark, "doc('m')/orders/order", store.live(spark, sf_dir, "market"))
    out = None
    for sizes in ("slot", "exact"):
        since, options = len(PLACES), Options(sizes=sizes)
        _, after = evaluate("element o { $o/line, $o/date }", each(orders, live, "o", options))
        rows = cut(measure.size_slack(after).agg(F.lit(sizes).alias("sizes"), F.count("*").alias("roots"), F.sum("slack").alias("slack")), "slack")
        # a row is all that is kept of a setting: its nodes go before those of the next are made
        release(spark, since, "domain", "numbered", "delta")
        out = rows if out is None else out.unionAll(rows)
    return out


@query("SELECT prop, level, n FROM (SELECT 'turn' AS prop, CAST(1 AS INT) AS level, CAST(count(*) AS BIGINT) AS n FROM conversations UNION ALL SELECT 'role', 2, count(*) FROM conversations UNION ALL SELECT 'text', 2, count(*) FROM conversations UNION ALL SELECT 'talk', 0, count(DISTINCT conv_id) FROM conversations UNION ALL SELECT 'turn', NULL, count(*) FROM conversations UNION ALL SELECT 'role', NULL, count(*) FROM conversations UNION ALL SELECT 'text', NULL, count(*) FROM conversations UNION ALL SELECT 'talk', NULL, count(DISTINCT conv_id) FROM conversations UNION ALL SELECT NULL, NULL, 3 * count(*) + count(DISTINCT conv_id) FROM conversations)")
def rollup_tags(spark, sf_dir):
    return measure.profile(store.live(spark, sf_dir, "talks"))


@query("SELECT event_id AS frag, CAST(len(json_keys(props)) AS BIGINT) AS n FROM events")
def json_members(spark, sf_dir):
    nodes = store.json_members(encode.table(spark, sf_dir, "events").where("props IS NOT NULL"), "event_id", "props")
    return nodes.where("kind = 'elem' AND level = 1").groupBy("frag").agg(F.count("*").alias("n"))


@query("SELECT user_id, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS s FROM events GROUP BY user_id")
def acts_json_sum(spark, sf_dir):
    from ..plans.compiler import each, evaluate

    roots, live = run(spark, "doc('a')", store.live(spark, sf_dir, "acts"))
    total, _ = evaluate("sum($u/event/k)", each(roots, live, "u"))
    return total.select(tree.key_of("iter.pos").alias("user_id"), F.col("val").cast("long").alias("s"))


def _events(spark, sf_dir):
    return encode.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _shown(df):
    return df.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), *(c for c in ("user_id",) if c in df.columns), "n", F.col("s").cast("decimal(18,2)").alias("s"))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, CAST(count(*) AS BIGINT) AS n, CAST(sum(CAST(value AS DECIMAL(18,4))) AS DECIMAL(18,2)) AS s FROM events GROUP BY date_trunc('day', ts)")
def acts_tumbling(spark, sf_dir):
    return _shown(streaming.counts(_events(spark, sf_dir)))


@query("SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts) - i * INTERVAL 6 HOUR, '%Y-%m-%d %H:%M:%S') AS start, CAST(count(*) AS BIGINT) AS n, CAST(sum(CAST(value AS DECIMAL(18,4))) AS DECIMAL(18,2)) AS s FROM events, range(0, 4) t(i) GROUP BY 1")
def acts_sliding(spark, sf_dir):
    return _shown(streaming.counts(_events(spark, sf_dir), "sliding"))


@query("SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, CAST(count(*) AS BIGINT) AS n, CAST(sum(CAST(value AS DECIMAL(18,4))) AS DECIMAL(18,2)) AS s FROM (SELECT *, sum(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) > INTERVAL 30 MINUTE, true) AS gap FROM events)) GROUP BY user_id, g")
def acts_session(spark, sf_dir):
    return _shown(streaming.counts(_events(spark, sf_dir), "session"))


def _drained(spark, build, name):
    """A bounded stream run to its end into a table, so that a query can return it."""
    out, state = place(spark, f"stream-{name}"), place(spark, f"state-{name}")
    streaming.drain(build, out, state)
    return spark.read.schema(build.schema).parquet(out)


@query("SELECT user_id, event_id, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS BIGINT) AS pos FROM events")
def acts_positions(spark, sf_dir):
    """Dense places by a stateful counter; all rows come in one trigger's batches, which the counter sorts."""
    source = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(source).schema
    events = _stream(spark, source, schema)
    return _drained(spark, streaming.positions(events), "positions")


def _stream(spark, source, schema):
    """A table's files as a stream: its folder, or its own name in the folder above."""
    ship(spark)
    reader = spark.readStream.schema(schema)
    if not _is_dir(spark, source):
        folder, name = source.rsplit("/", 1)
        return reader.option("pathGlobFilter", name).parquet(folder)
    return reader.parquet(source)


def _is_dir(spark, path):
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


@query("SELECT page_id, CAST(len(regexp_extract_all(html, '<li[ >]')) AS BIGINT) AS n FROM pages WHERE len(regexp_extract_all(html, '<li[ >]')) > 0")
def stream_shred(spark, sf_dir):
    """Pages shredded as a stream, then a path over what came."""
    source = f"{sf_dir}/pages.parquet"
    nodes = _drained(spark, streaming.shred(_stream(spark, source, spark.read.parquet(source).schema)), "shred")
    return nodes.where("kind = 'elem' AND prop = 'li'").groupBy(F.col("frag").alias("page_id")).agg(F.count("*").alias("n"))


@query("SELECT CAST(i AS BIGINT) AS pos, upper(v) || '!' AS val FROM (VALUES (1, 'a'), (2, 'b')) t(i, v)")
def udf_call(spark, sf_dir):
    """A Python function inside an expression, in Arrow batches."""
    ship(spark)

    @pandas_udf("string")
    def shout(v: pd.Series) -> pd.Series:
        return v.str.upper() + "!"

    functions.register("shout", shout)
    return run(spark, "for $x in ('a', 'b') return shout($x)")[0].select(F.row_number().over(tree._by_pos()).cast("long").alias("pos"), "val")


def _text(spark, sf_dir, carrier, query):
    """A query by way of its SQL text: places p0, p1, .. with pre and val."""
    view = f"nodes_of_{carrier}"
    live = store.live(spark, sf_dir, carrier)
    (live.persistent if live.wide is None else live.wide).createOrReplaceTempView(view)
    return spark.sql(keys_sql(query, nodes=view, owned=live.wide is not None))


@query(tree.W1.replace("CAST(1 AS BIGINT) AS pos, ", ""))
def sql_w01(spark, sf_dir):
    """Query 1 as SQL text; texts are compared where they lie, so nothing looks below a leaf."""
    return _text(spark, sf_dir, "market", "for $c in doc('m')/regions/region/nation/customer[custkey/text()='77'] return data($c/name/text())").select("val")


@query(tree.W6)
def sql_w06(spark, sf_dir):
    """Query 6 as SQL text: a name and a count for each region, told apart by their branch."""
    rows = _text(spark, sf_dir, "market", "for $r in doc('m')/regions/region return (data($r/name/text()), count($r//customer))")
    return rows.groupBy("p0").agg(F.max(F.when(F.col("p1") == 0, F.col("val"))).alias("region"), F.max(F.when(F.col("p1") == 1, F.col("val"))).cast("long").alias("n")).select("region", "n")


@query("SELECT conv_id, CAST(count(*) AS BIGINT) AS n FROM conversations GROUP BY conv_id HAVING count(*) FILTER (role = 'assistant') > 0")
def sql_quantifier(spark, sf_dir):
    rows = _text(spark, sf_dir, "talks", "for $t in doc('t') where some $u in $t/turn satisfies $u/role/text() = 'assistant' return count($t/turn)")
    return rows.select(tree.key_of("p0").alias("conv_id"), F.col("val").cast("long").alias("n"))


@query("SELECT conv_id, role FROM conversations QUALIFY row_number() OVER (PARTITION BY conv_id ORDER BY turn) = 2")
def sql_position(spark, sf_dir):
    rows = _text(spark, sf_dir, "talks", "for $t in doc('t') return string($t/turn[2]/role)")
    return rows.where("val <> ''").select(tree.key_of("p0").alias("conv_id"), F.col("val").alias("role"))


@query("SELECT page_id, CAST(len(regexp_extract_all(html, '<p[ >]')) + len(regexp_extract_all(html, '<li[ >]')) + len(regexp_extract_all(html, '<h1[ >]')) AS BIGINT) AS n FROM pages")
def sql_w07(spark, sf_dir):
    rows = _text(spark, sf_dir, "pages", "for $d in doc('p') return count($d//p) + count($d//li) + count($d//h1)")
    return rows.select(tree.key_of("p0").alias("page_id"), F.col("val").cast("long").alias("n"))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, CAST(count(*) AS BIGINT) AS n, CAST(sum(CAST(value AS DECIMAL(18,4))) AS DECIMAL(18,2)) AS s FROM events GROUP BY date_trunc('day', ts) HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR")
def acts_late(spark, sf_dir):
    """Windows counted on a stream that stops, gets rows a window late, and goes on from its checkpoint: what the watermark has
    closed is out once, late rows change nothing, and windows still open are not out yet."""
    events = _events(spark, sf_dir)
    source, out, state = (place(spark, f"late-{x}") for x in ("source", "out", "state"))
    late = events.where(F.col("ts") < events.agg((F.max("ts") - F.expr("INTERVAL 2 DAYS")).alias("t")).first().t)
    for rows in (events, late, events.limit(0)):
        rows.write.mode("append").parquet(source)
        streaming.drain(streaming.counts(store.stream(spark, source, events.schema)), out, state)
    return _shown(spark.read.schema("start timestamp, n long, s decimal(28,4)").parquet(out))


@query(None)
def measure_shuffle(spark, sf_dir):
    """Bytes shuffled and spilled by queries 1 and 13, by setting."""
    rows = []
    for workload, make, settings in (("w01", tree.w1, tree.SETTINGS), ("w13", tree.w13, {"spark": Options(), "no_split": Options(split=False)})):
        for name, options in settings.items():
            moved = measure.moved(spark, lambda make=make, options=options: make(spark, sf_dir, options))
            rows.append((workload, name, moved["shuffled"], moved["spilled"]))
    return spark.createDataFrame(rows, "workload string, setting string, shuffled long, spilled long")


@udtf(returnType="kind string, prop string, level int")
class ShredPage:
    def eval(self, html: str):
        for _, level, kind, prop, _ in encode.Shredder().tree(html or ""):
            yield kind, prop, level


@query("SELECT page_id, CAST(len(regexp_extract_all(html, '<p[ >]')) AS BIGINT) AS n FROM pages WHERE len(regexp_extract_all(html, '<p[ >]')) > 0")
def udtf_shred(spark, sf_dir):
    """The shredder as a table function in SQL, by a lateral join."""
    ship(spark)
    spark.udtf.register("shred_page", ShredPage)
    encode.table(spark, sf_dir, "pages").createOrReplaceTempView("pages_to_shred")
    return spark.sql("SELECT page_id, count(*) AS n FROM pages_to_shred, LATERAL shred_page(html) WHERE kind = 'elem' AND prop = 'p' GROUP BY page_id")


__all__ = ["ORACLES", "QUERIES", "paths"]
