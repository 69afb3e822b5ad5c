"""Trees from tables: records, lines, JSON members and HTML as node relations.

A fragment of a many-fragment carrier owns the ranks from key << SHIFT on, so ranks need no global count (gaps are legal and
order is kept). The one-fragment market is numbered by prefix sums of record sizes, level by level.
"""

from __future__ import annotations

from html.parser import HTMLParser
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import numbering
from ..schema import NODE, NODE_COLUMNS
from ..session import ship

#: Ranks of a fragment, as a power of two; keys lie below KEYS either side of 0.
SHIFT = 24
KEYS = 1 << (62 - SHIFT)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def money(c: str) -> Column:
    return F.col(c).cast("decimal(18,2)").cast("string")


def day(c: str) -> Column:
    return F.date_format(c, "yyyy-MM-dd")


def text(c: str) -> Column:
    return F.coalesce(F.col(c).cast("string"), F.lit(""))


def node(pre, size, level, kind, prop, parent, owner=None) -> Column:
    """owner: the name of the element that a node is, or hangs on."""
    as_long = lambda x: (x if isinstance(x, Column) else F.lit(x)).cast("long")
    return F.struct(as_long(pre).alias("pre"), as_long(size).alias("size"), F.lit(level).cast("int").alias("level"), F.lit(kind).alias("kind"), (prop if isinstance(prop, Column) else F.lit(prop)).alias("prop"), as_long(parent).alias("parent"), F.lit(owner).cast("string").alias("owner"))


def record(tag: str, pre: Column, parent, level: int, fields: list[tuple[str, Column]], more=0) -> list[Column]:
    """An element with a leaf element a field; `more` nodes follow inside it."""
    out = [node(pre, F.lit(2 * len(fields)) + more, level, "elem", tag, parent, tag)]
    for i, (name, value) in enumerate(fields):
        out += [node(pre + 1 + 2 * i, 1, level + 1, "elem", name, pre, name), node(pre + 2 + 2 * i, 0, level + 2, "text", value, pre + 1 + 2 * i, name)]
    return out


def emit(rows: DataFrame, frag: Column, nodes: list[Column], owned: bool = False) -> DataFrame:
    return rows.select(frag.cast("long").alias("frag"), F.explode(F.array(*nodes)).alias("n")).select("frag", "n.*").select(*NODE_COLUMNS, *["owner"] * owned)


class Records(NamedTuple):
    """Rows that become a few nodes each: the record's name, the columns its nodes are made from (frag and first, its first rank,
    among them), and the nodes."""

    tag: str
    rows: DataFrame
    columns: list[str]
    nodes: list[Column]

    def emitted(self) -> DataFrame:
        return emit(self.rows, F.col("frag"), self.nodes)


def records(tag: str, rows: DataFrame, frag: Column, first: Column, columns: str, nodes: list[Column]) -> Records:
    return Records(tag, rows.withColumns({"frag": frag.cast("long"), "first": first.cast("long")}), ["frag", "first", *columns.split()], nodes)


def _all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    return out


def _line_order(lines: DataFrame) -> list[str]:
    """Keys repeat in this table, so lines go by number, then by every other column."""
    return ["l_linenumber", *(c for c in lines.columns if c not in ("l_linenumber", "l_orderkey"))]


def market(spark: SparkSession, sf_dir: str, how: str = "twopass") -> DataFrame:
    return _all([p.emitted() for p in market_records(spark, sf_dir, how)])


def market_records(spark: SparkSession, sf_dir: str, how: str = "twopass") -> list[Records]:
    """One tree of all star tables."""
    region, nation, customer, supplier, part, orders, lines = (table(spark, sf_dir, t) for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"))
    counts = nation.select("n_nationkey", "n_name", "n_regionkey")
    for t, k, c in ((customer, "c_nationkey", "nc"), (supplier, "s_nationkey", "ns")):
        counts = counts.join(t.groupBy(F.col(k).alias("n_nationkey")).agg(F.count("*").alias(c)), "n_nationkey", "left")
    nations = counts.fillna(0, ["nc", "ns"]).withColumn("n_size", 2 + 9 * F.col("nc") + 7 * F.col("ns"))
    sizes = nations.groupBy(F.col("n_regionkey").alias("r_regionkey")).agg(F.sum(F.col("n_size") + 1).alias("inner"))
    regions = region.join(sizes, "r_regionkey", "left").fillna(0, ["inner"]).withColumn("r_size", 2 + F.col("inner"))
    # regions and nations are fixed small tables of the schema
    regions = numbering.prefix_sum(regions, ["r_regionkey"], F.col("r_size") + 1, how="rank").withColumn("r_pre", F.lit(2) + F.col("before")).drop("before")
    nations = numbering.prefix_sum(nations, ["n_nationkey"], F.col("n_size") + 1, ["n_regionkey"], how="rank")
    nations = nations.join(regions.select(F.col("r_regionkey").alias("n_regionkey"), "r_pre"), "n_regionkey").withColumn("n_pre", F.col("r_pre") + 3 + F.col("before")).drop("before")
    base = F.broadcast(nations.select("n_nationkey", "n_pre", "nc"))
    customers = numbering.prefix_sum(customer, ["c_custkey"], F.lit(9), ["c_nationkey"], how).join(base, F.col("c_nationkey") == F.col("n_nationkey")).withColumn("pre", F.col("n_pre") + 3 + F.col("before"))
    suppliers = numbering.prefix_sum(supplier, ["s_suppkey"], F.lit(7), ["s_nationkey"], how).join(base, F.col("s_nationkey") == F.col("n_nationkey")).withColumn("pre", F.col("n_pre") + 3 + 9 * F.col("nc") + F.col("before"))
    per_order = lines.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count("*").alias("n_lines"))
    ordered = orders.join(per_order, "o_orderkey", "left").fillna(0, ["n_lines"])
    totals = regions.agg(F.sum(F.col("r_size") + 1).alias("in_regions")).crossJoin(ordered.agg(F.sum(13 * (F.col("n_lines") + 1)).alias("in_orders"))).crossJoin(part.agg((11 * F.count("*")).alias("in_parts"))).na.fill(0)
    ordered = numbering.prefix_sum(ordered, ["o_orderkey"], 13 * (F.col("n_lines") + 1), how=how)
    o_root, p_root = F.lit(2) + F.col("in_regions"), F.lit(3) + F.col("in_regions") + F.col("in_orders")
    ordered = ordered.crossJoin(F.broadcast(totals)).withColumns({"o_root": o_root, "pre": o_root + 1 + F.col("before")})
    rank = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*_line_order(lines))) - 1
    placed = lines.withColumn("no", rank).join(ordered.select(F.col("o_orderkey").alias("l_orderkey"), F.col("pre").alias("o_pre")), "l_orderkey").withColumn("pre", F.col("o_pre") + 13 + 13 * F.col("no"))
    parts = numbering.prefix_sum(part, ["p_partkey"], F.lit(11), how=how).crossJoin(F.broadcast(totals)).withColumns({"p_root": p_root, "pre": p_root + 1 + F.col("before")})
    none, zero = F.lit(None), F.lit(0)
    tops = [node(0, F.col("in_regions") + F.col("in_orders") + F.col("in_parts") + 3, 0, "elem", "market", none, "market"), node(1, F.col("in_regions"), 1, "elem", "regions", 0, "regions"), node(o_root, F.col("in_orders"), 1, "elem", "orders", 0, "orders"), node(p_root, F.col("in_parts"), 1, "elem", "parts", 0, "parts")]
    col = F.col
    first = col("pre")
    return [
        records("market", totals, zero, zero, "in_regions in_orders in_parts", tops),
        records("region", regions, zero, col("r_pre"), "r_pre r_name inner", record("region", col("r_pre"), 1, 2, [("name", text("r_name"))], col("inner"))),
        records("nation", nations, zero, col("n_pre"), "n_pre r_pre n_name nc ns", record("nation", col("n_pre"), col("r_pre"), 3, [("name", text("n_name"))], 9 * col("nc") + 7 * col("ns"))),
        records("customer", customers, zero, first, "pre n_pre c_custkey c_name c_acctbal c_mktsegment", record("customer", col("pre"), col("n_pre"), 4, [("custkey", text("c_custkey")), ("name", text("c_name")), ("acctbal", money("c_acctbal")), ("segment", text("c_mktsegment"))])),
        records("supplier", suppliers, zero, first, "pre n_pre s_suppkey s_name s_acctbal", record("supplier", col("pre"), col("n_pre"), 4, [("suppkey", text("s_suppkey")), ("name", text("s_name")), ("acctbal", money("s_acctbal"))])),
        records("order", ordered, zero, first, "pre o_root o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority n_lines", record("order", col("pre"), col("o_root"), 2, [("orderkey", text("o_orderkey")), ("custkey", text("o_custkey")), ("status", text("o_orderstatus")), ("total", money("o_totalprice")), ("date", day("o_orderdate")), ("priority", text("o_orderpriority"))], 13 * col("n_lines"))),
        records("line", placed, zero, first, "pre o_pre l_partkey l_suppkey l_quantity l_extendedprice l_returnflag l_shipdate", record("line", col("pre"), col("o_pre"), 3, [("partkey", text("l_partkey")), ("suppkey", text("l_suppkey")), ("qty", money("l_quantity")), ("price", money("l_extendedprice")), ("flag", text("l_returnflag")), ("shipdate", day("l_shipdate"))])),
        records("part", parts, zero, first, "pre p_root p_partkey p_name p_brand p_type p_retailprice", record("part", col("pre"), col("p_root"), 2, [("partkey", text("p_partkey")), ("name", text("p_name")), ("brand", text("p_brand")), ("type", text("p_type")), ("price", money("p_retailprice"))])),
    ]


def base_rank(key: str) -> Column:
    """A fragment's first rank. Keys that would run over are refused."""
    k = F.col(key).cast("long")
    return F.when((k < KEYS) & (k >= -KEYS), F.shiftleft(k, SHIFT)).when(k.isNotNull(), F.raise_error(F.concat(F.lit("key out of range for ranks: "), k.cast("string"))).cast("long"))


def room(size: Column) -> Column:
    """A root's size; a fragment that would run into the ranks of the next key is refused."""
    size = size.cast("long")
    return F.when(size < (1 << SHIFT), size).otherwise(F.raise_error(F.concat(F.lit("fragment too large for its ranks: "), size.cast("string"))).cast("long"))


def accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _all([p.emitted() for p in account_records(spark, sf_dir)])


def account_records(spark: SparkSession, sf_dir: str) -> list[Records]:
    """One tree a customer, with orders and lines."""
    customer, orders, lines = (table(spark, sf_dir, t) for t in ("customer", "orders", "lineitem"))
    per_order = lines.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count("*").alias("n"))
    ordered = orders.join(per_order, "o_orderkey", "left").fillna(0, ["n"]).withColumn("room", 5 + 5 * F.col("n"))
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, -1)
    ordered = ordered.withColumn("pre", base_rank("o_custkey") + 3 + F.coalesce(F.sum("room").over(w), F.lit(0)))
    sizes = ordered.groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.sum("room").alias("more"))
    customers = customer.join(sizes, "c_custkey", "left").fillna(0, ["more"])
    rank = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*_line_order(lines))) - 1
    placed = lines.withColumn("no", rank).join(ordered.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", F.col("pre").alias("o_pre")), "l_orderkey").withColumn("pre", F.col("o_pre") + 5 + 5 * F.col("no"))
    return [
        records("account", customers, F.col("c_custkey"), base_rank("c_custkey"), "c_custkey c_name more", record("account", base_rank("c_custkey"), F.lit(None), 0, [("name", text("c_name"))], room(F.col("more")))),
        records("order", ordered, F.col("o_custkey"), F.col("pre"), "o_custkey pre o_orderdate o_totalprice n", record("order", F.col("pre"), base_rank("o_custkey"), 1, [("date", day("o_orderdate")), ("total", money("o_totalprice"))], 5 * F.col("n"))),
        records("line", placed, F.col("o_custkey"), F.col("pre"), "o_custkey pre o_pre l_quantity l_extendedprice", record("line", F.col("pre"), F.col("o_pre"), 2, [("qty", money("l_quantity")), ("price", money("l_extendedprice"))])),
    ]


def _children(rows: DataFrame, key: str, order: list[str], tag: str, root: str, fields: list[tuple[str, Column]]) -> DataFrame:
    """One tree a key: a record a row, in order."""
    step = 1 + 2 * len(fields)
    roots = rows.groupBy(key).agg(F.count("*").alias("n"))
    placed = rows.withColumn("pre", base_rank(key) + 1 + step * (F.row_number().over(Window.partitionBy(key).orderBy(*order)) - 1))
    return emit(roots, F.col(key), [node(base_rank(key), room(step * F.col("n")), 0, "elem", root, F.lit(None))]).unionAll(emit(placed, F.col(key), record(tag, F.col("pre"), base_rank(key), 1, fields)))


def talks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _children(table(spark, sf_dir, "conversations"), "conv_id", ["turn", "role", "text"], "turn", "talk", [("role", text("role")), ("text", text("text"))])


def acts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return acts_of(table(spark, sf_dir, "events"))


def acts_of(events: DataFrame) -> DataFrame:
    """One tree a user, an element an event, JSON member k inside."""
    k = F.coalesce(F.get_json_object("props", "$.k"), F.lit(""))
    return _children(events, "user_id", ["ts", "event_id"], "event", "user", [("type", text("event_type")), ("value", F.col("value").cast("decimal(18,4)").cast("string")), ("k", k)])


def docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One tree a document, a leaf a line."""
    d = table(spark, sf_dir, "documents").withColumn("lines", F.split(F.coalesce("text", F.lit("")), "\n"))
    head = emit(d, F.col("doc_id"), record("doc", base_rank("doc_id"), F.lit(None), 0, [("lang", text("lang")), ("source", text("source"))], room(2 * F.size("lines"))))
    rows = d.select("doc_id", F.posexplode("lines").alias("no", "line")).withColumn("pre", base_rank("doc_id") + 5 + 2 * F.col("no"))
    body = emit(rows, F.col("doc_id"), [node(F.col("pre"), 1, 1, "elem", "line", base_rank("doc_id")), node(F.col("pre") + 1, 0, 2, "text", F.col("line"), F.col("pre"))])
    return head.unionAll(body)


def items(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = table(spark, sf_dir, "benchmark")
    return emit(b, F.col("item_id"), [node(base_rank("item_id"), 1, 0, "elem", "item", F.lit(None)), node(base_rank("item_id") + 1, 0, 1, "text", text("text"), base_rank("item_id"))])


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sequences only: an iteration a vector, an item a number."""
    e = table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("p", "x"))
    return e.select(F.col("vec_id").alias("iter"), (F.col("p") + 1).cast("long").alias("pos"), F.lit(None).cast("long").alias("pre"), F.round(F.col("x").cast("double"), 6).cast("decimal(18,6)").cast("string").alias("val"))


class Shredder(HTMLParser):
    """Forgiving rules: void elements hold nothing, a paragraph ends the open one, an end tag without a start is ignored, the end of
    input closes all; scripts and styles are one text; attributes are nodes right behind their element."""

    VOID = {"meta", "br", "img", "hr", "input", "link"}

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.rows, self.open = [], []

    def add(self, kind: str, prop: str) -> int:
        self.rows.append([1, len(self.open), kind, prop, self.open[-1] if self.open else None])
        return len(self.rows) - 1

    def handle_starttag(self, tag, attrs):
        if tag == "p" and any(self.rows[i][3] == "p" for i in self.open):
            self.handle_endtag("p")
        at = self.add("elem", tag)
        self.open.append(at)
        for name, value in attrs:
            self.add("attr", f"{name}={value or ''}")
        if tag in self.VOID:
            self.close(at)

    def handle_endtag(self, tag):
        if tag in self.VOID:
            return
        for i in reversed(self.open):
            if self.rows[i][3] == tag:
                while self.open and self.open[-1] >= i:
                    self.close(self.open[-1])
                return

    def close(self, at: int) -> None:
        self.open.remove(at)
        self.rows[at][0] = len(self.rows) - at

    def handle_data(self, data):
        if self.open:
            last = self.rows[-1]
            if last[2] == "text" and last[4] == self.open[-1]:
                last[3] += data
            else:
                self.add("text", data)

    def handle_comment(self, data):
        if self.open:
            self.add("comment", data)

    def tree(self, html: str) -> list[tuple]:
        """(size, level, kind, prop, parent place) in document order."""
        self.feed(html)
        self.close_all()
        return [(n - 1, level, kind, prop, parent) for n, level, kind, prop, parent in self.rows]

    def close_all(self):
        HTMLParser.close(self)
        while self.open:
            self.close(self.open[-1])


ARROW_NODE = pa.schema([("frag", pa.int64()), ("pre", pa.int64()), ("size", pa.int64()), ("level", pa.int32()), ("kind", pa.string()), ("prop", pa.string()), ("parent", pa.int64())])


def html(pages: DataFrame, key: str, column: str) -> DataFrame:
    """A tree a row; no shuffle. A row without a key gives no nodes: nothing could name them. Null pages are empty ones. Keys and
    pages too large for the ranks of a fragment are refused."""

    def work(batches):
        for b in batches:
            rows = []
            for k, text_ in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if k is None:
                    continue
                tree = Shredder().tree(text_ or "")
                if not -KEYS <= k < KEYS or len(tree) >= 1 << SHIFT:
                    raise ValueError(f"key {k} or its {len(tree)} nodes are out of the range of ranks")
                base = k << SHIFT
                rows += [(k, base + i, size, level, kind, prop, None if parent is None else base + parent) for i, (size, level, kind, prop, parent) in enumerate(tree)]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True) if rows else [[]] * 7, ARROW_NODE, strict=True)], schema=ARROW_NODE)

    ship(pages.sparkSession)
    return pages.select(key, column).mapInArrow(work, NODE)


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html(table(spark, sf_dir, "pages"), "page_id", "html")


CARRIERS = {"market": market, "accounts": accounts, "talks": talks, "docs": docs, "acts": acts, "items": items, "pages": pages}
#: Carriers made of records.
RECORDS = {"market": market_records, "accounts": account_records}
