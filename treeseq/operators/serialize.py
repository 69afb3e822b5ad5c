"""Results as text: a node's subtree in tags, an atom as it is."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schema import Live, Options, facts, known
from . import paths


def escaped(c: Column) -> Column:
    for raw, safe in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;"), ('"', "&quot;"), ("'", "&apos;")):
        c = F.replace(c, F.lit(raw), F.lit(safe))
    return c


def _write(nodes: Column) -> Column:
    """Text of an array of (pre, level, kind, prop) sorted by pre: an element is closed before the next node on its level or above."""
    start = F.struct(F.lit("").alias("out"), F.array().cast("array<struct<level:int,tag:string>>").alias("open"), F.lit(False).alias("bare"))

    def close(acc, level):
        """Text that ends the open elements from `level` down; the innermost one is a leaf if nothing has followed its tag."""
        going = F.reverse(F.filter(acc["open"], lambda e: e["level"] >= level))
        ends = F.array_join(F.transform(going, lambda e, i: F.when((i == 0) & acc["bare"], "/>").otherwise(F.concat(F.lit("</"), e["tag"], F.lit(">")))), "")
        # a tag that stays open and gets its first content ends here
        return F.when(F.size(going) > 0, ends).when(acc["bare"], ">").otherwise("")

    def add(acc, n):
        attr = n["kind"] == "attr"
        mark = F.concat(F.lit(" "), F.substring_index(n["prop"], "=", 1), F.lit('="'), escaped(F.regexp_extract(n["prop"], "(?s)^[^=]*=(.*)$", 1)), F.lit('"'))
        body = F.when(n["kind"] == "elem", F.concat(F.lit("<"), n["prop"])).when(n["kind"] == "comment", F.concat(F.lit("<!--"), n["prop"], F.lit("-->"))).otherwise(escaped(n["prop"]))
        stays = F.filter(acc["open"], lambda e: e["level"] < n["level"])
        own = F.struct(n["level"].alias("level"), n["prop"].alias("tag"))
        return F.struct(
            F.concat(acc["out"], F.when(attr, mark).otherwise(F.concat(close(acc, n["level"]), body))).alias("out"),
            F.when(attr, acc["open"]).when(n["kind"] == "elem", F.concat(stays, F.array(own))).otherwise(stays).alias("open"),
            F.when(attr, acc["bare"]).otherwise(n["kind"] == "elem").alias("bare"),
        )

    return F.aggregate(nodes, start, add, lambda acc: F.concat(acc["out"], close(acc, F.lit(0))))


def items(q: DataFrame, live: Live, options: Options = Options()) -> DataFrame:
    """(iter, pos, xml) of every item."""
    keyed = known(q.where("pre IS NOT NULL").select(F.struct("iter", "pos").alias("iter"), "pre"), facts(q))
    out = q.where("pre IS NULL").select("iter", "pos", escaped(F.col("val")).alias("xml"))
    for part in live.parts(options.split, facts(q).parts):
        found = paths.below(keyed, part, options)[0].select("iter", F.struct("pre", (F.col("level") - F.col("c_level")).alias("level"), "kind", "prop").alias("n"))
        # attributes come right after their element, so rank order is text order
        per = found.groupBy("iter").agg(_write(F.sort_array(F.collect_list("n"))).alias("xml"))
        out = out.unionAll(per.select("iter.iter", "iter.pos", "xml"))
    return out


def to_text(q: DataFrame, live: Live, options: Options = Options(), by: str = "") -> DataFrame:
    """(iter, xml): the items of each iteration in a row."""
    parts = items(q, live, options)
    return parts.groupBy("iter").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("pos", "xml"))), lambda x: x["xml"]), by).alias("xml"))
