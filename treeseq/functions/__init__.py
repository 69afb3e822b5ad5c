"""Functions on sequences, for all iterations at once."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators import numbering, paths
from ..operators.sequences import number, spelled
from ..schema import Live, Options, atoms, facts, known, seq

EXTERNAL: dict = {}


def register(name: str, function) -> None:
    """A Python scalar (or a pandas UDF) as a function of single values."""
    EXTERNAL[name] = function if hasattr(function, "returnType") else F.udf(function, "string")


def string_values(nodes: DataFrame, live: Live, options: Options = Options()) -> DataFrame:
    """(iter, pos, text): text nodes below each node item, in order; a leaf's own text, an attribute's value."""
    out = None
    what = facts(nodes)
    items = known(nodes.where("pre IS NOT NULL").select(F.struct("iter", "pos", "pre").alias("iter"), "pre"), what)
    text = F.when(F.col("kind") == "attr", F.regexp_extract("prop", "(?s)^[^=]*=(.*)$", 1)).otherwise(F.col("prop"))
    parts = live.parts(options.split, what.parts)
    if len(parts) == 1 and parts[0].profile and what.widest == 0:  # nothing lies below: each speaks for itself, by one look
        named = F.broadcast(items) if what.rows is not None and what.rows <= paths.rangejoin.BROADCAST_ROWS else items
        own = named.join(parts[0].named(what.span, what.names).select("pre", "kind", "prop"), "pre")
        return own.select("iter.iter", "iter.pos", F.when(F.col("kind") == "elem", F.lit("")).otherwise(text).alias("text"))
    if len(parts) == 1 and parts[0].wide is not None and what.names and what.widest is not None and what.widest <= 1 and options.path != "stepwise":
        # leaves, whose texts know them: no look at the leaves, and one text each
        span = (what.span[0], what.span[1] + 1) if what.span is not None else None
        texts = parts[0].named(span, paths.texts_of(what.names)).select(F.col("parent").alias("pre"), F.col("prop").alias("text"))
        named = F.broadcast(items) if what.rows is not None and what.rows <= paths.rangejoin.BROADCAST_ROWS else items
        if {kind for kind, _ in what.names} == {"elem"}:
            found = named.join(texts, "pre", "left") if named is items else items.join(named.join(texts, "pre").select("iter", "text"), "iter", "left")
            return found.select("iter.iter", "iter.pos", F.coalesce("text", F.lit("")).alias("text"))
    for part in parts:
        found, _ = paths.below(items, part, options, F.col("kind") != "elem")
        # an attribute speaks only for itself, a comment not for what holds it
        own = (F.col("kind") == "text") | (F.col("pre") == F.col("c_pre"))
        found = found.where(own).select("iter", "pre", text.alias("t"))
        out = found if out is None else out.unionAll(found)
    joined = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("pre", "t"))), lambda x: x["t"]), "")
    per = out.groupBy("iter").agg(joined.alias("text"))
    whole = items.select("iter").join(per, "iter", "left")
    return whole.select("iter.iter", "iter.pos", F.coalesce("text", F.lit("")).alias("text"))


def atomise(q: DataFrame, live: Live, options: Options = Options()) -> DataFrame:
    """Nodes replaced by their string values."""
    values = string_values(q, live, options).select("iter", "pos", F.lit(None).cast("long").alias("pre"), F.col("text").alias("val"))
    return seq(q.where("pre IS NULL")).unionAll(values)


def per_loop(loop: DataFrame, counted: DataFrame, empty: str | None) -> DataFrame:
    """One atom an iteration; iterations without one get `empty`, or nothing if that is null."""
    if empty is None:
        return atoms(counted.where("v IS NOT NULL"), F.col("v"))
    return atoms(loop.join(counted, "iter", "left"), F.coalesce(F.col("v").cast("string"), F.lit(empty)))


def count(q: DataFrame, loop: DataFrame) -> DataFrame:
    return per_loop(loop, q.groupBy("iter").agg(F.count("*").alias("v")), "0")


def _numbers(q: DataFrame) -> Column:
    return number(F.col("val"))


def sum_(q: DataFrame, loop: DataFrame) -> DataFrame:
    """Exact: decimal addends, so no order of rows shows."""
    d = F.sum(_numbers(q).cast("decimal(38,9)"))
    return per_loop(loop, q.groupBy("iter").agg(spelled(d.cast("double")).alias("v")), "0")


def avg(q: DataFrame, loop: DataFrame) -> DataFrame:
    a = F.sum(_numbers(q).cast("decimal(38,9)")).cast("double") / F.count("val")
    return per_loop(loop, q.groupBy("iter").agg(spelled(F.round(a, 6)).alias("v")), None)


def extreme(q: DataFrame, loop: DataFrame, least: bool) -> DataFrame:
    f = F.min if least else F.max
    v = F.coalesce(spelled(f(_numbers(q))), f("val"))
    return per_loop(loop, q.groupBy("iter").agg(v.alias("v")), None)


def string_join(q: DataFrame, loop: DataFrame, by: str) -> DataFrame:
    v = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("pos", "val"))), lambda x: x["val"]), by)
    return per_loop(loop, q.groupBy("iter").agg(v.alias("v")), "")


def string(q: DataFrame, loop: DataFrame) -> DataFrame:
    """The single item's text, empty where there is none."""
    return per_loop(loop, q.select("iter", F.col("val").alias("v")), "")


def name(q: DataFrame, live: Live) -> DataFrame:
    out = None
    for part in live.parts(True, facts(q).parts):
        tags = part.nodes.where("kind IN ('elem', 'attr')").select("pre", F.regexp_extract("prop", "^[^=]*", 0).alias("tag"))
        found = q.where("pre IS NOT NULL").join(tags, "pre").select("iter", "pos", F.lit(None).cast("long").alias("pre"), F.col("tag").alias("val"))
        out = found if out is None else out.unionAll(found)
    return out


def root(q: DataFrame, live: Live) -> DataFrame:
    out = None
    for part in live.parts(True, facts(q).parts):
        frag = q.where("pre IS NOT NULL").join(part.nodes.select("pre", "frag"), "pre").select("iter", "frag")
        found = frag.join(part.nodes.where("level = 0").select("frag", "pre"), "frag").select("iter", "pre")
        out = found if out is None else out.unionAll(found)
    return known(paths.in_document_order(out), facts(q).with_(rows=None, apart=False, span=None, widest=None, names=None, once=False, tops=False))


def map_value(q: DataFrame, f) -> DataFrame:
    """A scalar function of each atom."""
    return q.withColumn("val", f(F.col("val")).cast("string"))


def pairwise(a: DataFrame, b: DataFrame, f) -> DataFrame:
    """A scalar function of the single atoms of two sequences; nothing where a side is empty."""
    x = a.select("iter", F.col("val").alias("_a"))
    y = b.select("iter", F.col("val").alias("_b"))
    return atoms(x.join(y, "iter").withColumn("_v", f(F.col("_a"), F.col("_b"))).where("_v IS NOT NULL"), F.col("_v"))


def arithmetic(op: str):
    def f(a, b):
        x, y = number(a), number(b)
        z = F.when(y != 0, y)
        r = {"+": x + y, "-": x - y, "*": x * y, "div": x / z, "mod": x % z}[op]
        return spelled(F.round(r, 9))

    return f


def range_to(a: DataFrame, b: DataFrame) -> DataFrame:
    x = a.select("iter", number(F.col("val")).cast("long").alias("_a"))
    y = b.select("iter", number(F.col("val")).cast("long").alias("_b"))
    rows = x.join(y, "iter").where("_a <= _b").select("iter", F.posexplode(F.sequence("_a", "_b")).alias("p", "v"))
    return atoms(rows, F.col("v"), (F.col("p") + 1).cast("long"))


def tokenize(q: DataFrame, pattern: str) -> DataFrame:
    parts = F.posexplode(F.filter(F.split("val", pattern), lambda t: F.length(t) > 0))
    rows = q.select("iter", F.col("pos").alias("_q"), parts.alias("_p", "val")).withColumn("pre", F.lit(None).cast("long"))
    return seq(numbering.ranked(rows.withColumn("pos", F.lit(0)), ["_q", "_p"]))


#: Functions of single texts by name.
TEXT = {
    "upper-case": F.upper,
    "lower-case": F.lower,
    "string-length": F.length,
    "normalize-space": lambda c: F.trim(F.regexp_replace(c, r"\s+", " ")),
    "year-from-date": lambda c: F.year(c.try_cast("date")),
    "month-from-date": lambda c: F.month(c.try_cast("date")),
    "day-from-date": lambda c: F.day(c.try_cast("date")),
    "number": lambda c: F.coalesce(spelled(number(c)), F.lit("NaN")),
    "round": lambda c: spelled(F.floor(number(c) + 0.5).cast("double")),
    "floor": lambda c: spelled(F.floor(number(c)).cast("double")),
    "ceiling": lambda c: spelled(F.ceil(number(c)).cast("double")),
    "abs": lambda c: spelled(F.abs(number(c))),
}
#: Functions of two texts; those that give truth come as true or false.
TEXT2 = {
    "contains": lambda a, b: F.contains(a, b),
    "starts-with": lambda a, b: F.startswith(a, b),
    "ends-with": lambda a, b: F.endswith(a, b),
    "matches": lambda a, b: F.regexp(a, b),
    "concat": lambda a, b: F.concat(a, b),
    "substring-before": lambda a, b: F.when(F.contains(a, b), F.expr("substring_index(_a, _b, 1)")).otherwise(""),
    "days-between": lambda a, b: F.datediff(b.try_cast("date"), a.try_cast("date")),
}
