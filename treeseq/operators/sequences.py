"""Operators on sequences: positions, truth, comparisons, set operations, order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..schema import atoms, seq
from . import numbering

NUMBER = "^\\s*[+-]?([0-9]+([.][0-9]*)?|[.][0-9]+)([eE][+-]?[0-9]+)?\\s*$"


def number(c: Column) -> Column:
    """A text's number, null if it is none; the spelling is tested first, so nothing but a number passes."""
    return F.when(c.rlike(NUMBER), c.try_cast("double"))


def spelled(x: Column) -> Column:
    """One spelling of a number: integers without a point, others as the shortest decimal."""
    whole = (x == F.floor(x)) & (F.abs(x) < 1e15)
    return F.when(whole, x.cast("long").cast("string")).otherwise(F.regexp_replace(F.regexp_replace(F.round(x, 9).cast("decimal(38,9)").cast("string"), "0+$", ""), "[.]$", ""))


def at(q: DataFrame, place: int, dense: bool = False) -> DataFrame:
    q = q if dense else numbering.ranked(q)
    return q.where(F.col("pos") == place).withColumn("pos", F.lit(1).cast("long"))


def last(q: DataFrame) -> DataFrame:
    w = Window.partitionBy("iter").orderBy(F.col("pos").desc())
    return seq(q.withColumn("_r", F.row_number().over(w)).where("_r = 1").withColumn("pos", F.lit(1).cast("long")))


def subsequence(q: DataFrame, start: int, length: int | None = None) -> DataFrame:
    q = numbering.ranked(q)
    keep = F.col("pos") >= start
    if length is not None:
        keep &= F.col("pos") < start + length
    return numbering.ranked(q.where(keep))


def reverse(q: DataFrame) -> DataFrame:
    return seq(numbering.ranked(q.withColumn("_key", F.col("pos")), [F.col("_key").desc()]))


def remove(q: DataFrame, place: int) -> DataFrame:
    return numbering.ranked(numbering.ranked(q).where(F.col("pos") != place))


def insert_before(q: DataFrame, place: int, new: DataFrame) -> DataFrame:
    a, b = numbering.ranked(q), numbering.ranked(new)
    a = a.withColumn("_o", F.when(F.col("pos") < place, 0).otherwise(2))
    return seq(numbering.ranked(a.unionAll(b.withColumn("_o", F.lit(1))), ["_o", "pos"]))


def index_of(q: DataFrame, value: DataFrame) -> DataFrame:
    hit = numbering.ranked(q).join(value.select("iter", F.col("val").alias("_v")), "iter").where(canonical(F.col("val")) == canonical(F.col("_v")))
    return atoms(hit.select("iter", F.col("pos").alias("_p")), F.col("_p"), F.col("_p"))


def canonical(c: Column) -> Column:
    """Equal numbers in equal spelling, other texts as they are."""
    n = number(c)
    return F.when(n.isNotNull(), spelled(n)).otherwise(c)


def truth(q: DataFrame) -> DataFrame:
    """Iterations in which a sequence is true: it has an item, and is not just one false, empty, zero or NaN atom."""
    false = F.col("val").isin("", "false", "0", "NaN") | (number(F.col("val")) == 0)
    per = q.groupBy("iter").agg(F.count("*").alias("n"), F.max(F.when(F.col("pre").isNull() & false, 1).otherwise(0)).alias("f"))
    return per.where("NOT (n = 1 AND f = 1)").select("iter")


def present(q: DataFrame) -> DataFrame:
    return q.select("iter").distinct()


def absent(q: DataFrame, loop: DataFrame) -> DataFrame:
    return loop.join(present(q), "iter", "left_anti")


def truth_items(loop: DataFrame, true: DataFrame) -> DataFrame:
    """`true` or `false` in every iteration."""
    marked = loop.join(true.select("iter", F.lit("true").alias("_t")).distinct(), "iter", "left")
    return atoms(marked, F.coalesce("_t", F.lit("false")))


def general(left: DataFrame, right: DataFrame, op: str) -> DataFrame:
    """Iterations in which some pair of items compares. Both sides hold atoms (see functions.atomise).

    `=` is an equi-join on canonical values. Orders need only the extremes of an iteration, by number if both sides are
    numbers, else by text. `!=` fails only if both sides hold one and the same single value.
    """
    if op == "=":
        a, b = (q.select("iter", canonical(F.col("val")).alias("v")).distinct() for q in (left, right))
        return a.join(b, ["iter", "v"], "left_semi").select("iter").distinct()
    n = number(F.col("val"))

    def ends(q, s):
        v = canonical(F.col("val"))
        return q.groupBy("iter").agg(*(f(x).alias(f"{s}_{m}{k}") for m, f in (("lo", F.min), ("hi", F.max)) for k, x in (("n", n), ("v", F.when(n.isNull(), F.col("val"))), ("c", v))))

    both = ends(left, "a").join(ends(right, "b"), "iter")
    if op == "!=":
        same = (F.col("a_loc") == F.col("a_hic")) & (F.col("b_loc") == F.col("b_hic")) & (F.col("a_loc") == F.col("b_loc"))
        return both.where(~same).select("iter")
    test = {"<": lambda k: F.col(f"a_lo{k}") < F.col(f"b_hi{k}"), "<=": lambda k: F.col(f"a_lo{k}") <= F.col(f"b_hi{k}"), ">": lambda k: F.col(f"a_hi{k}") > F.col(f"b_lo{k}"), ">=": lambda k: F.col(f"a_hi{k}") >= F.col(f"b_lo{k}")}[op]
    return both.where(F.coalesce(test("n"), F.lit(False)) | F.coalesce(test("v"), F.lit(False))).select("iter")


def against(q: DataFrame, op: str, const: str) -> DataFrame:
    """Iterations in which some item compares with a constant, as `general` has it: each item by itself, no second side."""
    v, n, c = F.col("val"), number(F.col("val")), F.lit(const)
    if op in ("=", "!="):
        test = canonical(v) == canonical(c)
        test = test if op == "=" else ~test
    else:
        f = {"<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}[op]
        test = F.when(number(c).isNotNull(), f(n, number(c))).otherwise(n.isNull() & f(v, c))
    return q.where(test).select("iter").distinct()


def node_compare(left: DataFrame, right: DataFrame, op: str) -> DataFrame:
    """`is`, `<<`, `>>` of single nodes, as true or false; nothing where a side is empty."""
    a = left.select("iter", F.col("pre").alias("_a"))
    b = right.select("iter", F.col("pre").alias("_b"))
    test = {"is": F.col("_a") == F.col("_b"), "<<": F.col("_a") < F.col("_b"), ">>": F.col("_a") > F.col("_b")}[op]
    return atoms(a.join(b, "iter").withColumn("_t", test), F.col("_t"))


def _nodes(df: DataFrame) -> DataFrame:
    return df.select("iter", F.col("pre").alias("pos"), "pre", F.lit(None).cast("string").alias("val"))


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    return _nodes(a.select("iter", "pre").unionAll(b.select("iter", "pre")).distinct())


def intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    return _nodes(a.select("iter", "pre").distinct().join(b.select("iter", "pre"), ["iter", "pre"], "left_semi"))


def except_(a: DataFrame, b: DataFrame) -> DataFrame:
    return _nodes(a.select("iter", "pre").distinct().join(b.select("iter", "pre"), ["iter", "pre"], "left_anti"))


def distinct_values(q: DataFrame) -> DataFrame:
    """Each value once, where it comes first."""
    first = q.groupBy("iter", canonical(F.col("val")).alias("_v")).agg(F.min(F.struct("pos", "val")).alias("f"))
    return seq(numbering.ranked(first.select("iter", F.col("f.pos").alias("_p"), F.lit(None).cast("long").alias("pre"), F.col("f.val").alias("val")), ["_p"]))


def order_by(bound_map: DataFrame, keys: DataFrame, descending: bool = False) -> DataFrame:
    """The scope map with an order of inner iterations inside each outer one: by key (numbers first, by value), then as before."""
    k = keys.select(F.col("iter").alias("inner"), "val")
    n = number(F.col("val"))
    cols = [n.desc() if descending else n, F.col("val").desc() if descending else F.col("val"), F.col("inner")]
    w = Window.partitionBy("outer").orderBy(*cols)
    return bound_map.join(k, "inner", "left").withColumn("rank", F.row_number().over(w)).select("outer", "inner", "rank")


def nearest_before(q: DataFrame, is_left: Column, keep: str) -> DataFrame:
    """As-of: for each right row the latest left row before it in its iteration, by one window and no join."""
    w = Window.partitionBy("iter").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    return q.withColumn("nearest", F.last(F.when(is_left, F.col(keep)), ignorenulls=True).over(w)).where(~is_left)
