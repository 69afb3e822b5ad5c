"""Dense and order-keeping numbers for ordered tables, and prefix sums, without a one-task sort."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut


def _spread(df: DataFrame, keys: list[str], name: str) -> DataFrame:
    """Range-sorted rows with an ordered, gapped id: partition in the high bits, row in the low 33."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sorted_ = df.repartitionByRange(n, *keys).sortWithinPartitions(*keys)
    return cut(sorted_.withColumn(name, F.monotonically_increasing_id()), "numbered")  # written: the id hangs on the partitioning


def ordered_id(df: DataFrame, keys: list[str], name: str = "n") -> DataFrame:
    """Unique and order-keeping, with gaps."""
    return _spread(df, keys, name)


def dense(df: DataFrame, keys: list[str], how: str = "twopass", name: str = "n") -> DataFrame:
    """Numbers from 0 in the order of keys. rank: one sort in one task, for small inputs. arith: iter x greatest pos + pos,
    with gaps (keys are an iteration and a position). twopass: range sort, rows per partition, offsets. struct: the keys
    themselves. ordered_id: first half of twopass."""
    if how == "rank":
        return df.withColumn(name, (F.row_number().over(Window.orderBy(*keys)) - 1).cast("long"))
    if how == "arith":
        it, pos = keys
        widest = df.agg(F.coalesce(F.max(pos), F.lit(0)).alias("_w"))
        return df.crossJoin(F.broadcast(widest)).withColumn(name, F.col(it) * (F.col("_w") + 1) + F.col(pos)).drop("_w")
    if how == "struct":
        return df.withColumn(name, F.struct(*keys))
    if how == "ordered_id":
        return ordered_id(df, keys, name)
    if how != "twopass":
        raise ValueError(f"no numbering named {how}")
    rows = _spread(df, keys, "_id")
    part = F.shiftright("_id", 33)
    counts = rows.groupBy(part.alias("_p")).agg(F.count("*").alias("_c"))
    # one row a partition: the running sum is tiny whatever the input
    offsets = counts.withColumn("_o", F.sum("_c").over(Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1))).select("_p", F.coalesce("_o", F.lit(0)).alias("_o"))
    low = F.col("_id").bitwiseAND((1 << 33) - 1)
    return rows.withColumn("_p", part).join(F.broadcast(offsets), "_p").withColumn(name, F.col("_o") + low).drop("_p", "_o", "_id")


def prefix_sum(df: DataFrame, keys: list[str], value: Column, group: list[str] | None = None, how: str = "twopass", name: str = "before") -> DataFrame:
    """Sum of value over the rows before, inside each group. rank: a window a group; twopass: groups may be of any size."""
    group = group or []
    if how == "rank":
        w = (Window.partitionBy(*group) if group else Window.partitionBy()).orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
        return df.withColumn(name, F.coalesce(F.sum(value).over(w), F.lit(0)).cast("long"))
    rows = _spread(df.withColumn("_v", value.cast("long")), [*group, *keys], "_id").withColumn("_p", F.shiftright("_id", 33))
    sums = rows.groupBy(*group, "_p").agg(F.sum("_v").alias("_s"))
    before = F.sum("_s").over(Window.partitionBy(*group).orderBy("_p").rowsBetween(Window.unboundedPreceding, -1))
    offsets = sums.select(*group, "_p", F.coalesce(before, F.lit(0)).alias("_o"))
    inside = F.sum("_v").over(Window.partitionBy(*group, "_p").orderBy("_id").rowsBetween(Window.unboundedPreceding, -1))
    rows = rows.withColumn("_i", F.coalesce(inside, F.lit(0))).join(offsets, [*group, "_p"])
    return rows.withColumn(name, F.col("_o") + F.col("_i")).drop("_id", "_p", "_o", "_i", "_v")


def numbered_sums(df: DataFrame, keys: list[str], value: Column, number: str, before: str) -> DataFrame:
    """Dense numbers from 0 and the sum of value over the rows before, both from one range sort."""
    rows = _spread(df.withColumn("_v", value.cast("long")), keys, "_id").withColumn("_p", F.shiftright("_id", 33))
    sums = rows.groupBy("_p").agg(F.sum("_v").alias("_s"), F.count("*").alias("_c"))
    ahead = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)  # a row a partition
    offsets = F.broadcast(sums.select("_p", F.coalesce(F.sum("_s").over(ahead), F.lit(0)).alias("_so"), F.coalesce(F.sum("_c").over(ahead), F.lit(0)).alias("_co")))
    inside = F.coalesce(F.sum("_v").over(Window.partitionBy("_p").orderBy("_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = rows.withColumn("_i", inside).join(offsets, "_p")
    low = F.col("_id").bitwiseAND((1 << 33) - 1)
    return rows.withColumns({number: F.col("_co") + low, before: F.col("_so") + F.col("_i")}).drop("_v", "_id", "_p", "_so", "_co", "_i")


def ranked(seq: DataFrame, keys: list | None = None) -> DataFrame:
    """SEQ with dense positions from 1 in each iteration."""
    w = Window.partitionBy("iter").orderBy(*(keys or ["pos"]))
    return seq.withColumn("pos", F.row_number().over(w).cast("long"))


def broken_axes(node: DataFrame) -> DataFrame:
    """Pairs of nodes of a fragment whose ranges overlap without nesting: none, however much sizes are over-estimated."""
    a, b = node.alias("a"), node.alias("b")
    cross = (F.col("b.pre") > F.col("a.pre")) & (F.col("b.pre") <= F.col("a.pre") + F.col("a.size")) & (F.col("b.pre") + F.col("b.size") > F.col("a.pre") + F.col("a.size"))
    return a.join(b, (F.col("a.frag") == F.col("b.frag")) & cross).select(F.col("a.pre").alias("pre"), F.col("b.pre").alias("other"))
