"""Joins of points with the intervals that hold them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Rows that a broadcast may have, by a bound the caller holds: beside an equality, and where every pair of rows is tested.
BROADCAST_ROWS, FEW = 100_000, 64


def blocks(lo: Column, hi: Column, levels: int) -> Column:
    """The aligned power-of-two blocks that tile [lo, hi]: at most two a level. Array of (level, number).

    From both ends inwards, as in a segment tree: at level j an odd left end and an even right end each give a block.
    """
    start = F.struct(lo.alias("a"), (hi + 1).alias("b"), F.array().cast("array<struct<level:int,number:bigint>>").alias("out"))

    def climb(acc, j):
        a, b = acc["a"], acc["b"]
        left, right = (a < b) & (a % 2 == 1), (a < b) & (b % 2 == 1)
        block = lambda x: F.array(F.struct(j.cast("int").alias("level"), x.cast("long").alias("number")))
        out = F.when(left, F.concat(acc["out"], block(a))).otherwise(acc["out"])
        after = F.when(left, a + 1).otherwise(a)
        take = right & (after < b)
        out = F.when(take, F.concat(out, block(b - 1))).otherwise(out)
        return F.struct(F.shiftright(after, 1).alias("a"), F.shiftright(F.when(take, b - 1).otherwise(b), 1).alias("b"), out.alias("out"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(levels - 1)), start, climb, lambda acc: acc["out"])


def within(points: DataFrame, intervals: DataFrame, point: str, lo: str, hi: str, keys: list[str] | None = None, levels: int = 42) -> DataFrame:
    """Every (point row, interval row) with lo <= point <= hi and equal keys, by equi-joins only.

    An interval is exploded to its blocks, a point to its block on each level that some interval uses; a point lies in
    exactly one block of each interval that holds it, so no pair comes twice and no residual test is needed.
    """
    keys = keys or []
    tiled = intervals.withColumn("_b", F.explode(blocks(F.col(lo), F.col(hi), levels))).select("*", F.col("_b.level").alias("_level"), F.col("_b.number").alias("_block")).drop("_b")
    used = intervals.select(F.explode(blocks(F.col(lo), F.col(hi), levels)).alias("_b")).agg(F.sort_array(F.collect_set("_b.level")).alias("_levels"))  # one row, at most `levels` long
    spread = points.crossJoin(F.broadcast(used)).withColumn("_level", F.explode("_levels")).drop("_levels").withColumn("_block", F.expr(f"shiftright({point}, _level)"))
    return spread.join(tiled, [*keys, "_level", "_block"]).drop("_level", "_block")


def banded(points: DataFrame, intervals: DataFrame, point: str, lo: str, hi: str, keys: list[str]) -> DataFrame:
    """The same by an equi-join on keys with the band as residual: for many small groups."""
    return points.join(intervals, keys).where((F.col(point) >= F.col(lo)) & (F.col(point) <= F.col(hi)))


def blocked(points: DataFrame, intervals: DataFrame, point: str, lo: str, hi: str, shift: int) -> DataFrame:
    """The same for intervals of up to 2 ^ shift + 1 ranks: an equi-join on blocks of 2 ^ shift, of which such an interval touches
    two or three and a point lies in one, with the band as residual."""
    tiled = intervals.withColumn("_block", F.explode(F.sequence(F.shiftright(lo, shift), F.shiftright(hi, shift))))
    band = (F.col(point) >= F.col(lo)) & (F.col(point) <= F.col(hi))
    return points.withColumn("_block", F.shiftright(point, shift)).join(tiled, "_block").where(band).drop("_block")


def few(points: DataFrame, intervals: DataFrame, point: str, lo: str, hi: str, keys: list[str] | None = None) -> DataFrame:
    """The same with the intervals broadcast; the caller has made sure that they are few."""
    band = (F.col(point) >= F.col(lo)) & (F.col(point) <= F.col(hi))
    return points.join(F.broadcast(intervals), keys).where(band) if keys else points.join(F.broadcast(intervals), band)


def swept(points: DataFrame, intervals: DataFrame, point: str, lo: str, hi: str, keys: list[str]) -> DataFrame:
    """Points inside at least one interval of their group, each once: the running maximum of ends over earlier starts."""
    events = points.select(*keys, F.col(point).alias("_at"), F.lit(1).alias("_kind"), F.lit(None).cast("long").alias("_end")).unionAll(intervals.select(*keys, F.col(lo).alias("_at"), F.lit(0).alias("_kind"), F.col(hi).alias("_end")))
    reach = F.max("_end").over(Window.partitionBy(*keys).orderBy("_at", "_kind").rowsBetween(Window.unboundedPreceding, 0))
    hit = events.withColumn("_reach", reach).where((F.col("_kind") == 1) & (F.col("_reach") >= F.col("_at"))).select(*keys, F.col("_at").alias(point))
    return points.join(hit, [*keys, point], "left_semi")
