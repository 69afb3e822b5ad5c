"""Element construction: a new root in every iteration over copies of its content."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row, Window
from pyspark.sql import functions as F

from ..schema import NODE_COLUMNS, Facts, Live, Options, Part, facts, known
from ..session import PLACES, cut, cut_in_turn, release
from . import axes, numbering, paths, rangejoin


def next_rank(live: Live) -> DataFrame:
    """One row: the first free rank and fragment. Every constructor numbers on from the part before it, so the last part tells;
    what a store knows of itself spares the look at it."""
    if live.profile is not None and not live.deltas:
        return live.persistent.sparkSession.range(1).select(F.lit(live.profile.top + 1).cast("long").alias("free"), F.lit(live.profile.last_frag + 1).cast("long").alias("free_frag"))
    out = None
    last = [live.persistent] if not live.deltas else [*([] if live.profile is not None else [live.persistent]), *live.deltas]
    for part in last:
        top = part.agg(F.max(F.col("pre") + F.col("size")).alias("p"), F.max("frag").alias("f"))
        out = top if out is None else out.unionAll(top)
    known_top, known_frag = (live.profile.top, live.profile.last_frag) if live.profile is not None else (-1, -1)
    return out.agg((F.greatest(F.max("p"), F.lit(known_top).cast("long")) + 1).alias("free"), (F.greatest(F.max("f"), F.lit(known_frag).cast("long")) + 1).alias("free_frag"))


def items_of(q: DataFrame) -> DataFrame:
    """Content items from 0 in each iteration; atoms next to each other are one text, parted by spaces. One window: an item is
    the number of items that have begun, so only atoms are grouped, and where their iteration lies already."""
    w = Window.partitionBy("iter").orderBy("pos")
    atom = F.col("pre").isNull()
    rows = q.withColumn("_b", F.when(atom & F.coalesce(F.lag(atom).over(w), F.lit(False)), 0).otherwise(1))
    rows = rows.withColumn("item", (F.sum("_b").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - 1).cast("long"))
    joined = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("pos", "val"))), lambda x: x["val"]), " ")
    texts = rows.where(atom).groupBy("iter", "item").agg(joined.alias("text")).select("iter", F.lit(None).cast("long").alias("pre"), "text", "item")
    return rows.where(~atom).select("iter", "pre", F.lit(None).cast("string").alias("text"), "item").unionAll(texts)


#: What is kept of an item's own node until it is copied.
TOP = ("c_frag", "c_pre", "c_size", "c_level")


def tops_of(items: DataFrame, what: Facts, parts: list[Part]) -> DataFrame:
    """Items with their own nodes (the same node twice is two items) and the number of the part that these lie in; -1 for texts."""
    keyed = known(items.where("pre IS NOT NULL").select(F.struct("iter", "item").alias("iter"), "pre"), what.with_(once=True))
    null = lambda t: F.lit(None).cast(t)
    out = items.where("pre IS NULL").select("iter", "item", "text", F.lit(-1).alias("part"), null("long").alias("c_frag"), null("long").alias("c_pre"), F.lit(0).cast("long").alias("c_size"), null("int").alias("c_level"))
    for i, part in enumerate(parts):
        out = out.unionAll(paths.context(keyed, part).select("iter.iter", "iter.item", null("string").alias("text"), F.lit(i).alias("part"), *TOP))
    return out


#: Nodes that a slice of copying moves, and slices that there are at most: shuffle files of more than that are never there at once.
SLICE, SLICES = 1 << 23, 32


def groups_of(tops: DataFrame) -> list[Row]:
    """Node items by part and by whether they are wide, two groups a part at most: how many, the nodes they hold, the widest, and ranks
    that part them into SLICES about as large."""
    ends = F.percentile_approx("c_pre", [i / SLICES for i in range(1, SLICES)], 1000)
    wide = F.col("c_size") > axes.ENUMERATED
    found = tops.where("part >= 0").groupBy("part", wide.alias("wide"))
    return sorted(found.agg(F.count("*").alias("n"), F.sum(F.col("c_size") + 1).alias("nodes"), F.max("c_size").alias("widest"), ends.alias("ends")).collect())


def slices_of(g: Row) -> list[tuple[int | None, int | None]]:
    """Ranges of ranks (after one, up to another) of a group's items. One range where items are broadcast, as no node is moved then,
    and where subtrees are so wide that every range would read most nodes."""
    k = 1 if g.n <= rangejoin.BROADCAST_ROWS or g.widest >= SLICE else min(SLICES, -(-g.nodes // SLICE))
    ends = sorted({g.ends[i * SLICES // k - 1] for i in range(1, k)})
    return list(zip([None, *ends], [*ends, None], strict=True))


def copies_of(at: DataFrame, g: Row, ranges: list, what: Facts, parts: list[Part], options: Options) -> Iterator[DataFrame]:
    """Nodes at and below each node item of a group, moved to where it starts, a frame a range. at: tops with root, the new fragment
    (to) and the move.

    A subtree of up to ENUMERATED ranks meets its nodes by blocks of ranks about as wide as itself: an item goes to two of them at
    most and a node to one, so a node is moved once. Wider ones go the way of every other step.
    """
    part, wide = parts[g.part], F.col("c_size") > axes.ENUMERATED
    every = at.where((F.col("part") == g.part) & (wide == F.lit(g.wide))).select(*TOP, "root", "to", "moved")
    stored = part.named((what.span[0], what.span[1] + what.widest) if what.span is not None and what.widest is not None else None, part.below(what.names))
    for lo, hi in ranges:
        c, nodes = every, stored
        if lo is not None:
            c, nodes = c.where(F.col("c_pre") > lo), nodes.where(F.col("pre") > lo)
        if hi is not None:
            c, nodes = c.where(F.col("c_pre") <= hi), nodes.where(F.col("pre") <= hi + g.widest)
        if options.join == "auto" and not g.wide:
            c = c.withColumns({"_lo": F.col("c_pre"), "_hi": F.col("c_pre") + F.col("c_size")})
            c = F.broadcast(c) if g.n <= rangejoin.BROADCAST_ROWS else c
            found = rangejoin.blocked(nodes, c, "pre", "_lo", "_hi", max(1, int(g.widest).bit_length()))
        else:
            found = axes.join(c, nodes, "descendant-or-self", part.single, options.join, g.n, g.widest)
        parent = F.when(F.col("pre") == F.col("c_pre"), F.col("root")).otherwise(F.col("parent") + F.col("moved"))
        out = found.select(F.col("to").alias("frag"), (F.col("pre") + F.col("moved")).alias("pre"), "size", (F.col("level") - F.col("c_level") + 1).cast("int").alias("level"), "kind", "prop", parent.alias("parent"))
        yield out.select(*NODE_COLUMNS)


def element(tag: str, q: DataFrame, loop: DataFrame, live: Live, options: Options = Options()) -> tuple[DataFrame, Live]:
    """One root in each iteration of the loop, content or not. Returns the roots as a sequence, and the nodes with the new ones.

    exact: an item starts where the one before it ends. slot: every item has a slot as wide as the widest subtree of this
    call, so starts are arithmetic, and roots are as large as their slots. Written once in the shared folder: the list of
    items and their own nodes (until the copies are made), the numbered roots, and the new nodes, as later steps and the
    serialiser must find the same ranks. Many copies are made a slice after another, so that the nodes on their way between
    tasks are those of one slice.
    """
    since = len(PLACES)
    items = cut(items_of(q), "items")
    what = facts(q).with_(rows=items.count())
    parts = live.parts(options.split, what.parts)
    tops = cut(tops_of(items, what, parts).withColumn("width", F.col("c_size")), "tops")  # a text is a node of size 0
    by_item = Window.partitionBy("iter").orderBy("item").rowsBetween(Window.unboundedPreceding, -1)
    if options.sizes == "slot":
        widest = F.broadcast(tops.agg(F.coalesce(F.max("width"), F.lit(0)).alias("w")))
        placed = tops.crossJoin(widest).withColumns({"start": 1 + F.col("item") * (F.col("w") + 1), "room": F.col("w") + 1}).drop("w")
    else:
        placed = tops.withColumns({"start": 1 + F.coalesce(F.sum(F.col("width") + 1).over(by_item), F.lit(0)), "room": F.col("width") + 1})
    sizes = placed.groupBy("iter").agg(F.sum("room").alias("size"))
    roots = loop.select("iter").join(sizes, "iter", "left").withColumn("size", F.coalesce("size", F.lit(0)))
    if options.numbering in ("rank", "arith"):
        roots = numbering.prefix_sum(roots, ["iter"], F.col("size") + 1, how="rank", name="before")
        roots = numbering.dense(roots, ["before"], "rank", "no")
    else:
        roots = numbering.numbered_sums(roots, ["iter"], F.col("size") + 1, "no", "before")
    free = F.broadcast(next_rank(live))
    roots = roots.crossJoin(free).select("iter", "size", (F.col("free") + F.col("before")).alias("root"), (F.col("free_frag") + F.col("no")).alias("frag"))
    if options.numbering in ("rank", "arith"):  # else their numbers are written already
        roots = cut(roots, "roots")
    at = placed.join(roots.select("iter", "root", F.col("frag").alias("to")), "iter").withColumn("moved", F.col("root") + F.col("start") - F.col("c_pre"))
    groups = [(g, slices_of(g)) for g in groups_of(tops)]
    if any(len(ranges) > 1 for _, ranges in groups):
        at = cut(at.select("part", "start", "text", *TOP, "root", "to", "moved"), "placed")  # read once a slice
        release(at.sparkSession, since, "items", "tops")
    null = F.lit(None).cast("long")
    new = roots.select("frag", F.col("root").alias("pre"), "size", F.lit(0).alias("level"), F.lit("elem").alias("kind"), F.lit(tag).alias("prop"), null.alias("parent"))
    texts = at.where("part = -1").select(F.col("to").alias("frag"), (F.col("root") + F.col("start")).alias("pre"), F.lit(0).cast("long").alias("size"), F.lit(1).alias("level"), F.lit("text").alias("kind"), F.col("text").alias("prop"), F.col("root").alias("parent"))
    whole = new.unionAll(texts).select(*NODE_COLUMNS)
    for g, ranges in groups:
        if len(ranges) == 1:
            whole = whole.unionAll(next(copies_of(at, g, ranges, what, parts, options)))
    sliced = (c for g, ranges in groups if len(ranges) > 1 for c in copies_of(at, g, ranges, what, parts, options))
    delta = cut_in_turn(whole, sliced, "delta", compact=True)
    release(delta.sparkSession, since, "items", "tops", "placed")
    if delta.count() > rangejoin.BROADCAST_ROWS:  # as differences they look small on disk, so Spark would broadcast them
        delta = delta.hint("merge")
    made = roots.select("iter", F.lit(1).cast("long").alias("pos"), F.col("root").alias("pre"), F.lit(None).cast("string").alias("val"))
    return known(made, Facts(frozenset({len(live.deltas) + 1}), apart=True, once=True, tops=True)), live.extend(delta)
