"""Connected components over a table of links, smallest node as label."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


def label_components(links: DataFrame) -> DataFrame:
    """(node, label) of every node that a link names. Every round a node takes the least label around it, then its label's
    label, so rounds follow the logarithm of a component's width. A round's table is cut in the shared folder; only a
    count goes to the driver."""
    both = links.select(F.col("a").alias("node"), F.col("b").alias("other"))
    both = common.cut(both.unionAll(both.select(F.col("other").alias("node"), F.col("node").alias("other"))).where("node <> other").distinct())
    labels = common.cut(both.groupBy("node").agg(F.least("node", F.min("other")).alias("label")))
    while True:
        around = both.join(labels.withColumnsRenamed({"node": "other"}), "other").groupBy("node").agg(F.min("label").alias("near"))
        lower = labels.join(around, "node").select("node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("next"))
        moved = lower.join(jump, "label", "left").select("node", "old", F.least("label", F.coalesce("next", "label")).alias("label"))
        moved = common.cut(moved)
        labels = common.same_place(moved.select("node", "label"), moved)
        if not moved.where("label <> old").limit(1).count():
            common.forget(both)
            return labels


def merge_components(labels: DataFrame, links: DataFrame) -> DataFrame:
    """Labels after more links: only these are followed, between the labels of what they join, so a link takes part in the rounds
    of one call however many calls there are. labels: as label_components gives them, of every link before."""
    end = lambda c: labels.select(F.col("node").alias(c), F.col("label").alias(f"{c}_label"))
    told = links.join(end("a"), "a", "left").join(end("b"), "b", "left")
    over = label_components(told.select(F.coalesce("a_label", "a").alias("a"), F.coalesce("b_label", "b").alias("b")))
    # a node of over is a label, or new
    old = labels.join(over.select(F.col("node").alias("label"), F.col("label").alias("lower")), "label", "left").select("node", F.coalesce("lower", "label").alias("label"))
    return common.cut(old.unionAll(over.join(labels, "node", "left_anti").select("node", "label")))
