"""Trees from streams: new fragments are shredded as they come, counts by event time, dense places by key."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import paths
from ..schema import Live, Options
from ..session import ship
from ..sources import encode


def shred(pages: DataFrame, key: str = "page_id", column: str = "html") -> DataFrame:
    """New pages as nodes: stateless, append only."""
    return encode.html(pages, key, column)


def path(nodes: DataFrame, steps: list[tuple[str, str]], sink: Callable[[DataFrame, int], None], options: Options = Options()):
    """A path over each micro-batch of whole fragments; the batch compiler does the work, as ranks and bands are no stream operators."""

    def each(batch: DataFrame, epoch: int) -> None:
        roots = batch.where("level = 0").select(F.lit(0).cast("long").alias("iter"), F.col("pre").alias("pos"), "pre", F.lit(None).cast("string").alias("val"))
        sink(paths.path(roots, steps, Live(batch), options), epoch)

    return nodes.writeStream.foreachBatch(each)


def dedupe(stream: DataFrame, key: str, time: str, delay: str = "1 hour") -> DataFrame:
    return stream.withWatermark(time, delay).dropDuplicatesWithinWatermark([key])


def counts(events: DataFrame, kind: str = "tumbling", delay: str = "1 hour") -> DataFrame:
    """Events and sum of values by window of event time; rows behind the watermark are dropped."""
    w = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "1 day", "6 hours"), "session": F.session_window("ts", "30 minutes")}[kind]
    keys = [w.alias("w"), *([F.col("user_id")] if kind == "session" else [])]
    source = events.withWatermark("ts", delay) if events.isStreaming else events
    out = source.groupBy(*keys).agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,4)")).alias("s"))
    return out.select(F.col("w.start").alias("start"), *([F.col("user_id")] if kind == "session" else []), "n", "s")


def drain(stream: DataFrame, out: str, state: str) -> None:
    """What is there now, appended to a table; the next call with this state goes on behind it, and repeats nothing."""
    stream.writeStream.format("parquet").outputMode("append").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()


PLACED = "user_id long, event_id long, pos long"


def positions(events: DataFrame, by: str = "user_id") -> DataFrame:
    """Dense places by (ts, event_id) of what a trigger brings, one counter a key in the state store.

    A key's rows come in chunks, which are put together and sorted before they are counted: order holds within a trigger, whatever
    the order of the files; a row that comes in a later trigger is counted after those of earlier ones, late or not. A task
    holds one key's rows of one trigger, so triggers bound its memory (maxFilesPerTrigger).
    """
    ship(events.sparkSession)

    def place(key, batches, state: GroupState):
        n = state.get[0] if state.exists else 0
        rows = pd.concat(list(batches))[["ts", "event_id"]].sort_values(["ts", "event_id"])
        state.update((n + len(rows),))
        for lo in range(0, len(rows), 10_000):
            part = rows["event_id"].to_numpy()[lo : lo + 10_000]
            yield pd.DataFrame({"user_id": key[0], "event_id": part, "pos": range(n + lo + 1, n + lo + len(part) + 1)})

    return events.groupBy(by).applyInPandasWithState(place, PLACED, "n long", "append", GroupStateTimeout.NoTimeout)
