"""Cost measures: time, accesses to the node relation, plan shape, slack and share of constructed nodes."""

from __future__ import annotations

import re
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .schema import Live
from .session import SHARED


def timeit(make, warm: int = 1, runs: int = 3) -> float:
    """Mean seconds of a query over repeated runs after warm-up, rows thrown away."""
    for _ in range(warm):
        make().write.format("noop").mode("overwrite").save()
    spent = []
    for _ in range(runs):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        spent.append(time.perf_counter() - began)
    return sum(spent) / runs


def node_accesses(df: DataFrame) -> int:
    """Reads of the node relation in the optimised plan: leaves whose output has node columns. What a constructor has written is
    a relation of its own and counts as well; for what a loop shares, the reads that made it count, once."""
    return _leaves(df._jdf.queryExecution().optimizedPlan(), set())


def _leaves(plan, seen: set[str]) -> int:
    children = plan.children()
    if not children.isEmpty():
        return sum(_leaves(children.apply(i), seen) for i in range(children.size()))
    text = plan.toString()
    if not text.startswith("Relation ["):
        return 0
    path = plan.relation().location().rootPaths().head().toString().rsplit("/", 1)[-1]
    if made := SHARED.get(path):
        if path in seen:
            return 0
        seen.add(path)
        return _leaves(made._jdf.queryExecution().optimizedPlan(), seen)
    return int(bool(re.search(r"\b(pre|frag|parent|level|kind|prop)#", text)))


def moved(spark, make) -> dict[str, int]:
    """Bytes that the stages of a query write to shuffles and spill to disk, those run while its plan is built among them."""
    jvm, store = spark.sparkContext._jvm, spark.sparkContext._jsc.sc().statusStore()
    none = spark.sparkContext._gateway.new_array(jvm.double, 0)

    def stages():
        found = store.stageList(None, False, False, none, jvm.java.util.ArrayList())
        return {(s.stageId(), s.attemptId()): s for s in (found.apply(i) for i in range(found.size()))}

    before = set(stages())
    make().write.format("noop").mode("overwrite").save()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    new = [s for k, s in stages().items() if k not in before]
    return {"shuffled": sum(s.shuffleWriteBytes() for s in new), "spilled": sum(s.diskBytesSpilled() for s in new), "stages": len(new)}


def plan_shape(df: DataFrame) -> dict[str, int]:
    """Joins, aggregates (distincts among them), windows, exchanges and sorts of the physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    count = lambda p: len(re.findall(p, text))
    return {"joins": count(r"Join\b"), "aggregates": count(r"HashAggregate|SortAggregate"), "windows": count(r"\bWindow\b"), "exchanges": count(r"\bExchange\b"), "sorts": count(r"\bSort\b")}


def size_slack(live: Live) -> DataFrame:
    """Recorded minus true size of every constructed root. One pass over the nodes, of which a row a fragment is moved."""
    out = None
    for d in live.deltas:
        rooted = F.when(F.col("level") == 0, F.col("size"))
        rows = d.groupBy("frag").agg(F.max(rooted).alias("size"), (F.count("*") - 1).alias("true_size")).withColumn("slack", F.col("size") - F.col("true_size"))
        out = rows if out is None else out.unionAll(rows)
    return out


def delta_ratio(live: Live) -> float:
    """Constructed nodes among all."""
    new = sum(d.count() for d in live.deltas)
    return new / max(1, new + live.persistent.count())


def profile(live: Live) -> DataFrame:
    """Counts of elements by name and level with totals: what step ordering plans with."""
    return live.persistent.where("kind = 'elem'").rollup("prop", "level").agg(F.count("*").alias("n"))


def approx_tags(live: Live) -> DataFrame:
    return live.persistent.where("kind = 'elem'").agg(F.approx_count_distinct("prop").alias("tags"))
