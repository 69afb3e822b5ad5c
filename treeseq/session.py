"""Session helpers: tables cut in the shared folder, so that lineage ends and lost executors cost nothing."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid
from collections.abc import Iterable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

ROOT = str(Path(__file__).resolve().parents[1])


def ship(spark: SparkSession) -> SparkSession:
    """Let Python workers import this repository, wherever the driver was started."""
    env = spark.sparkContext.environment
    if ROOT not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(filter(None, [ROOT, env.get("PYTHONPATH", "")]))
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; a folder of our own only where it is unset (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = f"file://{tempfile.mkdtemp(prefix='treeseq-')}"
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def _remove(spark: SparkSession, path: str) -> None:
    try:
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # the session may be gone at exit
        pass


#: Folders made, in order.
PLACES: list[str] = []


def place(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    PLACES.append(path)
    return path


def forget(spark: SparkSession, since: int) -> None:
    """Remove what was numbered on the way to a store that is written by now; Spark drops the shuffle files of ended steps when the
    driver collects its garbage, which it is asked to do here."""
    for path in PLACES[since:]:
        if path.rsplit("/", 1)[-1].startswith("numbered-"):
            _remove(spark, path)
    spark.sparkContext._jvm.System.gc()


def release(spark: SparkSession, since: int, *names: str) -> None:
    """Remove what was written under these names for a step that is over, and the shuffle files of it (see forget)."""
    for path in PLACES[since:]:
        if path.rsplit("/", 1)[-1].split("-")[0] in names:
            _remove(spark, path)
    spark.sparkContext._jvm.System.gc()


#: Plans behind the last domains that loops share, by the name of their folder: for measures only.
SHARED: dict[str, DataFrame] = {}


def _write(df: DataFrame, path: str, compact: bool, mode: str = "error") -> None:
    writer = df.write.mode(mode)
    (writer.option("compression", "zstd").option("parquet.writer.version", "v2") if compact else writer).parquet(path)


def cut(df: DataFrame, name: str = "cut", compact: bool = False) -> DataFrame:
    """compact: for many nodes, whose ranks take next to no room as differences."""
    path = place(df.sparkSession, name)
    _write(df, path, compact)
    if name == "domain":
        SHARED[path.rsplit("/", 1)[-1]] = df
        while len(SHARED) > 256:
            del SHARED[next(iter(SHARED))]
    return df.sparkSession.read.schema(df.schema).parquet(path)


def cut_in_turn(first: DataFrame, more: Iterable[DataFrame], name: str, compact: bool = False) -> DataFrame:
    """One table of several frames, written one after another: the shuffle files of a frame go before those of the next are made."""
    spark, path = first.sparkSession, place(first.sparkSession, name)
    _write(first, path, compact)
    for df in more:
        spark.sparkContext._jvm.System.gc()
        _write(df, path, compact, "append")
    return spark.read.schema(first.schema).parquet(path)
