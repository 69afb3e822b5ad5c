"""Node stores: encoded trees as tables in rank order, and sources and sinks around them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import NODE, NODE_COLUMNS, Live, Profile, Tag
from ..session import PLACES, forget, place
from . import encode

_saved: dict[tuple[str, str, str], tuple[str, Profile]] = {}
#: Names that a profile keeps on the driver; a store with more of them goes without.
NAMES = 10_000
#: A store of records: the folder's name is a column.
WIDE = f"{NODE}, owner string, record string"


def save_nodes(nodes: DataFrame, path: str) -> None:
    """Sorted by fragment and rank: row groups then hold narrow ranges of ranks, which the reader's statistics prune."""
    n = int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    nodes.repartitionByRange(n, "frag", "pre").sortWithinPartitions("frag", "pre").write.mode("overwrite").parquet(path)


def save_records(parts: list[encode.Records], path: str) -> None:
    """The same for trees of records, a folder each: rows are sorted, and become nodes only when they are written, so that no more
    than the rows is moved. A record's own nodes follow one another, so each folder is in rank order."""
    n = int(parts[0].rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    for p in parts:
        rows = p.rows.select(*p.columns).repartitionByRange(n, "frag", "first").sortWithinPartitions("frag", "first")
        nodes = encode.emit(rows, F.col("frag"), p.nodes, owned=True)
        # ranks go up by one: as differences they take next to no room
        nodes.write.option("compression", "zstd").option("parquet.writer.version", "v2").parquet(f"{path}/record={p.tag}")


def profile_of(nodes: DataFrame) -> Profile:
    """One pass over a store. Names are counted first, so what comes to the driver is bounded by NAMES."""
    rooted = F.when(F.col("level") == 0, F.col("pre"))
    one = nodes.agg(F.max(F.col("pre") + F.col("size")).alias("top"), F.max("frag").alias("frag"), F.count(rooted).alias("n"), F.min(rooted).alias("lo"), F.max(rooted).alias("hi"), F.max(F.when(F.col("level") == 0, F.col("size"))).alias("w")).first()
    found = nodes.where("kind = 'elem'").groupBy("prop").agg(F.count("*").alias("n"), F.min("pre").alias("lo"), F.max("pre").alias("hi"), F.max("size").alias("w"), F.min("level").alias("level"), F.collect_set(F.col("record") if "record" in nodes.columns else F.lit(None).cast("string")).alias("records")).limit(NAMES + 1).collect()
    tags = {r.prop: Tag(r.n, r.lo, r.hi, r.w, tuple(sorted(r.records))) for r in found} if len(found) <= NAMES else None
    none = lambda x: -1 if x is None else x
    roots = frozenset(("elem", r.prop) for r in found if r.level == 0) if tags is not None else None
    return Profile(tags, Tag(one.n, one.lo or 0, none(one.hi), one.w or 0), none(one.top), none(one.frag), roots)


def load_nodes(spark: SparkSession, path: str, single: bool = False, profile: Profile | None = None) -> Live:
    return Live(spark.read.schema(NODE).parquet(path), single=single, profile=profile)


def live(spark: SparkSession, sf_dir: str, carrier: str) -> Live:
    """A carrier's persistent nodes, encoded once a session and directory."""
    key = (spark.sparkContext.applicationId, sf_dir, carrier)
    records = carrier in encode.RECORDS
    read = lambda path: spark.read.schema(WIDE if records else NODE).parquet(path)
    if key not in _saved:
        path, since = place(spark, f"store-{carrier}"), len(PLACES)
        if records:
            save_records(encode.RECORDS[carrier](spark, sf_dir), path)
            forget(spark, since)
        else:
            save_nodes(encode.CARRIERS[carrier](spark, sf_dir), path)
        _saved[key] = path, profile_of(read(path))
    path, profile = _saved[key]
    if not records:
        return load_nodes(spark, path, False, profile)
    wide = read(path)
    return Live(wide.select(*NODE_COLUMNS), single=carrier == "market", profile=profile, wide=wide)


def xml_files(spark: SparkSession, path: str, row_tag: str) -> DataFrame:
    """Records of well-formed XML files, by the built-in reader."""
    return spark.read.format("xml").option("rowTag", row_tag).load(path)


def xml_text(rows: DataFrame, key: str, column: str) -> DataFrame:
    """Well-formed fragments in a column go the way of HTML, which every one of them satisfies."""
    return encode.html(rows, key, column)


def json_members(rows: DataFrame, key: str, column: str) -> DataFrame:
    """A flat JSON object a row as a tree: one leaf a member, in order of names."""
    members = F.sort_array(F.map_entries(F.from_json(column, "map<string,string>")))
    r = rows.select(F.col(key).alias("_k"), F.coalesce(members, F.array().cast("array<struct<key:string,value:string>>")).alias("m"))
    base = encode.base_rank("_k")
    root = encode.emit(r, F.col("_k"), [encode.node(base, 2 * F.size("m"), 0, "elem", "object", F.lit(None))])
    one = r.select("_k", F.posexplode("m").alias("no", "e")).withColumn("pre", base + 1 + 2 * F.col("no"))
    return root.unionAll(encode.emit(one, F.col("_k"), [encode.node(F.col("pre"), 1, 1, "elem", F.col("e.key"), base), encode.node(F.col("pre") + 1, 0, 2, "text", F.coalesce("e.value", F.lit("")), F.col("pre"))]))


def stream(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).parquet(path)


def save(df: DataFrame, path: str, kind: str = "parquet") -> None:
    df.write.mode("overwrite").format(kind).save(path)


def analyze(live_: Live) -> DataFrame:
    """Nodes by kind, name and level: what step ordering needs; one small table a store."""
    tag = F.when(F.col("kind") == "elem", F.col("prop"))
    return live_.persistent.groupBy("kind", tag.alias("tag"), "level").agg(F.count("*").alias("n"), F.max("size").alias("widest"))
