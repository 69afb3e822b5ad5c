"""Loop lifting: loops, scope maps, variables carried into inner scopes, results carried back."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import Facts, Options, atoms, facts, known, seq
from ..session import cut
from . import numbering


def top(spark: SparkSession) -> DataFrame:
    """The loop of the outermost scope: one iteration, 0."""
    return spark.range(1).select(F.lit(0).cast("long").alias("iter"))


def loop_of(variable: DataFrame) -> DataFrame:
    return variable.select("iter")


def constant(loop: DataFrame, *values) -> DataFrame:
    """A literal sequence in every iteration; no value gives the empty sequence."""
    if not values:
        return known(atoms(loop, F.lit("")).where(F.lit(False)), NO_NODES)
    if len(values) == 1:
        return known(atoms(loop, F.lit(str(values[0]))), NO_NODES)
    # one row an item beside each iteration: the literal is part of the plan, no join is needed
    items = F.posexplode(F.array(*(F.lit(str(v)) for v in values)))
    return known(loop.select("iter", items.alias("p", "val")).select("iter", (F.col("p") + 1).cast("long").alias("pos"), F.lit(None).cast("long").alias("pre"), "val"), NO_NODES)


def shared(domain: DataFrame, options: Options = Options()) -> DataFrame:
    """What a loop runs over, written once: its variable, map and loop read it, and its size is known from then on."""
    if not options.share:
        return domain
    out = cut(domain, "domain")
    return known(out, facts(domain).with_(rows=out.count()))


NO_NODES = Facts(frozenset())


@dataclass(frozen=True)
class Bound:
    """What a `for` makes of its domain: the variable, the scope map, the new loop, and the item's number in its iteration."""

    variable: DataFrame
    map: DataFrame
    loop: DataFrame
    at: DataFrame
    structural: bool


def bind(domain: DataFrame, options: Options = Options(), want_at: bool = False) -> Bound:
    """Every item becomes an iteration of its own."""
    how, what = options.numbering, facts(domain)
    if how == "arith":  # arithmetic needs numeric positions
        domain = numbering.ranked(domain)
    numbered = numbering.dense(domain, ["iter", "pos"], how, "inner")
    variable = known(numbered.select(F.col("inner").alias("iter"), F.lit(1).cast("long").alias("pos"), "pre", "val"), what.with_(once=True))
    at = None
    if want_at:
        places = numbering.ranked(numbered.withColumn("_key", F.col("pos")), ["_key"])
        at = atoms(places.select(F.col("inner").alias("iter"), F.col("pos").alias("_p")), F.col("_p"))
    return Bound(variable, numbered.select(F.col("iter").alias("outer"), "inner"), variable.select("iter"), at, how == "struct")


def lift(map_: DataFrame, variable: DataFrame, structural: bool = False) -> DataFrame:
    """A variable of the enclosing scope, in every iteration of the inner one."""
    return known(variable.join(map_, variable["iter"] == map_["outer"]).select(F.col("inner").alias("iter"), "pos", "pre", "val"), facts(variable).with_(rows=None, apart=False))


def back(map_: DataFrame, body: DataFrame, structural: bool = False, top: bool = False) -> DataFrame:
    """A result of the inner scope as items of the enclosing one, in the order of the inner iterations.

    A structural iteration holds its outer one, so nothing is joined, sorted or moved; the single iteration of the outermost
    scope needs no map either; else join and rank.
    """
    what = facts(body).with_(once=False)
    if structural:
        key = F.struct(F.col("iter").alias("i"), F.col("pos").alias("p"))
        return known(body.select(F.col("iter.iter").alias("iter"), key.alias("pos"), "pre", "val"), what)
    inner = body.withColumnRenamed("iter", "inner")
    joined = inner.withColumn("outer", F.lit(0).cast("long")) if top else inner.join(map_, "inner")
    return known(numbering.ranked(joined.withColumnRenamed("outer", "iter"), ["inner", "pos"]).select("iter", "pos", "pre", "val"), what)


def restrict(variable: DataFrame, loop: DataFrame) -> DataFrame:
    return known(variable.join(loop, "iter", "left_semi"), facts(variable))


def concat(parts: list[DataFrame], how: str = "rank") -> DataFrame:
    """Sequences after one another in every iteration. rank: one union, one rank by (origin, position). arith: positions of each
    part shifted by the greatest position before (an empty part shifts by nothing), gaps left."""
    if len(parts) == 1:
        return parts[0]
    what = facts(parts[0])
    for p in parts[1:]:
        what = what.beside(facts(p))
    return known(_concat([seq(p) for p in parts], how), what)


def _concat(parts: list[DataFrame], how: str) -> DataFrame:
    kinds = {p.schema["pos"].dataType.simpleString() for p in parts}
    if len(kinds) > 1 or (how == "arith" and kinds != {"bigint"}):
        parts = [numbering.ranked(p) for p in parts]
    if how == "arith":
        out = parts[0]
        for p in parts[1:]:
            shift = F.broadcast(out.agg(F.coalesce(F.max("pos"), F.lit(0)).alias("_s")))
            out = out.unionAll(p.crossJoin(shift).withColumn("pos", F.col("pos") + F.col("_s")).select(*p.columns))
        return out
    whole = None
    for i, p in enumerate(parts):
        p = p.withColumn("_o", F.lit(i))
        whole = p if whole is None else whole.unionAll(p)
    return seq(numbering.ranked(whole, ["_o", "pos"]))
