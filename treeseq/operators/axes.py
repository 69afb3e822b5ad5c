"""The thirteen axes and the node tests: predicates on two nodes' properties, and joins that evaluate them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import rangejoin

AXES = ("child", "descendant", "descendant-or-self", "parent", "ancestor", "ancestor-or-self", "following", "preceding", "following-sibling", "preceding-sibling", "self", "attribute", "namespace")
REVERSE = {"child": "parent", "descendant": "ancestor", "descendant-or-self": "ancestor-or-self", "parent": "child", "ancestor": "descendant", "ancestor-or-self": "descendant-or-self", "self": "self"}
#: Subtrees up to this size are joined rank by rank.
ENUMERATED = 64
#: What a context brings to a join.
CONTEXT = ("frag", "pre", "size", "level", "parent")


def predicate(axis: str, c: str = "c_", v: str = "") -> Column:
    """Conjunctive test on context columns (prefix c) and candidate columns (prefix v)."""
    C, V = (lambda n: F.col(c + n)), (lambda n: F.col(v + n))
    inside = (V("pre") > C("pre")) & (V("pre") <= C("pre") + C("size"))
    above = (V("pre") < C("pre")) & (C("pre") <= V("pre") + V("size"))
    same = V("frag") == C("frag")
    tests = {
        "child": inside & (V("level") == C("level") + 1),
        "descendant": inside,
        "descendant-or-self": inside | (V("pre") == C("pre")),
        "parent": above & (V("level") == C("level") - 1),
        "ancestor": above,
        "ancestor-or-self": above | (V("pre") == C("pre")),
        "following": V("pre") > C("pre") + C("size"),
        "preceding": V("pre") + V("size") < C("pre"),
        "following-sibling": (V("parent") == C("parent")) & (V("pre") > C("pre")),
        "preceding-sibling": (V("parent") == C("parent")) & (V("pre") < C("pre")),
        "self": V("pre") == C("pre"),
        "attribute": inside & (V("level") == C("level") + 1) & (V("kind") == "attr"),
        "namespace": F.lit(False),
    }
    return same & tests[axis] & _kinds(axis, V("kind"))


def _kinds(axis: str, kind: Column) -> Column:
    """Attributes are reached by their own axis, and by self."""
    return kind == "attr" if axis == "attribute" else F.lit(True) if axis in ("self", "ancestor-or-self", "descendant-or-self") else kind != "attr"


def test(name: str, axis: str = "child") -> Column:
    """Node tests: `*`, a name, `text()`, `comment()`, `node()`; on the attribute axis `*` and names are those of attributes."""
    kind, prop = F.col("kind"), F.col("prop")
    if name == "node()":
        return F.lit(True)
    if name in ("text()", "comment()"):
        return kind == name[:-2]
    if axis == "attribute":
        return F.lit(True) if name == "*" else prop.startswith(f"{name}=")
    return kind == "elem" if name == "*" else (kind == "elem") & (prop == name)


def join(contexts: DataFrame, nodes: DataFrame, axis: str, single: bool = False, how: str = "auto", rows: int | None = None, widest: int | None = None) -> DataFrame:
    """Context rows (properties prefixed c_, and whatever else they carry) with the nodes on their axis.

    how: frag (equi-join on the fragment, band as residual), dyadic (equi-join on blocks of ranks, for one huge tree),
    broadcast (small contexts). auto: dyadic for a single huge tree, broadcast there if the contexts are known to be few.
    rows, widest: bounds on the number of contexts and on their subtrees, where they are known.
    """
    v = nodes.where(_kinds(axis, F.col("kind")))
    c = contexts if rows is None or rows > rangejoin.BROADCAST_ROWS else F.broadcast(contexts)
    how = ("broadcast" if rows is not None and rows <= rangejoin.FEW else "dyadic" if single else "frag") if how == "auto" else how
    both = c["c_frag"] == v["frag"]
    if axis == "namespace":
        return c.join(v, both).where(F.lit(False))
    if axis == "self":
        return c.join(v, c["c_pre"] == v["pre"])
    if axis == "parent":
        return c.join(v, c["c_parent"] == v["pre"])
    if axis in ("child", "attribute"):
        return c.join(v, c["c_pre"] == v["parent"])
    if axis.endswith("-sibling"):
        later = v["pre"] > c["c_pre"] if axis[0] == "f" else v["pre"] < c["c_pre"]
        return c.join(v, (c["c_parent"] == v["parent"]) & later)
    if axis == "following":
        return c.join(v, both & (v["pre"] > c["c_pre"] + c["c_size"]))
    if axis == "preceding":
        return c.join(v, both & (v["pre"] + v["size"] < c["c_pre"]))
    down = axis.startswith("descendant")
    lo = (0 if axis.endswith("or-self") else 1)
    if down:
        c = c.withColumns({"_lo": F.col("c_pre") + lo, "_hi": F.col("c_pre") + F.col("c_size"), "frag": F.col("c_frag")})
        points, spans, point = v, c, "pre"
    else:
        v = v.withColumns({"_lo": F.col("pre") + lo, "_hi": F.col("pre") + F.col("size"), "c_frag": F.col("frag")})
        points, spans, point = c, v, "c_pre"
    key = ["frag"] if down else ["c_frag"]
    if how == "dyadic" and down:
        # small subtrees: their ranks one by one, an equi-join with as many rows as the answer; blocks for the others
        low = c.where(F.col("c_size") <= ENUMERATED).withColumn("pre", F.explode(F.when(F.col("_lo") <= F.col("_hi"), F.sequence("_lo", "_hi")))).drop("frag")
        low = low.join(v, "pre").select(*c.columns, *(n for n in v.columns if n != "frag"))
        if widest is not None and widest <= ENUMERATED:
            return low.withColumn("frag", F.col("c_frag")).drop("_lo", "_hi")
        high = rangejoin.within(v, c.where(F.col("c_size") > ENUMERATED), "pre", "_lo", "_hi", key)
        return low.select(*high.columns).unionAll(high).drop("_lo", "_hi")
    if how == "frag":
        out = rangejoin.banded(points, spans, point, "_lo", "_hi", key)
    elif how == "broadcast" and down:
        out = rangejoin.few(points, spans, point, "_lo", "_hi", key)
    else:
        out = rangejoin.within(points, spans.where("_lo <= _hi"), point, "_lo", "_hi", key)
    return out.drop("_lo", "_hi")


def collapse(contexts: DataFrame, axis: str) -> DataFrame:
    """following and preceding of many contexts are those of one: the least end, the greatest rank, per iteration and fragment
    (and parent, for siblings). What else a context carries is given up, as duplicates would be."""
    group = ["iter", "c_frag"] + (["c_parent"] if axis.endswith("-sibling") else [])
    if axis == "following":
        return contexts.groupBy(*group).agg(F.min(F.col("c_pre") + F.col("c_size")).alias("c_pre")).withColumn("c_size", F.lit(0).cast("long"))
    pick = F.min("c_pre") if axis == "following-sibling" else F.max("c_pre")
    return contexts.groupBy(*group).agg(pick.alias("c_pre"))
