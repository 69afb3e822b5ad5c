"""Location steps and bundled paths, for all iterations at once."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import Facts, Live, Options, Part, facts, known
from . import axes, rangejoin
from .sequences import canonical, number


@dataclass(frozen=True)
class Test:
    """A predicate that fits into a bundle: some node on the way below compares with a constant, or (no op) is there."""

    steps: tuple[tuple[str, str], ...]
    op: str = ""
    value: str = ""


def context(seq: DataFrame, nodes: DataFrame | Part) -> DataFrame:
    """Context nodes with their properties (one access): iter and c_ columns. Items of other parts fall away in the join."""
    what = facts(seq)
    nodes = nodes.named(what.span, what.names) if isinstance(nodes, Part) else nodes
    nodes = nodes.where("level = 0") if what.tops else nodes
    props = nodes.select(*(F.col(n).alias(f"c_{n}") for n in axes.CONTEXT))
    few = what.rows is not None and what.rows <= rangejoin.BROADCAST_ROWS
    named = seq.where("pre IS NOT NULL").select("iter", F.col("pre").alias("c_pre"))
    named = named if what.once else named.dropDuplicates()
    return (F.broadcast(named) if few else named).join(props, "c_pre")


def in_document_order(found: DataFrame) -> DataFrame:
    """Distinct nodes an iteration; a node's rank serves as its position."""
    return placed(found.select("iter", "pre").dropDuplicates())


def placed(found: DataFrame) -> DataFrame:
    return found.select("iter", F.col("pre").alias("pos"), "pre", F.lit(None).cast("string").alias("val"))


#: Where a step's own findings lie, until its sequence's facts are put together.
STORED, MADE = frozenset({0}), frozenset({-1})
DOWN = ("child", "descendant", "descendant-or-self", "attribute", "self")


def after(c: Facts, part: Part, axis: str, name: str) -> Facts:
    """What is known of the nodes that a step from contexts like these finds in a part."""
    tag = part.tag(axis, name)
    below = c.span is not None and c.widest is not None and axis in DOWN
    span = (c.span[0], c.span[1] + c.widest) if below else None
    if tag is not None:
        span = (tag.lo, tag.hi) if span is None else (max(tag.lo, span[0]), min(tag.hi, span[1]))
    leaf = axis == "attribute" or name in ("text()", "comment()")
    widest = 0 if leaf else tag.widest if tag is not None else c.widest if below else None
    # an element has one parent: children of contexts that no two iterations share are not shared either
    apart = c.apart and axis in ("child", "attribute", "self")
    names = None
    if tag is not None:
        names = frozenset({("elem", name)})
    elif part.profile and c.names is not None and axis == "child" and name == "text()":
        names = texts_of(c.names)
    return Facts(STORED if part.profile else MADE, tag.n if tag is not None and apart else None, apart, span, widest, names, True)


def _step(c: DataFrame, part: Part, axis: str, name: str, options: Options, what: Facts) -> tuple[DataFrame, Facts]:
    """Nodes on an axis, looked for only where they can lie."""
    then = after(what, part, axis, name)
    nodes = part.named(then.span, then.names).where(axes.test(name, axis))
    return axes.join(c, nodes, axis, part.single, options.join, what.rows, what.widest if part.profile else None), then


def below(keyed: DataFrame, part: Part, options: Options, kinds=None) -> tuple[DataFrame, DataFrame]:
    """Whole subtrees of context nodes (of some kinds only), and the contexts."""
    what = facts(keyed)
    c = context(keyed, part)
    nodes = part.named((what.span[0], what.span[1] + what.widest) if what.span is not None and what.widest is not None else None, part.below(what.names))
    nodes = nodes if kinds is None else nodes.where(kinds)
    return axes.join(c, nodes, "descendant-or-self", part.single, options.join, what.rows, what.widest if part.profile else None), c


def _merged(seq: DataFrame, found: list[tuple[DataFrame, Facts]], distinct: bool = True) -> DataFrame:
    out, what = found[0]
    for df, f in found[1:]:
        out, what = out.unionAll(df), what.beside(f)
    if len(found) > 1:
        what = what.with_(apart=all(f.apart for _, f in found))
    return known((in_document_order if distinct else placed)(out), what.with_(parts=facts(seq).parts, once=True))


#: A node has one parent: distinct contexts find it once.
ONE_CONTEXT = ("child", "attribute", "self")


def step(seq: DataFrame, axis: str, name: str, live: Live, options: Options = Options()) -> DataFrame:
    """One step for the whole context sequence of every iteration: two accesses a part."""
    found = []
    for part in live.parts(options.split, facts(seq).parts):
        c = context(seq, part)
        if axis.startswith(("following", "preceding")):
            c = axes.collapse(c, axis)
        df, what = _step(c, part, axis, name, options, facts(seq))
        found.append((df.select("iter", "pre"), what))
    # roots do not lie in one another: distinct ones find what is below them once
    alone = facts(seq).tops and axis in ("descendant", "descendant-or-self")
    return _merged(seq, found, axis not in ONE_CONTEXT and not alone)


def path(seq: DataFrame, steps: list[tuple], live: Live, options: Options = Options()) -> DataFrame:
    """Several steps as one; a step is (axis, test) and the predicates that fit into a bundle.

    stepwise: a step at a time, each with its own look-up and its own distinct (2k accesses). bundled: one look-up, k joins
    that hand on what the next needs, one distinct (k + 1 accesses, and one for each step of a predicate). backward: the same
    from the last test upwards. pruned: contexts covered by an earlier one of their iteration are dropped before a descendant
    join, so that no duplicate arises and the distinct goes. cost: bundled or backward, whichever hands on fewer rows by the
    store's counts of names.
    """
    if options.path == "stepwise" or not steps:
        for axis, name in steps:
            seq = step(seq, axis, name, live, options)
        return seq
    found = []
    prune = options.path == "pruned"
    for part in live.parts(options.split, facts(seq).parts):
        back = options.path == "backward" or options.path == "cost" and backward_pays(steps, part, facts(seq))
        df, what = (_backward if back else _forward)(seq, steps, part, options)
        found.append((df.select("iter", "pre"), what))
    return _merged(seq, found, not all(s[0] in (NO_DUPLICATES if prune else ONE_CONTEXT) for s in steps))


#: Axes on which pruned contexts reach every node once.
NO_DUPLICATES = ("child", "attribute", "self", "descendant", "descendant-or-self", "following", "preceding", "following-sibling", "preceding-sibling")


def backward_pays(steps: list[tuple], part: Part, what: Facts) -> bool:
    """Rows handed on by each order: forwards no more than the names there are, backwards those of the last name, up every step."""
    tags = [part.tag(s[0], s[1]) for s in steps]
    if None in tags or any(s[0] not in ("child", "self") for s in steps) or what.rows is None:
        return False
    return len(steps) * tags[-1].n < what.rows + sum(t.n for t in tags[:-1])


def _as_context(found: DataFrame) -> DataFrame:
    return found.select("iter", *(F.col(n).alias(f"c_{n}") for n in axes.CONTEXT))


def _forward(seq: DataFrame, steps: list[tuple], part: Part, options: Options) -> tuple[DataFrame, Facts]:
    found, what = context(seq, part), facts(seq)
    c = found
    for i, (axis, name, *tests) in enumerate(steps):
        if i:
            c = _as_context(found)
        if axis.startswith(("following", "preceding")):
            c = axes.collapse(c, axis)
        elif options.path == "pruned" and axis.startswith("descendant"):
            c = outermost(c)
        found, what = _step(c, part, axis, name, options, what)
        for t in tests:
            found = found.join(holders(t, part, what), F.col("pre") == F.col("_held"), "left_semi")
    return found, what


def _backward(seq: DataFrame, steps: list[tuple], part: Part, options: Options) -> tuple[DataFrame, Facts]:
    """From the last test up to the contexts; needs axes that can be turned round."""
    if not all(s[0] in axes.REVERSE for s in steps):
        return _forward(seq, steps, part, options)
    ways, what = [], facts(seq)
    for s in steps:
        what = after(what, part, *s[:2])
        ways.append(what)

    def kept(nodes, i):
        for t in steps[i][2:]:
            nodes = nodes.join(holders(t, part, ways[i]), F.col("pre") == F.col("_held"), "left_semi")
        return nodes

    at = lambda i: kept(part.named(ways[i].span, ways[i].names).where(axes.test(steps[i][1], steps[i][0])), i)
    chain = at(len(steps) - 1).select(F.col("pre").alias("iter"), *(F.col(n).alias(f"c_{n}") for n in axes.CONTEXT))
    for i in range(len(steps) - 1, -1, -1):
        above = at(i - 1) if i else part.named(facts(seq).span, facts(seq).names)
        chain = _as_context(axes.join(chain, above, axes.REVERSE[steps[i][0]], part.single, options.join).select("iter", *axes.CONTEXT))
    starts = seq.where("pre IS NOT NULL").select(F.col("iter").alias("_iter"), F.col("pre").alias("c_pre")).dropDuplicates()
    return chain.join(starts, "c_pre").select(F.col("_iter").alias("iter"), F.col("iter").alias("pre")), what


def compares(value, op: str, const: str):
    """A text against a constant: numbers by value if both are numbers, else as texts."""
    if op == "=":
        return canonical(value) == canonical(F.lit(const))
    n = number(value)
    test = {"<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}[op]
    return test(n, number(F.lit(const)))


def fits(t: Test, part: Part) -> bool:
    """Whether a predicate can be decided from the store alone: values of leaves, found by their texts."""
    if part.profile is None or any(axis not in ("child", "attribute") for axis, _ in t.steps):
        return False
    if not t.op:
        return True
    axis, name = t.steps[-1]
    if axis == "attribute":
        return name != "*" and not name.endswith("()")
    tag = part.tag(axis, name)
    return name == "text()" or tag is not None and tag.widest <= 1


def texts_of(names: frozenset[tuple[str, str]] | None) -> frozenset[tuple[str, str]] | None:
    """Kind and owner of the texts that hang on such elements."""
    return None if names is None else frozenset(("text", owner) for kind, owner in names if kind == "elem")


def holders(t: Test, part: Part, what: Facts) -> DataFrame:
    """Ranks of the nodes for which a predicate holds, from the constant up: the nodes it is asked of are never looked at.

    An access a step, and one for the texts of a leaf.
    """
    ways = [what]
    for axis, name in t.steps:
        ways.append(after(ways[-1], part, axis, name))
    (axis, name), last = t.steps[-1], ways[-1]
    nodes = part.named(last.span, last.names).where(axes.test(name, axis))
    if t.op and axis == "attribute":
        nodes = nodes.where(compares(F.regexp_extract("prop", "(?s)^[^=]*=(.*)$", 1), t.op, t.value))
    elif t.op and name == "text()":
        nodes = nodes.where(compares(F.col("prop"), t.op, t.value))
    elif t.op:
        texts = part.named((last.span[0], last.span[1] + 1) if last.span else None, texts_of(last.names)).where("kind = 'text'").where(compares(F.col("prop"), t.op, t.value))
        nodes = nodes.join(texts.select(F.col("parent").alias("_leaf")), F.col("pre") == F.col("_leaf"), "left_semi")
    held = nodes.select(F.col("parent").alias("_held"))
    for (axis, name), way in zip(t.steps[-2::-1], ways[-2:0:-1], strict=True):
        above = part.named(way.span, way.names).where(axes.test(name, axis))
        held = above.join(held, F.col("pre") == F.col("_held"), "left_semi").select(F.col("parent").alias("_held"))
    return held


def outermost(c: DataFrame) -> DataFrame:
    """Contexts of an iteration that no earlier one covers."""
    from pyspark.sql import Window

    w = Window.partitionBy("iter", "c_frag").orderBy("c_pre").rowsBetween(Window.unboundedPreceding, -1)
    reach = F.max(F.col("c_pre") + F.col("c_size")).over(w)
    return c.withColumn("_reach", reach).where("_reach IS NULL OR c_pre > _reach").drop("_reach")


def is_reached(seq: DataFrame, axis: str, name: str, nodes: DataFrame, key: list[str]) -> DataFrame:
    """Nodes inside at least one context of a group, by a sweep: no pair is ever built."""
    c = context(seq, nodes).withColumns({"lo": F.col("c_pre") + (0 if axis.endswith("self") else 1), "hi": F.col("c_pre") + F.col("c_size"), "frag": F.col("c_frag")})
    return rangejoin.swept(nodes.where(axes.test(name, axis)), c.where("lo <= hi"), "pre", "lo", "hi", key)
