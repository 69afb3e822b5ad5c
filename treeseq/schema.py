"""The relations: nodes, ordered sequences, loops and scope maps.

NODE   frag, pre, size, level, kind, prop, parent: `pre` is identity and document order; (pre, pre+size] holds what is below.
SEQ    iter, pos, pre, val: in iteration `iter` the item at `pos` is node `pre` or the atomic value `val` (text form).
LOOP   iter.
MAP    outer, inner.

`iter` is a long or, under structural numbering, a struct (outer iteration, position), which orders the same way; `pos` may
likewise be any ordered value: only where a position is asked for it becomes a dense number.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce
from operator import or_
from typing import NamedTuple

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

NODE = "frag long, pre long, size long, level int, kind string, prop string, parent long"
NODE_COLUMNS = ("frag", "pre", "size", "level", "kind", "prop", "parent")
SEQ_COLUMNS = ("iter", "pos", "pre", "val")


class Tag(NamedTuple):
    """The elements of one name in a store: how many, least and greatest rank, widest subtree, records that have them."""

    n: int
    lo: int
    hi: int
    widest: int
    records: tuple[str, ...] = ()


class Profile(NamedTuple):
    """What a store knows of itself: its names (null if there are too many to keep), its roots, the last rank and fragment, and names
    among which those of the roots are."""

    tags: dict[str, Tag] | None
    roots: Tag
    top: int
    last_frag: int
    root_names: frozenset[tuple[str, str]] | None = None


class Facts(NamedTuple):
    """What is known of a sequence before it is computed. Unknown is null; a bound never cuts rows that are there.

    parts: where its nodes lie (0 the store, k the k-th constructor's). rows: how many there are at most. apart: no node in two
    iterations. span, widest: ranks of its stored nodes, and how wide their subtrees are at most. names: kind and owner (see
    Part.wide) of its stored nodes. once: no node twice in an iteration. tops: every node is the root of its fragment.
    """

    parts: frozenset[int] | None = None
    rows: int | None = None
    apart: bool = False
    span: tuple[int, int] | None = None
    widest: int | None = None
    names: frozenset[tuple[str, str]] | None = None
    once: bool = False
    tops: bool = False

    def with_(self, **changes) -> Facts:
        return self._replace(**changes)

    def beside(self, other: Facts) -> Facts:
        """Both sequences together."""
        stored = [f for f in (self, other) if f.parts is None or 0 in f.parts]
        spans, widths, names = [f.span for f in stored], [f.widest for f in stored], [f.names for f in stored]
        return Facts(
            None if self.parts is None or other.parts is None else self.parts | other.parts,
            None if self.rows is None or other.rows is None else self.rows + other.rows,
            False,
            None if None in spans or not spans else (min(x[0] for x in spans), max(x[1] for x in spans)),
            None if None in widths or not widths else max(widths),
            None if None in names or not names else frozenset().union(*names),
        )


def facts(df: DataFrame) -> Facts:
    return df.__dict__.get("_facts", Facts())


def known(df: DataFrame, what: Facts) -> DataFrame:
    """df with what is known of it; a derived frame knows nothing until it is told."""
    df.__dict__["_facts"] = what
    return df


class Part(NamedTuple):
    """Nodes that no step leaves: the store, or what one constructor made.

    wide: the store's nodes with the name of the element that a node is or hangs on (owner), in a folder a record (record).
    """

    nodes: DataFrame
    single: bool
    profile: Profile | None = None
    wide: DataFrame | None = None

    def tag(self, axis: str, name: str) -> Tag | None:
        """Bounds of a named element test; null if there are none to be had."""
        if self.profile is None or self.profile.tags is None or axis == "attribute" or name == "*" or name.endswith("()"):
            return None
        return self.profile.tags.get(name, Tag(0, 0, -1, 0))

    def between(self, span: tuple[int, int] | None) -> DataFrame:
        """Nodes in a range of ranks: the store is sorted by them, so row groups outside are not read."""
        if self.profile is None or span is None:
            return self.nodes
        return self.nodes.where((F.col("pre") >= span[0]) & (F.col("pre") <= span[1]))

    def below(self, names: frozenset[tuple[str, str]] | None) -> frozenset[tuple[str, str]] | None:
        """Kinds and owners of the nodes at and below such elements; null unless all are leaves, or records that hold their fields only."""
        if self.wide is None or self.profile.tags is None or names is None:
            return None
        tags, out = self.profile.tags, set()
        for kind, owner in names:
            fields = [f for f, t in tags.items() if owner in t.records]
            if kind == "elem" and owner in tags and (tags[owner].widest <= 1 or tags[owner].widest == 2 * (len(fields) - 1)):
                out |= {(k, f) for k in ("elem", "text") for f in (fields if tags[owner].widest > 1 else [owner])}
            elif kind == "text":
                out.add((kind, owner))
            else:
                return None
        return frozenset(out)

    def named(self, span: tuple[int, int] | None, names: frozenset[tuple[str, str]] | None) -> DataFrame:
        """The same of some kinds and owners only, from the records that have them."""
        if self.wide is None or self.profile.tags is None or names is None:
            return self.between(span)
        nodes = self._replace(nodes=self.wide).between(span)
        records = sorted({r for _, owner in names if owner in self.profile.tags for r in self.profile.tags[owner].records})
        one = [(F.col("kind") == kind) & (F.col("owner") == owner) for kind, owner in sorted(names)]
        return nodes.where(F.col("record").isin(records)).where(reduce(or_, one, F.lit(False))).select(*NODE_COLUMNS)


@dataclass(frozen=True)
class Live:
    """Persistent nodes and the parts that constructors added; never united before a step asks for it.

    single: whether the persistent nodes are one huge tree (then ranges of ranks, not fragments, spread a join).
    profile: what the store knows of itself, if it does. wide: see Part.
    """

    persistent: DataFrame
    deltas: tuple[DataFrame, ...] = field(default=())
    single: bool = False
    profile: Profile | None = None
    wide: DataFrame | None = None

    def parts(self, split: bool, only: frozenset[int] | None = None) -> list[Part]:
        """The parts a sequence can have nodes in; without splitting, one union, of which nothing is known beforehand."""
        if split or not self.deltas:
            every = [Part(self.persistent, self.single, self.profile, self.wide), *(Part(d, False) for d in self.deltas)]
            return [p for i, p in enumerate(every) if only is None or i in only] or every[:1]
        whole = self.persistent.select(*NODE_COLUMNS)
        for d in self.deltas:
            whole = whole.unionAll(d.select(*NODE_COLUMNS))
        return [Part(whole, self.single)]

    def extend(self, delta: DataFrame) -> Live:
        return replace(self, deltas=(*self.deltas, delta))


@dataclass(frozen=True)
class Options:
    """Variants of every rule.

    numbering: rank, arith, twopass, struct, ordered_id. concat: rank, arith. path: bundled, stepwise, backward, pruned, cost.
    split: keep constructed nodes apart in steps. sizes: exact, slot. join: auto, frag, dyadic, broadcast. share: write what a
    loop runs over once, instead of planning it again for the variable, the scope map and the loop.
    """

    numbering: str = "struct"
    concat: str = "rank"
    path: str = "cost"
    split: bool = True
    sizes: str = "exact"
    join: str = "auto"
    share: bool = True


#: The paper's four settings.
NO_OPTIMISATION = Options("arith", "arith", "stepwise", sizes="slot", share=False)
RANKING = Options("rank", "rank", "stepwise", share=False)
BUNDLING = Options("arith", "arith", "bundled", sizes="slot", share=False)
BOTH = Options("rank", "rank", "bundled", share=False)


def seq(df: DataFrame) -> DataFrame:
    return df.select(*SEQ_COLUMNS)


def atoms(df: DataFrame, value, pos=None) -> DataFrame:
    return df.select("iter", (F.lit(1).cast("long") if pos is None else pos).alias("pos"), F.lit(None).cast("long").alias("pre"), value.cast("string").alias("val"))
