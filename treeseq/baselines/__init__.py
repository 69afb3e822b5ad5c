"""What the relational methods are held against: an in-memory processor, per-context steps, interval views."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import paths, sequences
from ..schema import Live, Options
from ..session import ship

FOUND = pa.schema([("frag", pa.int64()), ("pre", pa.int64())])


class Tree:
    """One fragment in memory: rows in document order, children by parent."""

    def __init__(self, rows: list[tuple]):
        self.rows = sorted(rows)  # pre, size, level, kind, prop, parent
        self.at = {r[0]: r for r in self.rows}
        self.below: dict[int, list[int]] = {}
        for r in self.rows:
            self.below.setdefault(r[5], []).append(r[0])

    def axis(self, axis: str, c: int) -> list[int]:
        """Literal walks, node by node."""
        if axis == "child":
            return list(self.below.get(c, ()))
        if axis == "self":
            return [c]
        if axis == "parent":
            return [p for p in (self.at[c][5],) if p is not None]
        if axis.startswith("descendant"):
            out = [c] if axis.endswith("self") else []
            for x in self.below.get(c, ()):
                out += self.axis("descendant-or-self", x)
            return out
        if axis.startswith("ancestor"):
            out = [c] if axis.endswith("self") else []
            while (c := self.at[c][5]) is not None:
                out.append(c)
            return out
        if axis.endswith("-sibling"):
            near = self.below.get(self.at[c][5], ()) if self.at[c][5] is not None else ()
            return [x for x in near if (x > c if axis[0] == "f" else x < c)]
        if axis in ("following", "preceding"):
            up = set(self.axis("ancestor-or-self", c)) | set(self.axis("descendant", c))
            return [r[0] for r in self.rows if r[0] not in up and (r[0] > c) == (axis == "following")]
        return [x for x in self.below.get(c, ()) if self.at[x][3] == "attr"] if axis == "attribute" else []

    def keeps(self, axis: str, test: str, x: int) -> bool:
        kind, prop = self.at[x][3], self.at[x][4]
        if axis == "attribute":
            return kind == "attr" and (test in ("*", "node()") or prop.startswith(f"{test}="))
        if kind == "attr" and axis not in ("self", "ancestor-or-self", "descendant-or-self"):
            return False
        return test == "node()" or (kind == test[:-2] if test.endswith("()") else kind == "elem" and test in ("*", prop))

    def path(self, contexts: list[int], steps: list[tuple[str, str]]) -> list[int]:
        for axis, test in steps:
            contexts = sorted({x for c in contexts for x in self.axis(axis, c) if self.keeps(axis, test, x)})
        return contexts


def navigate(nodes: DataFrame, steps: list[tuple[str, str]]) -> DataFrame:
    """Native processor: each fragment is rebuilt as a tree in memory and walked from its root. A fragment must fit a task."""
    ship(nodes.sparkSession)

    def work(table: pa.Table) -> pa.Table:
        cols = [table.column(c).to_pylist() for c in ("pre", "size", "level", "kind", "prop", "parent")]
        tree = Tree(list(zip(*cols, strict=True)))
        found = tree.path([r[0] for r in tree.rows if r[2] == 0], steps)
        return pa.table({"frag": pa.array([table.column("frag")[0].as_py()] * len(found), pa.int64()), "pre": pa.array(found, pa.int64())}, schema=FOUND)

    return nodes.groupBy("frag").applyInArrow(work, "frag long, pre long")


class Literal:
    """Expressions evaluated as their semantics are written: loops one iteration after the other, paths a step at a time, elements
    copied node by node. Nodes of the fragment are their ranks; made ones are (tag, children); atoms are texts."""

    def __init__(self, tree: Tree):
        self.tree = tree

    def value(self, e, env: dict[str, list]) -> list:
        return getattr(self, f"_{e.form}")(env, *e.args)

    def _const(self, env, v):
        return [str(v)]

    def _empty(self, env):
        return []

    def _var(self, env, name):
        return env[name]

    def _seq(self, env, *parts):
        return [x for p in parts for x in self.value(p, env)]

    def _let(self, env, name, bound, body):
        return self.value(body, {**env, name: self.value(bound, env)})

    def _for(self, env, name, domain, body, at, order):
        return [y for x in self.value(domain, env) for y in self.value(body, {**env, name: [x]})]

    def _if(self, env, test, yes, no):
        return self.value(yes if self.value(test, env) else no, env)

    def _cmp(self, env, op, a, b):
        left, right = ({self.text(x) for x in self.value(s, env)} for s in (a, b))
        return ["true"] if op == "=" and left & right else []

    def _path(self, env, start, steps):
        nodes = self.value(start, env)
        for s in steps:
            found = self.tree.path([n for n in nodes if isinstance(n, int)], [(s.axis, s.test)])
            nodes = [n for n in found if all(self.value(p, {**env, ".": [n]}) for p in s.predicates)]
        return nodes

    def _element(self, env, tag, content):
        return [(tag, self.value(content, env))]

    def _call(self, env, name, args):
        q = self.value(args[0], env)
        return {"count": lambda: [str(len(q))], "string": lambda: ["".join(map(self.text, q))]}[name]()

    def text(self, x) -> str:
        if isinstance(x, str):
            return x
        if isinstance(x, tuple):
            return "".join(map(self.text, x[1]))
        return "".join(self.tree.at[n][4] for n in self.tree.axis("descendant-or-self", x) if self.tree.at[n][3] == "text")

    def nodes(self, x) -> int:
        """Nodes of a made element: itself, copies of whole subtrees, one text for atoms next to each other."""
        if isinstance(x, int):
            return len(self.tree.axis("descendant-or-self", x))
        total, before = 1, None
        for y in x[1]:
            total += (not isinstance(before, str)) if isinstance(y, str) else self.nodes(y)
            before = y
        return total


def literal(nodes: DataFrame, query: str, variable: str) -> DataFrame:
    """In-memory processor: a query evaluated for the root of each fragment; how many nodes each thing it makes has."""
    from ..plans.parser import parse

    ship(nodes.sparkSession)
    e = parse(query)
    schema = pa.schema([("frag", pa.int64()), ("n_nodes", pa.int64())])

    def work(table: pa.Table) -> pa.Table:
        cols = [table.column(c).to_pylist() for c in ("pre", "size", "level", "kind", "prop", "parent")]
        tree = Tree(list(zip(*cols, strict=True)))
        run = Literal(tree)
        made = [run.nodes(x) for x in run.value(e, {variable: [r[0] for r in tree.rows if r[2] == 0]}) if not isinstance(x, str)]
        return pa.table({"frag": pa.array([table.column("frag")[0].as_py()] * len(made), pa.int64()), "n_nodes": pa.array(made, pa.int64())}, schema=schema)

    return nodes.groupBy("frag").applyInArrow(work, "frag long, n_nodes long")


def per_context(seq: DataFrame, steps: list[tuple[str, str]], live: Live, most: int = 200) -> DataFrame:
    """A plan a context node, duplicates removed after every step: what bundling avoids. For few contexts only."""
    rows = seq.limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} contexts: this baseline is for tiny inputs")
    out = None
    for r in rows:
        one = seq.where(F.col("pre") == r["pre"])
        found = paths.path(one, steps, live, Options(path="stepwise"))
        out = found if out is None else sequences.union(out, found)
    return out


def interval_views(spark: SparkSession, live: Live, steps: list[tuple[str, str]]) -> DataFrame:
    """Left and right ends as a view, each step a correlated subquery; child and descendant steps."""
    nodes = live.persistent.withColumns({"l": F.col("pre"), "r": F.col("pre") + F.col("size")})
    name = f"interval_nodes_{id(nodes)}"
    nodes.createOrReplaceTempView(name)
    test = lambda a, t: {"*": f"{a}.kind = 'elem'", "node()": f"{a}.kind <> 'attr'", "text()": f"{a}.kind = 'text'"}.get(t, f"{a}.kind = 'elem' AND {a}.prop = '{t}'")
    inner = f"SELECT frag, l, r, level FROM {name} WHERE level = 0"
    for i, (axis, t) in enumerate(steps):
        level = f" AND v{i}.level = c{i}.level + 1" if axis == "child" else ""
        inner = f"SELECT v{i}.frag, v{i}.l, v{i}.r, v{i}.level FROM {name} v{i} WHERE {test(f'v{i}', t)} AND EXISTS (SELECT 1 FROM ({inner}) c{i} WHERE c{i}.frag = v{i}.frag AND v{i}.l > c{i}.l AND v{i}.r <= c{i}.r{level})"
    return spark.sql(inner).select("frag", F.col("l").alias("pre"))
