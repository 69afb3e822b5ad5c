"""Core expressions to one lazy relational plan.

Every rule takes the environment (variables of the current scope), the loop and the live nodes, and gives the sequence for
all iterations at once and the live nodes after it. Only constructors add nodes; what is evaluated later sees what was
constructed before.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import functions as fn
from ..operators import axes, construct, numbering, paths, scope, sequences
from ..schema import SEQ_COLUMNS, Facts, Live, Options, atoms, facts, known, seq
from .parser import E, Step, counts_places, free, parse


@dataclass(frozen=True)
class Context:
    """What a rule is given besides the expression."""

    env: dict[str, DataFrame]
    loop: DataFrame
    live: Live
    options: Options
    top: bool = True  # one iteration: contexts are few there

    def within(self, loop: DataFrame) -> Context:
        """The same scope, with only some of its iterations."""
        return replace(self, loop=loop, env={k: scope.restrict(v, loop) for k, v in self.env.items()})


def compile_expr(e: E, c: Context) -> tuple[DataFrame, Live]:
    rule = RULES.get(e.form)
    if rule is None:
        raise NotImplementedError(e.form)
    return rule(c, *e.args)


def _const(c, value):
    return scope.constant(c.loop, value), c.live


def _empty(c):
    return scope.constant(c.loop), c.live


def _var(c, name):
    if name not in c.env:
        raise NameError(f"no variable ${name}")
    return c.env[name], c.live


def _seq(c, *parts):
    out = []
    for p in parts:
        q, live = compile_expr(p, c)
        c = replace(c, live=live)
        out.append(q)
    return scope.concat(out, c.options.concat), c.live


def _let(c, name, bound, body):
    q, live = compile_expr(bound, c)
    return compile_expr(body, replace(c, env={**c.env, name: q}, live=live))


def _inner(c: Context, bound: scope.Bound, used: frozenset[str], mine: dict[str, DataFrame], live: Live) -> Context:
    """The scope that an iteration opens: its own variables, and of the others those that are used."""
    env = {k: scope.lift(bound.map, v) for k, v in c.env.items() if k in used and k not in mine}
    return Context({**env, **mine}, bound.loop, live, c.options, False)


def _for(c, name, domain, body, at, order):
    if joined := _value_join(c, name, domain, body, at, order):
        return joined
    q, live = compile_expr(domain, c)
    q = scope.shared(q, c.options) if _has_nodes(domain) and domain.form != "var" else q
    bound = scope.bind(q, c.options, at is not None)
    mine = {name: bound.variable} | ({at: bound.at} if at else {})
    used = free(body) | (free(order[0]) if order else frozenset())
    inside = _inner(c, bound, used, mine, live)
    result, live = compile_expr(body, inside)
    if order:
        keys, live = compile_expr(order[0], replace(inside, live=live))
        placed = sequences.order_by(bound.map, fn.atomise(keys, live, c.options), order[1])
        joined = result.withColumnRenamed("iter", "inner").join(placed, "inner").withColumnRenamed("outer", "iter")
        return seq(numbering.ranked(joined.withColumn("_p", F.col("pos")), ["rank", "_p"])), live
    return scope.back(bound.map, result, bound.structural, c.top), live


def _value_join(c, name, domain, body, at, order):
    """Two loops whose inner domain does not hang on the outer one, joined by an equality: an equi-join of values instead of the
    product of iterations."""
    if at or order or body.form != "for" or name in free(body.args[1]):
        return None
    name2, domain2, body2, at2, order2 = body.args
    if at2 or order2 or name2 == name or body2.form != "if" or body2.args[2] != E("empty"):
        return None
    test, result, _ = body2.args
    if test.form != "cmp" or test.args[0] != "=":
        return None
    sides = test.args[1:]
    uses = [free(s) & {name, name2} for s in sides]
    if uses not in ([{name}, {name2}], [{name2}, {name}]):
        return None
    one, two = sides if uses[0] == {name} else sides[::-1]
    q1, live = compile_expr(domain, c)
    q2, live = compile_expr(domain2, replace(c, live=live))
    q1, q2 = scope.shared(q1, c.options), scope.shared(q2, c.options)
    b1, b2 = scope.bind(q1, c.options), scope.bind(q2, c.options)
    keys = []
    for b, var, side in ((b1, name, one), (b2, name2, two)):
        k, live = compile_expr(side, _inner(c, b, free(side), {var: b.variable}, live))
        k = fn.atomise(k, live, c.options).select("iter", sequences.canonical(F.col("val")).alias("v")).distinct()
        keys.append(k.join(b.map, F.col("iter") == F.col("inner")).select("outer", "inner", "v"))
    a, b = keys[0].withColumnRenamed("inner", "i1"), keys[1].withColumnRenamed("inner", "i2")
    pairs = a.join(b, ["outer", "v"]).select("outer", "i1", "i2").distinct()
    # a pair of structural iterations is one: it holds the enclosing one and orders by the outer loop's, then by the inner loop's
    pairs = pairs.withColumn("inner", F.struct(F.col("outer").alias("iter"), F.struct("i1", "i2").alias("pos")) if b1.structural else F.struct("i1", "i2"))
    from ..session import cut

    pairs = cut(pairs, "pairs")
    pick = lambda bound, i: known(bound.variable.withColumnRenamed("iter", i).join(pairs, i).select(F.col("inner").alias("iter"), "pos", "pre", "val"), facts(bound.variable).with_(rows=None, apart=False))
    env = {k: scope.lift(pairs.select("outer", "inner"), v) for k, v in c.env.items() if k in free(result)}
    inside = Context({**env, name: pick(b1, "i1"), name2: pick(b2, "i2")}, pairs.select(F.col("inner").alias("iter")), live, c.options, False)
    out, live = compile_expr(result, inside)
    return scope.back(pairs.select("outer", "inner"), out, b1.structural), live


def _if(c, test, yes, no):
    true, live = truth_of(test, c)
    c = replace(c, live=live)
    then = c.within(c.loop.join(true, "iter", "left_semi"))
    a, live = compile_expr(yes, then)
    if no == E("empty"):
        return a, live
    b, live = compile_expr(no, replace(c.within(c.loop.join(true, "iter", "left_anti")), live=live))
    what = facts(a).beside(facts(b))
    kinds = {q.schema["pos"].dataType.simpleString() for q in (a, b)}
    if len(kinds) > 1:
        a, b = numbering.ranked(a), numbering.ranked(b)
    return known(seq(a).unionAll(seq(b)), what), live


def truth_of(e: E, c: Context) -> tuple[DataFrame, Live]:
    """The iterations in which an expression holds, as a one-column relation."""
    if e.form == "and":
        a, live = truth_of(e.args[0], c)
        b, live = truth_of(e.args[1], replace(c, live=live))
        return a.join(b, "iter", "left_semi"), live
    if e.form == "or":
        a, live = truth_of(e.args[0], c)
        b, live = truth_of(e.args[1], replace(c, live=live))
        return a.unionAll(b).distinct(), live
    if e.form == "call" and e.args[0] in ("not", "empty", "exists", "boolean", "true", "false"):
        name, args = e.args
        if name in ("true", "false"):
            return c.loop.where(F.lit(name == "true")), c.live
        q, live = truth_of(args[0], c) if name in ("not", "boolean") else compile_expr(args[0], c)
        q = q if name in ("not", "boolean") else sequences.present(q)
        return (c.loop.join(q, "iter", "left_anti") if name in ("not", "empty") else q), live
    if e.form == "cmp":
        op, left, right = e.args
        if c.options.share and "const" in (left.form, right.form):
            if left.form == "const":
                op, left, right = FLIPPED.get(op, op), right, left
            if turn := _turn(left):
                return _truth_by_node(c, left, turn, lambda way: E("cmp", (op, way, right)))
            q, live = _atoms(left, c)
            return sequences.against(q, op, str(right.args[0])), live
        a, live = compile_expr(left, c)
        b, live = compile_expr(right, replace(c, live=live))
        return sequences.general(fn.atomise(a, live, c.options) if _has_nodes(left) else a, fn.atomise(b, live, c.options) if _has_nodes(right) else b, op), live
    if e.form in ("some", "every"):
        name, domain, test = e.args
        q, live = compile_expr(domain, c)
        bound = scope.bind(q, c.options)
        true, live = truth_of(test, _inner(c, bound, free(test), {name: bound.variable}, live))
        if e.form == "some":
            return bound.map.join(true.withColumnRenamed("iter", "inner"), "inner", "left_semi").select(F.col("outer").alias("iter")).distinct(), live
        fails = bound.map.join(true.withColumnRenamed("iter", "inner"), "inner", "left_anti").select(F.col("outer").alias("iter"))
        return c.loop.join(fails, "iter", "left_anti"), live
    q, live = compile_expr(e, c)
    if e.form in ("path", "setop"):
        return sequences.present(q), live
    return sequences.truth(q), live


def _turn(e: E) -> int:
    """Steps of a path up to the last one that leaves its contexts' subtrees, from where on iterations may stand at the same nodes;
    0 if there is none, or if what follows hangs on the iteration."""
    if e.form != "path":
        return 0
    k = max((i + 1 for i, s in enumerate(e.args[1]) if s.axis not in paths.DOWN), default=0)
    return 0 if free(e.args[1][k:]) else k


def _truth_by_node(c: Context, way: E, turn: int, test) -> tuple[DataFrame, Live]:
    """A test that holds if it does for some node after so many steps of a path: every node that they reach is an iteration of its
    own and is tested once, however many iterations reach it, so rows grow with nodes and iterations but not with their product."""
    start, steps = way.args
    q, live = compile_expr(E("path", (start, steps[:turn])), c)
    q = scope.shared(q, c.options)
    each_ = q.select(F.col("pre").alias("iter"), F.lit(1).cast("long").alias("pos"), "pre", "val").dropDuplicates(["pre"])
    nodes = scope.shared(known(each_, facts(q).with_(apart=True, once=True)), c.options)
    rest = E("path", (E("var", (".",)), steps[turn:])) if steps[turn:] else E("var", (".",))
    true, live = truth_of(test(rest), Context({".": nodes}, nodes.select("iter"), live, c.options, False))
    return q.join(true.select(F.col("iter").alias("pre")), "pre", "left_semi").select("iter").distinct(), live


def _has_nodes(e: E) -> bool:
    """Whether a value can hold nodes; atoms need no look at the store."""
    return e.form not in ("const", "empty", "arith", "range", "cmp") and not (e.form == "call" and e.args[0] not in ("doc", "root", "head", "tail", "reverse", "subsequence", "remove", "insert-before"))


def _truth(form):
    def rule(c, *args):
        true, live = truth_of(E(form, args), c)
        return sequences.truth_items(c.loop, true), live

    return rule


def _path(c, start, steps):
    q, live = compile_expr(start, c)
    c = replace(c, live=live)
    plain: list[tuple] = []
    for s in steps:
        if not s.predicates:
            plain.append((s.axis, s.test))
            continue
        if any(map(counts_places, s.predicates)):
            q = paths.path(q, plain, c.live, c.options) if plain else q
            plain = []
            q, live = _step_by_context(c, q, s)
            c = replace(c, live=live)
        elif (tests := _bundled(c, q, s.predicates)) is not None:
            plain.append((s.axis, s.test, *tests))
        else:
            q = paths.path(q, [*plain, (s.axis, s.test)], c.live, c.options)
            plain = []
            for p in s.predicates:
                q, live = _filter_by(c, q, p)
                c = replace(c, live=live)
    return (paths.path(q, plain, c.live, c.options) if plain else q), c.live


FLIPPED = {"=": "=", "<": ">", "<=": ">=", ">": "<", ">=": "<="}


def _bundled(c, q, predicates) -> list[paths.Test] | None:
    """The predicates as tests inside a bundle, if all of them can be decided from the store alone."""
    if c.options.path == "stepwise":
        return None
    parts, out = c.live.parts(c.options.split, facts(q).parts), []
    for p in predicates:
        for one in _conjuncts(p):
            test = _as_test(one)
            if test is None or not all(paths.fits(test, part) for part in parts):
                return None
            out.append(test)
    return out


def _conjuncts(p: E) -> list[E]:
    return [x for side in p.args for x in _conjuncts(side)] if p.form == "and" else [p]


def _as_test(p: E) -> paths.Test | None:
    """`way`, `way op constant` or `constant op way`, the way going down from the node itself."""
    op, way, value = "", p, ""
    if p.form == "cmp":
        op, way, const = p.args
        if way.form == "const":
            op, way, const = FLIPPED.get(op, ""), const, way
        if op not in FLIPPED or const.form != "const":
            return None
        value = str(const.args[0])
        # texts of leaves decide: an empty leaf has none, so the constant must be one that an empty value never meets
        if value == "" if op == "=" else not re.match(sequences.NUMBER, value):
            return None
    if way.form != "path" or way.args[0] != E("var", (".",)) or any(s.predicates for s in way.args[1]):
        return None
    return paths.Test(tuple((s.axis, s.test) for s in way.args[1]), op, value)


def _step_by_context(c, q, s: Step):
    """Places count per context node: an iteration each, then back, in document order. Backward axes count backwards."""
    bound = scope.bind(q, c.options)
    used = frozenset().union(*map(free, s.predicates))
    inside = _inner(c, bound, used, {}, c.live)
    found = paths.step(bound.variable, s.axis, s.test, c.live, c.options)
    if s.axis.startswith(("preceding", "ancestor")):
        found = known(sequences.reverse(found), facts(found))
    for p in s.predicates:
        found, live = _filter_by(inside, found, p)
        inside = replace(inside, live=live)
    back = scope.back(bound.map, found, bound.structural, c.top)
    return known(paths.in_document_order(back), facts(back)), inside.live


def _filter_by(c, q, p: E):
    """Items for which a predicate holds; a number asks for a place."""
    what = facts(q)
    if p.form == "const" and counts_places(p):
        return known(sequences.at(q, int(float(p.args[0]))), what), c.live
    if p == E("call", ("last", ())):
        return known(sequences.last(q), what), c.live
    used = free(p)
    ranked = known(numbering.ranked(q), what) if counts_places(p) else q
    bound = scope.bind(ranked, c.options)
    mine = {".": bound.variable}
    if "position()" in used:
        mine["position()"] = scope.bind(ranked, c.options, True).at
    if "last()" in used:
        total = fn.count(ranked, c.loop)
        mine["last()"] = scope.lift(bound.map, total)
    true, live = truth_of(p, _inner(c, bound, used, mine, c.live))
    keep = bound.variable.withColumnRenamed("iter", "inner").join(true.withColumnRenamed("iter", "inner"), "inner", "left_semi")
    if bound.structural:
        return known(keep.select(F.col("inner.iter").alias("iter"), F.col("inner.pos").alias("pos"), "pre", "val"), what), live
    outer = keep.withColumn("outer", F.lit(0).cast("long")) if c.top else keep.join(bound.map, "inner")
    return known(outer.select(F.col("outer").alias("iter"), F.col("inner").alias("pos"), "pre", "val"), what), live


def _filter(c, start, p):
    q, live = compile_expr(start, c)
    return _filter_by(replace(c, live=live), q, p)


def _element(c, tag, content):
    q, live = compile_expr(content, c)
    return construct.element(tag, q, c.loop, live, c.options)


def _setop(c, op, a, b):
    x, live = compile_expr(a, c)
    y, live = compile_expr(b, replace(c, live=live))
    what = facts(x).beside(facts(y)) if op == "union" else facts(x)
    return known({"union": sequences.union, "intersect": sequences.intersect, "except": sequences.except_}[op](x, y), what), live


def _nodecmp(c, op, a, b):
    x, live = compile_expr(a, c)
    y, live = compile_expr(b, replace(c, live=live))
    return sequences.node_compare(x, y, op), live


def _two(c, a, b):
    x, live = _atoms(a, c)
    y, live = _atoms(b, replace(c, live=live))
    return x, y, live


def _atoms(e, c):
    q, live = compile_expr(e, c)
    return (fn.atomise(q, live, c.options) if _has_nodes(e) else q), live


def _arith(c, op, a, b):
    x, y, live = _two(c, a, b)
    return fn.pairwise(x, y, fn.arithmetic(op)), live


def _range(c, a, b):
    x, y, live = _two(c, a, b)
    return fn.range_to(x, y), live


def _literal(e: E) -> str:
    if e.form != "const":
        raise TypeError("a literal is asked for here")
    return e.args[0]


def _call(c, name, args):
    if name in ("position", "last"):
        return _var(c, f"{name}()")
    if name in ("not", "empty", "exists", "boolean", "true", "false"):
        true, live = truth_of(E("call", (name, args)), c)
        return sequences.truth_items(c.loop, true), live
    if name == "doc":
        store, what = c.live.parts(True)[0], Facts(frozenset({0}))
        if p := c.live.profile:
            what = Facts(frozenset({0}), p.roots.n if c.top else None, c.top, (p.roots.lo, p.roots.hi), p.roots.widest, p.root_names, True)
        roots = store.between(what.span).where("level = 0").select("pre")
        return known(paths.placed(c.loop.crossJoin(F.broadcast(roots) if c.live.single else roots)), what), c.live
    if name in ("count", "root", "name", "reverse", "head", "tail", "subsequence", "remove", "insert-before"):
        q, live = compile_expr(args[0], c)
        if name == "count":
            return fn.count(q, c.loop), live
        if name == "root":
            return fn.root(q, live), live
        if name == "name":
            return fn.name(q, live), live
        if name in ("reverse", "head", "tail", "remove"):
            chosen = {"reverse": sequences.reverse, "head": lambda q: sequences.at(q, 1), "tail": lambda q: sequences.subsequence(q, 2), "remove": lambda q: sequences.remove(q, int(_literal(args[1])))}[name](q)
            return known(chosen, facts(q)), live
        if name == "insert-before":
            new, live = compile_expr(args[2], replace(c, live=live))
            return sequences.insert_before(q, int(_literal(args[1])), new), live
        return known(sequences.subsequence(q, *(int(_literal(a)) for a in args[1:])), facts(q)), live
    q, live = _atoms(args[0], c)
    if name in ("sum", "avg", "min", "max"):
        f = {"sum": fn.sum_, "avg": fn.avg, "min": lambda q, l: fn.extreme(q, l, True), "max": lambda q, l: fn.extreme(q, l, False)}[name]
        return f(q, c.loop), live
    if name in ("data", "string"):
        return (q if name == "data" else fn.string(q, c.loop)), live
    if name == "string-join":
        return fn.string_join(q, c.loop, _literal(args[1])), live
    if name == "distinct-values":
        return sequences.distinct_values(q), live
    if name == "tokenize":
        return fn.tokenize(q, _literal(args[1])), live
    if name == "replace":
        return fn.map_value(q, lambda v: F.regexp_replace(v, _literal(args[1]), _literal(args[2]))), live
    if name == "substring":
        start = int(_literal(args[1]))
        return fn.map_value(q, lambda v: F.substring(v, start, int(_literal(args[2])) if len(args) > 2 else 2**30)), live
    if name in fn.TEXT:
        return fn.map_value(q, fn.TEXT[name]).where("val IS NOT NULL"), live
    if name in fn.EXTERNAL:
        return fn.map_value(q, fn.EXTERNAL[name]), live
    if name == "index-of":
        v, live = _atoms(args[1], replace(c, live=live))
        return sequences.index_of(q, v), live
    if name in fn.TEXT2:
        for other in args[1:]:
            v, live = _atoms(other, replace(c, live=live))
            q = fn.pairwise(q, v, fn.TEXT2[name])
        return q, live
    raise NameError(f"no function {name}()")


RULES = {"const": _const, "empty": _empty, "var": _var, "seq": _seq, "let": _let, "for": _for, "if": _if, "path": _path, "filter": _filter, "element": _element, "setop": _setop, "nodecmp": _nodecmp, "arith": _arith, "range": _range, "call": _call, **{f: _truth(f) for f in ("and", "or", "cmp", "some", "every")}}


def run(spark: SparkSession, query: str | E, live: Live | None = None, options: Options = Options(), env: dict[str, DataFrame] | None = None) -> tuple[DataFrame, Live]:
    """The top-level sequence (iteration 0) of a query, and all nodes it can name. env: external variables."""
    if live is None:
        live = Live(spark.createDataFrame([], "frag long, pre long, size long, level int, kind string, prop string, parent long"))
    loop = scope.top(spark)
    q, live = compile_expr(parse(query) if isinstance(query, str) else query, Context(env or {}, loop, live, options))
    return known(q.select(*SEQ_COLUMNS), facts(q)), live


def evaluate(e: str, c: Context) -> tuple[DataFrame, Live]:
    """An expression in a scope made by hand."""
    return compile_expr(parse(e), c)


def each(q: DataFrame, live: Live, name: str = "x", options: Options = Options()) -> Context:
    """A scope with one iteration an item of a top-level sequence."""
    bound = scope.bind(scope.shared(q, options), options)
    return Context({name: bound.variable}, bound.loop, live, options, False)


def to_rows(c: Context, **columns: str) -> DataFrame:
    """One row an iteration, a column an expression of one atom or node; null where it is empty. Columns do not see each other's nodes."""
    out = c.loop
    for name, text in columns.items():
        e = parse(text)
        q, live = compile_expr(e, c)
        q = fn.atomise(q, live, c.options) if _has_nodes(e) else q
        out = out.join(q.select("iter", F.col("val").alias(name)), "iter", "left")
    return out.drop("iter")


__all__ = ["Context", "axes", "atoms", "compile_expr", "each", "evaluate", "run", "to_rows", "truth_of"]
