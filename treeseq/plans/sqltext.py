"""Core expressions to the text of one SQL query over a table `nodes`, for Spark or for another SQL engine.

A scope's iteration is a list of columns i0, i1, ..: an inner one is its outer one's columns and the place of the bound item, so
neither numbering nor a scope map is computed, and going back to the enclosing scope only renames columns. A sequence is
(i.., p.., pre, val); its order is that of the columns p.., which are unique in an iteration. Each relation is a common table
expression; the steps of a path are joins of one of them.

Constructors and functions beyond those in FUNCTIONS are refused: plans evaluate them.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from .parser import E, Step, counts_places, free, parse

FUNCTIONS = ("doc", "count", "sum", "min", "max", "data", "string", "position", "last", "not", "empty", "exists", "boolean", "true", "false")
#: Ordered concatenation of texts, by dialect.
JOINED = {"spark": "listagg({0}, '') WITHIN GROUP (ORDER BY {1})", "duckdb": "string_agg({0}, '' ORDER BY {1})"}


@dataclass(frozen=True)
class Rel:
    """A common table expression: its name, how many columns its iterations and its places have, and whether it holds texts only."""

    name: str
    iters: int
    places: int = 1
    items: str = "any"  # atoms, texts (text nodes), told (text nodes, val holds their texts), any


@dataclass(frozen=True)
class Scope:
    loop: Rel
    env: dict


def quoted(text: str) -> str:
    """A literal that all dialects read alike: neither quotes nor backslashes inside."""
    out = []
    for ch in text:
        if ch in "'\\":
            out.append(f"chr({ord(ch)})")
        elif out and out[-1].startswith("'"):
            out[-1] = out[-1][:-1] + ch + "'"
        else:
            out.append(f"'{ch}'")
    return "(" + " || ".join(out) + ")" if len(out) > 1 else (out or ["''"])[0]


def cols(n: int, letter: str = "i", of: str = "") -> list[str]:
    return [f"{of}{letter}{k}" for k in range(n)]


def same(a: str, b: str, n: int) -> str:
    return " AND ".join(f"{a}.i{k} = {b}.i{k}" for k in range(n))


def number(v: str) -> str:
    return f"CASE WHEN {v} <> '' AND regexp_replace({v}, '^[ ]*[+-]?([0-9]+([.][0-9]*)?|[.][0-9]+)([eE][+-]?[0-9]+)?[ ]*$', '') = '' THEN TRY_CAST({v} AS DOUBLE) END"


def canonical(v: str) -> str:
    """Equal numbers in equal spelling, told apart from texts."""
    return f"CASE WHEN {number(v)} IS NULL THEN 't' || {v} ELSE 'n' || CAST({number(v)} + 0.0 AS STRING) END"


def whole(v: str) -> str:
    """A number as text, without a fraction where it has none, else the shortest decimal."""
    decimal = f"CAST(CAST(round({v}, 9) AS DECIMAL(38, 9)) AS STRING)"
    return f"CASE WHEN {v} = floor({v}) AND abs({v}) < 1e15 THEN CAST(CAST({v} AS BIGINT) AS STRING) ELSE regexp_replace(regexp_replace({decimal}, '0+$', ''), '[.]$', '') END"


def axis(name: str, c: str, v: str) -> str:
    """The test that joins candidates to contexts; down and up go by fragment with a band, child and parent by one equality."""
    frag, below = f"{v}.frag = {c}.frag AND ", f"{v}.pre > {c}.pre AND {v}.pre <= {c}.pre + {c}.size"
    above = f"{c}.pre > {v}.pre AND {c}.pre <= {v}.pre + {v}.size"
    own = f"{v}.pre = {c}.pre"
    test = {
        "child": f"{v}.parent = {c}.pre",
        "attribute": f"{v}.parent = {c}.pre",
        "parent": f"{v}.pre = {c}.parent",
        "self": own,
        "descendant": frag + below,
        "descendant-or-self": f"{frag}{v}.pre >= {c}.pre AND {v}.pre <= {c}.pre + {c}.size",
        "ancestor": frag + above,
        "ancestor-or-self": f"{frag}{c}.pre >= {v}.pre AND {c}.pre <= {v}.pre + {v}.size",
        "following": f"{frag}{v}.pre > {c}.pre + {c}.size",
        "preceding": f"{frag}{v}.pre + {v}.size < {c}.pre",
        "following-sibling": f"{v}.parent = {c}.parent AND {v}.pre > {c}.pre",
        "preceding-sibling": f"{v}.parent = {c}.parent AND {v}.pre < {c}.pre",
        "namespace": "1 = 0",
    }[name]
    kind = f" AND {v}.kind = 'attr'" if name == "attribute" else "" if name in ("self", "ancestor-or-self", "descendant-or-self") else f" AND {v}.kind <> 'attr'"
    return test + kind


def node_test(name: str, axis_name: str, v: str) -> str:
    if name == "node()":
        return ""
    if name in ("text()", "comment()"):
        return f" AND {v}.kind = '{name[:-2]}'"
    if axis_name == "attribute":
        return "" if name == "*" else f" AND substr({v}.prop, 1, {len(name) + 1}) = {quoted(name + '=')}"
    return f" AND {v}.kind = 'elem'" + ("" if name == "*" else f" AND {v}.prop = {quoted(name)}")


class Writer:
    def __init__(self, dialect: str, nodes: str, owned: bool = False):
        """owned: the relation tells of each node which element it is or hangs on, in a column owner."""
        self.joined, self.nodes, self.parts, self.owned = JOINED[dialect], nodes, [], owned

    def add(self, body: str, iters: int, places: int = 1, items: str = "any") -> Rel:
        self.parts.append(body)
        return Rel(f"q{len(self.parts)}", iters, places, items)

    # sequences

    def atoms(self, loop: Rel, value: str) -> Rel:
        return self.add(f"SELECT {', '.join(cols(loop.iters))}, CAST(1 AS BIGINT) AS p0, CAST(NULL AS BIGINT) AS pre, {value} AS val FROM {loop.name}", loop.iters, items="atoms")

    def union(self, rels: list[Rel], tagged: bool) -> Rel:
        """One after the other (tagged), or sequences of different iterations beside each other."""
        n = max(r.places for r in rels)
        one = lambda j, r: f"SELECT {', '.join([*cols(r.iters), *([f'CAST({j} AS BIGINT) AS p0'] if tagged else []), *(f'p{k} AS p{k + tagged}' if k < r.places else f'CAST(0 AS BIGINT) AS p{k + tagged}' for k in range(n))])}, pre, val FROM {r.name}"
        items = rels[0].items if len({r.items for r in rels}) == 1 else "any"
        return self.add(" UNION ALL ".join(one(j, r) for j, r in enumerate(rels)), rels[0].iters, n + tagged, items)

    def texts(self, q: Rel) -> Rel:
        """Nodes replaced by their string values."""
        if q.items == "atoms":
            return q
        keys = [*cols(q.iters, of="q."), *cols(q.places, "p", "q.")]
        own = "CASE WHEN t.kind = 'attr' THEN substr(t.prop, instr(t.prop, '=') + 1) ELSE t.prop END"
        if q.items == "texts":
            return self.add(f"SELECT {', '.join(keys)}, CAST(NULL AS BIGINT) AS pre, t.prop AS val FROM {q.name} q JOIN {self.nodes} t ON t.pre = q.pre AND t.kind = 'text'", q.iters, q.places, "atoms")
        if q.items == "told":
            return self.add(f"SELECT {', '.join([*cols(q.iters), *cols(q.places, 'p')])}, CAST(NULL AS BIGINT) AS pre, val FROM {q.name}", q.iters, q.places, "atoms")
        below = f"t.frag = c.frag AND t.pre >= c.pre AND t.pre <= c.pre + c.size AND (t.kind = 'text' OR t.pre = c.pre AND t.kind <> 'elem')"
        nodes = f"SELECT {', '.join(keys)}, CAST(NULL AS BIGINT) AS pre, coalesce({self.joined.format(own, 't.pre')}, '') AS val FROM {q.name} q JOIN {self.nodes} c ON c.pre = q.pre LEFT JOIN {self.nodes} t ON {below} GROUP BY {', '.join(keys)}"
        rest = f"SELECT {', '.join([*cols(q.iters), *cols(q.places, 'p')])}, pre, val FROM {q.name} WHERE pre IS NULL"
        return self.add(f"{nodes} UNION ALL {rest}", q.iters, q.places, "atoms")

    def bind(self, q: Rel) -> tuple[Rel, Rel]:
        """The inner loop over a sequence's items, and its variable."""
        inner = [*cols(q.iters), *(f"p{k} AS i{q.iters + k}" for k in range(q.places))]
        n = q.iters + q.places
        loop = self.add(f"SELECT {', '.join(inner)} FROM {q.name}", n)
        return loop, self.add(f"SELECT {', '.join(inner)}, CAST(1 AS BIGINT) AS p0, pre, val FROM {q.name}", n, items=q.items)

    def back(self, q: Rel, outer: int) -> Rel:
        """From an inner scope to the enclosing one: columns of the iteration become places."""
        n = q.iters - outer
        places = [*(f"i{outer + k} AS p{k}" for k in range(n)), *(f"p{k} AS p{n + k}" for k in range(q.places))]
        return self.add(f"SELECT {', '.join([*cols(outer), *places])}, pre, val FROM {q.name}", outer, n + q.places, q.items)

    def kept(self, q: Rel, true: Rel, negate: bool = False, inner: bool = False) -> Rel:
        """Rows of iterations that are (not) among those given; inner: given by iteration and place."""
        match = [f"t.i{k} = q.i{k}" for k in range(q.iters)] + [f"t.i{q.iters + k} = q.p{k}" for k in range(q.places) if inner]
        return self.add(f"SELECT q.* FROM {q.name} q WHERE {'NOT ' * negate}EXISTS (SELECT 1 FROM {true.name} t WHERE {' AND '.join(match)})", q.iters, q.places, q.items)

    # expressions

    def expr(self, e: E, s: Scope) -> Rel:
        rule = getattr(self, f"e_{e.form}", None)
        if rule is None:
            if e.form in ("and", "or", "cmp", "some", "every"):
                return self.marked(self.truth(e, s), s)
            raise NotImplementedError(f"no SQL text for {e.form}")
        return rule(s, *e.args)

    def marked(self, true: Rel, s: Scope) -> Rel:
        return self.atoms(s.loop, f"CASE WHEN EXISTS (SELECT 1 FROM {true.name} t WHERE {same('t', s.loop.name, s.loop.iters)}) THEN 'true' ELSE 'false' END")

    def e_const(self, s, value):
        return self.atoms(s.loop, quoted(str(value)))

    def e_empty(self, s):
        return self.add(f"SELECT {', '.join(cols(s.loop.iters))}, CAST(1 AS BIGINT) AS p0, CAST(NULL AS BIGINT) AS pre, '' AS val FROM {s.loop.name} WHERE 1 = 0", s.loop.iters, items="atoms")

    def e_var(self, s, name):
        if name not in s.env:
            raise NameError(f"no variable ${name}")
        loop, q = s.env[name]
        if loop == s.loop.name:
            return q
        keys = [*cols(s.loop.iters, of="l."), *cols(q.places, "p", "v.")]
        return self.add(f"SELECT {', '.join(keys)}, v.pre, v.val FROM {s.loop.name} l JOIN {q.name} v ON {same('l', 'v', q.iters)}", s.loop.iters, q.places, q.items)

    def e_seq(self, s, *parts):
        return self.union([self.expr(p, s) for p in parts], True)

    def e_let(self, s, name, bound, body):
        return self.expr(body, replace(s, env={**s.env, name: (s.loop.name, self.expr(bound, s))}))

    def e_for(self, s, name, domain, body, at, order):
        q = self.expr(domain, s)
        loop, var = self.bind(q)
        env = {**s.env, name: (loop.name, var)}
        if at:
            env[at] = (loop.name, self.bind(self.numbered(q))[1])
        inside = Scope(loop, env)
        out = self.expr(body, inside)
        if order:
            out = self.ordered(out, self.texts(self.expr(order[0], inside)), loop, s.loop.iters, order[1])
        return self.back(out, s.loop.iters)

    def numbered(self, q: Rel, total: bool = False) -> Rel:
        """Each item's place in its sequence, or the sequence's length, as the item itself."""
        by = f"PARTITION BY {', '.join(cols(q.iters))}"
        n = f"COUNT(*) OVER ({by})" if total else f"ROW_NUMBER() OVER ({by} ORDER BY {', '.join(cols(q.places, 'p'))})"
        return self.add(f"SELECT {', '.join([*cols(q.iters), *cols(q.places, 'p')])}, CAST(NULL AS BIGINT) AS pre, CAST({n} AS STRING) AS val FROM {q.name}", q.iters, q.places, "atoms")

    def ordered(self, out: Rel, keys: Rel, loop: Rel, outer: int, descending: bool) -> Rel:
        """Inner iterations by a key, numbers first: the rank goes before what else places a row."""
        way = "DESC NULLS LAST" if descending else "ASC NULLS FIRST"
        own = cols(loop.iters, of="l.")
        by = [f"{number('k.val')} {way}", f"k.val {way}", *own[outer:]]
        rank = self.add(f"SELECT {', '.join(own)}, CAST(ROW_NUMBER() OVER (PARTITION BY {', '.join(own[:outer])} ORDER BY {', '.join(by)}) AS BIGINT) AS r FROM {loop.name} l LEFT JOIN {keys.name} k ON {same('k', 'l', loop.iters)}", loop.iters)
        # the rank goes before the iteration's own columns, which change nothing behind it
        iters = [*cols(outer, of="q."), f"r.r AS i{outer}", *(f"q.i{k} AS i{k + 1}" for k in range(outer, out.iters))]
        return self.add(f"SELECT {', '.join([*iters, *cols(out.places, 'p', 'q.')])}, q.pre, q.val FROM {out.name} q JOIN {rank.name} r ON {same('q', 'r', loop.iters)}", out.iters + 1, out.places, out.items)

    def e_if(self, s, test, yes, no):
        true = self.truth(test, s)
        a = self.expr(yes, replace(s, loop=self.kept(replace(s.loop, places=0), true)))
        return a if no == E("empty") else self.union([a, self.expr(no, replace(s, loop=self.kept(replace(s.loop, places=0), true, True)))], False)

    def e_path(self, s, start, steps):
        q, plain = self.expr(start, s), []
        for one in steps:
            if any(map(counts_places, one.predicates)):
                q = self.placed(self.steps(q, plain), one, s)
                plain = []
            elif one.predicates:
                q, plain = self.steps(q, [*plain, one]), []
                for p in one.predicates:
                    q = self.filtered(q, p, s)
            else:
                plain.append(one)
        return self.steps(q, plain)

    def steps(self, q: Rel, steps: list[Step]) -> Rel:
        """k steps in one relation; the first needs no look at its contexts where their rank is enough."""
        if not steps:
            return q
        joins, c = [], "q"
        if steps[0].axis not in ("child", "attribute", "self"):
            joins.append(f"JOIN {self.nodes} c ON c.pre = q.pre")
            c = "c"
        for k, one in enumerate(steps):
            joins.append(f"JOIN {self.nodes} v{k} ON {axis(one.axis, c, f'v{k}')}{node_test(one.test, one.axis, f'v{k}')}")
            c = f"v{k}"
            if self.owned and k and one.axis == "child" and one.test == "text()" and "(" not in (steps[k - 1].test) and steps[k - 1].test != "*" and steps[k - 1].axis != "attribute":
                joins[-1] += f" AND v{k}.owner = {quoted(steps[k - 1].test)}"
        if steps[-1].test == "text()":  # a text is told along with its rank
            inner = f"SELECT DISTINCT {', '.join(cols(q.iters, of='q.'))}, {c}.pre AS pre, {c}.prop AS val FROM {q.name} q {' '.join(joins)}"
            return self.add(f"SELECT {', '.join(cols(q.iters))}, pre AS p0, pre, val FROM ({inner}) d", q.iters, items="told")
        inner = f"SELECT DISTINCT {', '.join(cols(q.iters, of='q.'))}, {c}.pre AS pre FROM {q.name} q {' '.join(joins)}"
        return self.add(f"SELECT {', '.join(cols(q.iters))}, pre AS p0, pre, CAST(NULL AS STRING) AS val FROM ({inner}) d", q.iters)

    def placed(self, q: Rel, one: Step, s: Scope) -> Rel:
        """Places count in each context by itself, backwards on backward axes."""
        loop, var = self.bind(q)
        inside = Scope(loop, s.env)
        found = self.steps(var, [replace(one, predicates=())])
        if one.axis.startswith(("preceding", "ancestor")):
            found = self.add(f"SELECT {', '.join(cols(found.iters))}, -pre AS p0, pre, val FROM {found.name}", found.iters, items=found.items)
        for p in one.predicates:
            found = self.filtered(found, p, inside)
        inner = f"SELECT DISTINCT {', '.join(cols(q.iters))}, pre FROM {found.name}"
        return self.add(f"SELECT {', '.join(cols(q.iters))}, pre AS p0, pre, CAST(NULL AS STRING) AS val FROM ({inner}) d", q.iters, items="texts" if found.items == "told" else found.items)

    def filtered(self, q: Rel, p: E, s: Scope) -> Rel:
        loop, var = self.bind(q)
        env = {**s.env, ".": (loop.name, var)}
        if p.form == "const" and counts_places(p):
            p = E("cmp", ("=", E("call", ("position", ())), p))
        elif p == E("call", ("last", ())):
            p = E("cmp", ("=", E("call", ("position", ())), p))
        used = free(p)
        for name, total in (("position()", False), ("last()", True)):
            if name in used:
                env[name] = (loop.name, self.bind(self.numbered(q, total))[1])
        return self.kept(q, self.truth(p, Scope(loop, env)), inner=True)

    def e_filter(self, s, start, p):
        return self.filtered(self.expr(start, s), p, s)

    def e_setop(self, s, op, a, b):
        keys = lambda r: f"SELECT {', '.join(cols(r.iters))}, pre FROM {r.name}"
        x, y = self.expr(a, s), self.expr(b, s)
        word = {"union": "UNION", "intersect": "INTERSECT", "except": "EXCEPT"}[op]
        return self.add(f"SELECT {', '.join(cols(x.iters))}, pre AS p0, pre, CAST(NULL AS STRING) AS val FROM ({keys(x)} {word} {keys(y)}) d", x.iters)

    def e_nodecmp(self, s, op, a, b):
        return self.pairs(self.expr(a, s), self.expr(b, s), f"CASE WHEN a.pre {({'is': '=', '<<': '<', '>>': '>'})[op]} b.pre THEN 'true' ELSE 'false' END")

    def pairs(self, a: Rel, b: Rel, value: str) -> Rel:
        """A value of the single items of two sequences; nothing where a side is empty or the value is null."""
        both = f"SELECT {', '.join(cols(a.iters, of='a.'))}, {value} AS val FROM {a.name} a JOIN {b.name} b ON {same('a', 'b', a.iters)}"
        return self.add(f"SELECT {', '.join(cols(a.iters))}, CAST(1 AS BIGINT) AS p0, CAST(NULL AS BIGINT) AS pre, val FROM ({both}) d WHERE val IS NOT NULL", a.iters, items="atoms")

    def e_arith(self, s, op, a, b):
        x, y = number("a.val"), f"({number('b.val')})"
        value = f"round(({x}) {op} {y}, 9)" if op in "+-*" else f"round(({x}) {'/' if op == 'div' else '%'} nullif({y}, 0), 9)"
        return self.pairs(self.texts(self.expr(a, s)), self.texts(self.expr(b, s)), whole(value))

    def e_call(self, s, name, args):
        if name in ("position", "last"):
            return self.e_var(s, f"{name}()")
        if name in ("not", "empty", "exists", "boolean", "true", "false"):
            return self.marked(self.truth(E("call", (name, args)), s), s)
        if name == "doc":
            return self.add(f"SELECT {', '.join(cols(s.loop.iters, of='l.'))}, n.pre AS p0, n.pre, CAST(NULL AS STRING) AS val FROM {s.loop.name} l CROSS JOIN (SELECT pre FROM {self.nodes} WHERE level = 0) n", s.loop.iters)
        if name not in FUNCTIONS:
            raise NotImplementedError(f"no SQL text for {name}()")
        q = self.expr(args[0], s)
        if name == "count":
            return self.per_loop(q, "CAST(COUNT(*) AS STRING)", s, "0")
        q = self.texts(q)
        if name == "data":
            return q
        if name == "string":
            return self.per_loop(q, "MIN(val)", s, "")
        if name == "sum":
            return self.per_loop(q, whole(f"CAST(SUM(CAST({number('val')} AS DECIMAL(38, 9))) AS DOUBLE)"), s, "0")
        n = f"{name.upper()}({number('val')})"
        return self.per_loop(q, f"CASE WHEN {n} IS NULL THEN {name.upper()}(val) ELSE {whole(n)} END", s, None)

    def per_loop(self, q: Rel, value: str, s: Scope, empty: str | None) -> Rel:
        """One atom an iteration; for those without a row `empty`, or nothing."""
        per = self.add(f"SELECT {', '.join(cols(q.iters))}, {value} AS v FROM {q.name} GROUP BY {', '.join(cols(q.iters))}", q.iters)
        v = "a.v" if empty is None else f"coalesce(a.v, {quoted(empty)})"
        return self.add(f"SELECT {', '.join(cols(q.iters, of='l.'))}, CAST(1 AS BIGINT) AS p0, CAST(NULL AS BIGINT) AS pre, {v} AS val FROM {s.loop.name} l {'' if empty is None else 'LEFT '}JOIN {per.name} a ON {same('a', 'l', q.iters)}", q.iters, items="atoms")

    # conditions: the iterations in which an expression holds

    def iters_of(self, q: Rel) -> Rel:
        return self.add(f"SELECT DISTINCT {', '.join(cols(q.iters))} FROM {q.name}", q.iters, 0)

    def truth(self, e: E, s: Scope) -> Rel:
        loop = replace(s.loop, places=0)
        if e.form == "and":
            return self.kept(self.truth(e.args[0], s), self.truth(e.args[1], s))
        if e.form == "or":
            a, b = (self.truth(x, s) for x in e.args)
            keys = ", ".join(cols(loop.iters))
            return self.add(f"SELECT {keys} FROM {a.name} UNION SELECT {keys} FROM {b.name}", loop.iters, 0)
        if e.form == "call" and e.args[0] in ("true", "false"):
            return self.add(f"SELECT * FROM {loop.name} WHERE 1 = {int(e.args[0] == 'true')}", loop.iters, 0)
        if e.form == "call" and e.args[0] in ("not", "empty", "exists", "boolean"):
            name, args = e.args
            q = self.truth(args[0], s) if name in ("not", "boolean") else self.iters_of(self.expr(args[0], s))
            return self.kept(loop, q, name in ("not", "empty"))
        if e.form == "cmp":
            return self.compared(e.args[0], *(self.texts(self.expr(x, s)) for x in e.args[1:]))
        if e.form in ("some", "every"):
            name, domain, test = e.args
            inner, var = self.bind(self.expr(domain, s))
            true = self.truth(test, Scope(inner, {**s.env, name: (inner.name, var)}))
            hit = self.kept(replace(inner, places=0), true, e.form == "every")
            return self.kept(loop, replace(hit, iters=loop.iters), e.form == "every")
        q = self.expr(e, s)
        if e.form in ("path", "setop"):
            return self.iters_of(q)
        false = f"pre IS NULL AND (val IN ('', 'false', '0', 'NaN') OR {number('val')} = 0)"
        keys = ", ".join(cols(q.iters))
        return self.add(f"SELECT {keys} FROM {q.name} GROUP BY {keys} HAVING NOT (COUNT(*) = 1 AND MAX(CASE WHEN {false} THEN 1 ELSE 0 END) = 1)", q.iters, 0)

    def compared(self, op: str, a: Rel, b: Rel) -> Rel:
        """Iterations in which some pair compares: equality by values, orders by the extremes of numbers or of other texts."""
        own = ", ".join(cols(a.iters, of="a."))
        if op == "=":
            keyed = lambda r: self.add(f"SELECT DISTINCT {', '.join(cols(r.iters))}, {canonical('val')} AS v FROM {r.name}", r.iters)
            x, y = keyed(a), keyed(b)
            return self.add(f"SELECT DISTINCT {own} FROM {x.name} a JOIN {y.name} b ON {same('a', 'b', a.iters)} AND a.v = b.v", a.iters, 0)
        n, t, c = number("val"), f"CASE WHEN {number('val')} IS NULL THEN val END", canonical("val")
        ends = lambda r: self.add(f"SELECT {', '.join(cols(r.iters))}, MIN({n}) AS ln, MAX({n}) AS hn, MIN({t}) AS lt, MAX({t}) AS ht, MIN({c}) AS lc, MAX({c}) AS hc FROM {r.name} GROUP BY {', '.join(cols(r.iters))}", r.iters)
        x, y = ends(a), ends(b)
        l, r = ("l", "h") if op[0] == "<" else ("h", "l")
        test = "NOT (a.lc = a.hc AND b.lc = b.hc AND a.lc = b.lc)" if op == "!=" else f"(coalesce(a.{l}n {op} b.{r}n, false) OR coalesce(a.{l}t {op} b.{r}t, false))"
        return self.add(f"SELECT {own} FROM {x.name} a JOIN {y.name} b ON {same('a', 'b', a.iters)} WHERE {test}", a.iters, 0)


#: A node's text that is told along is no value of its own.
VALUE = "CASE WHEN pre IS NULL THEN val END AS val"


def to_sql(query: str, dialect: str = "spark", nodes: str = "nodes") -> str:
    """A query's text: columns pos (dense, from 1), pre and val of its result.

    The last number is a row number over all rows, as a top-level sequence is one list; `keys_sql` leaves it out.
    """
    body, out = _written(query, dialect, nodes)
    return f"{body} SELECT CAST(ROW_NUMBER() OVER (ORDER BY {', '.join(cols(out.places, 'p'))}) AS BIGINT) AS pos, pre, {VALUE} FROM {out.name}"


def keys_sql(query: str, dialect: str = "spark", nodes: str = "nodes", owned: bool = False) -> str:
    """As to_sql, but with the places as they are (p0, p1, ..), which need no sort of the whole result; owned: see Writer."""
    body, out = _written(query, dialect, nodes, owned)
    return f"{body} SELECT {', '.join(cols(out.places, 'p'))}, pre, {VALUE} FROM {out.name}"


def _written(query: str, dialect: str, nodes: str, owned: bool = False) -> tuple[str, Rel]:
    w = Writer(dialect, nodes, owned)
    top = w.add("SELECT CAST(0 AS BIGINT) AS i0", 1)
    out = w.expr(parse(query), Scope(top, {}))
    return "WITH " + ", ".join(f"q{k} AS ({body})" for k, body in enumerate(w.parts, 1)), out
