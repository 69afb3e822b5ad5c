"""Worked examples, random trees against a recursive walk, numbering, constructors and the parser."""

import random

import pytest
from pyspark.sql import functions as F

from treeseq import functions as fn
from treeseq.baselines import Tree
from treeseq.operators import axes, numbering, paths, rangejoin, scope, sequences, serialize
from treeseq.plans.compiler import run
from treeseq.plans.parser import E, parse
from treeseq.schema import BOTH, BUNDLING, NO_OPTIMISATION, NODE, RANKING, Live, Options
from treeseq.sources import encode

SETTINGS = [Options(), NO_OPTIMISATION, RANKING, BUNDLING, BOTH, Options("twopass"), Options("ordered_id")]


def listed(q):
    return [r.val if r.pre is None else r.pre for r in sorted(q.collect(), key=lambda r: r.pos)]


def values(spark, text, options=Options()):
    return listed(run(spark, text, None, options)[0])


@pytest.mark.parametrize("options", SETTINGS[:4], ids=lambda o: f"{o.numbering}-{o.path}")
def test_loops_over_literals(spark, options):
    assert values(spark, "for $v in (1,2,3) return (10,$v)", options) == ["10", "1", "10", "2", "10", "3"]
    assert values(spark, "for $a in (1,2) return ($a, for $b in (10,20) return ($a,$b))", options) == "1 1 10 1 20 2 2 10 2 20".split()
    assert values(spark, "((), 1, ())", options) == ["1"]


def test_sequence_encoding_holds_atoms_and_nodes(spark):
    roots = live_of(spark, [[(0, None), (1, 0), (2, 0), (3, 0), (4, 0)], [(5, None)]]).persistent.where("level = 0")
    nodes = roots.select(F.lit(0).cast("long").alias("iter"), (F.col("frag") + 1).alias("pos"), "pre", F.lit(None).cast("string").alias("val"))
    q = scope.concat([scope.constant(scope.top(spark), "1.0", "x"), nodes])
    assert [tuple(r)[1:] for r in q.orderBy("pos").collect()] == [(1, None, "1.0"), (2, None, "x"), (3, 0, None), (4, 5, None)]


def test_constant_lifting_and_maps(spark):
    loop = spark.range(3).select(F.col("id").alias("iter"))
    assert sorted(tuple(r)[:2] for r in scope.constant(loop, 10, 20).collect()) == [(i, p) for i in range(3) for p in (1, 2)]
    domain = scope.concat([scope.constant(loop, 1), scope.constant(loop, 2)])
    for how in ("rank", "twopass", "arith", "struct", "ordered_id"):
        b = scope.bind(domain, Options(how))
        pairs = [(r.outer, r.inner) for r in b.map.orderBy("inner").collect()]
        assert [o for o, _ in pairs] == [0, 0, 1, 1, 2, 2] and len({i for _, i in pairs}) == 6
        if how in ("rank", "twopass"):
            assert [i for _, i in pairs] == list(range(6))
        back = scope.back(b.map, b.variable, b.structural)
        assert sorted((r.iter, r.val) for r in back.collect()) == sorted((r.iter, r.val) for r in domain.collect())


def test_concat_by_iteration(spark):
    make = lambda rows: spark.createDataFrame([(i, p, None, str(v)) for i, p, v in rows], "iter long, pos long, pre long, val string")
    left, right = make([(0, 1, 1), (1, 1, 10), (1, 2, 20)]), make([(0, 1, 2), (1, 1, 30)])
    for how in ("rank", "arith"):
        got = sorted((r.iter, r.pos, r.val) for r in scope.concat([left, right], how).collect())
        assert [(i, v) for i, _, v in got] == [(0, "1"), (0, "2"), (1, "10"), (1, "20"), (1, "30")]
    assert [p for _, p, _ in sorted((r.iter, r.pos, r.val) for r in scope.concat([left, right]).collect())] == [1, 2, 1, 2, 3]


def live_of(spark, trees, slack=0):
    """Trees as lists of (rank, parent rank); sizes may be over-estimated by a free slot behind each tree."""
    rows = []
    for f, tree in enumerate(trees):
        parent = dict(tree)
        level = {}
        for p, up in tree:
            level[p] = 0 if up is None else level[up] + 1
        below = {p: sum(1 for q in parent if q != p and _under(parent, q, p)) for p in parent}
        rows += [(f, p, below[p] + (slack if up is None else 0), level[p], "elem" if p % 5 else "text" if level[p] else "elem", f"t{p % 3}", up) for p, up in tree]
    return Live(spark.createDataFrame(rows, NODE))


def _under(parent, q, p):
    while q is not None:
        q = parent[q]
        if q == p:
            return True
    return False


def random_trees(rng, n):
    trees, at = [], 0
    for _ in range(n):
        kind, size = rng.choice(["chain", "star", "any"]), rng.randint(1, 14)
        stack, tree = [at], [(at, None)]
        for i in range(1, size):
            while kind == "star" and len(stack) > 1 or kind == "any" and len(stack) > 1 and rng.random() < 0.5:
                stack.pop()
            tree.append((at + i, stack[-1]))
            stack.append(at + i)
        trees.append(tree)
        at += size + 3
    return trees


@pytest.mark.parametrize("slack", [0, 2])
def test_every_axis_against_a_walk(spark, slack):
    rng = random.Random(slack)
    trees = random_trees(rng, 4)
    live = live_of(spark, trees, slack)
    rows = [tuple(r) for r in live.persistent.select("pre", "size", "level", "kind", "prop", "parent", "frag").collect()]
    walks = [Tree([r[:6] for r in rows if r[6] == f]) for f in range(len(trees))]
    contexts = [(i, rng.choice(rows)[0]) for i in range(3) for _ in range(3)]
    seq = spark.createDataFrame([(i, k, p, None) for k, (i, p) in enumerate(contexts)], "iter long, pos long, pre long, val string")
    for axis in axes.AXES:
        want = sorted({(i, x) for i, p in contexts for w in walks if p in w.at for x in w.axis(axis, p) if w.keeps(axis, "node()", x)})
        hows = ("frag", "dyadic", "broadcast") if "descendant" in axis else ("frag", "dyadic") if "ancestor" in axis else ("auto",)
        for how in hows:
            got = sorted((r.iter, r.pre) for r in paths.step(seq, axis, "node()", live, Options(join=how)).collect())
            assert got == want, (axis, how)


def test_predicates_agree_with_joins(spark):
    live = live_of(spark, random_trees(random.Random(7), 3))
    n = live.persistent
    c = n.select(*(F.col(x).alias(f"c_{x}") for x in ("frag", "pre", "size", "level", "parent")))
    for axis in axes.AXES[:10]:
        plain = {(r.c_pre, r.pre) for r in c.crossJoin(n).where(axes.predicate(axis)).collect()}
        joined = {(r.c_pre, r.pre) for r in axes.join(c, n, axis).collect()}
        assert plain == joined, axis


def test_path_modes_agree_with_a_walk(spark):
    trees = random_trees(random.Random(3), 5)
    live = live_of(spark, trees)
    rows = [tuple(r) for r in live.persistent.select("pre", "size", "level", "kind", "prop", "parent", "frag").collect()]
    roots = spark.createDataFrame([(0, t[0][0], t[0][0], None) for t in trees], "iter long, pos long, pre long, val string")
    for steps in ([("descendant", "*"), ("child", "node()")], [("child", "*"), ("descendant-or-self", "node()"), ("parent", "*")]):
        want = sorted(x for f in range(len(trees)) for x in Tree([r[:6] for r in rows if r[6] == f]).path([trees[f][0][0]], steps))
        for mode in ("stepwise", "bundled", "backward", "pruned"):
            assert sorted(r.pre for r in paths.path(roots, steps, live, Options(path=mode)).collect()) == want, (mode, steps)


def test_blocks_tile_intervals_once(spark):
    rng = random.Random(1)
    spans = [(k, a, a + rng.randint(0, 40)) for k, a in enumerate(rng.randint(0, 60) for _ in range(30))]
    points = spark.range(0, 110).withColumnRenamed("id", "p")
    got = rangejoin.within(points, spark.createDataFrame(spans, "k long, lo long, hi long"), "p", "lo", "hi").select("k", "p").collect()
    assert sorted(map(tuple, got)) == sorted((k, p) for k, a, b in spans for p in range(a, min(b, 109) + 1))


def test_two_pass_numbers_and_sums(spark):
    df = spark.range(500).select(F.xxhash64("id").alias("k"), (F.col("id") % 7).alias("v"), (F.col("id") % 3).alias("g"))
    a = {r.k: r.n for r in numbering.dense(df, ["k"], "twopass").collect()}
    assert a == {r.k: r.n for r in numbering.dense(df, ["k"], "rank").collect()} and sorted(a.values()) == list(range(500))
    sums = [{r.k: r.before for r in numbering.prefix_sum(df, ["k"], F.col("v"), ["g"], how).collect()} for how in ("rank", "twopass")]
    assert sums[0] == sums[1]


def test_constructor_sizes_identity_and_copies(spark):
    text = "let $b := (element b {}, element b { element c {} }) return element r { $b }"
    for sizes, want in (("slot", 4), ("exact", 3)):
        q, live = run(spark, text, None, Options(sizes=sizes))
        assert q.join(live.deltas[-1], "pre").first()["size"] == want
        assert serialize.to_text(q, live).first()["xml"] == "<r><b/><b><c/></b></r>"
        assert numbering.broken_axes(live.parts(False)[0].nodes).count() == 0
    for split in (True, False):
        options = Options(split=split)
        assert values(spark, "let $b := element b { 'x' } let $a := element a { $b, $b } return (count($a/b), $a/b is $b, count($a//text()))", options)[:1] == ["2"]
    q, live = run(spark, "for $i in 1 to 3 return element e { if ($i = 2) then () else ('p', $i) }")
    assert [r.xml for r in serialize.items(q, live).orderBy("pos").collect()] == ["<e>p 1</e>", "<e/>", "<e>p 3</e>"]


def test_every_iteration_gets_a_root_and_ranks_never_meet(spark):
    q, live = run(spark, "for $i in 1 to 4 return element a { element b { $i }, element c {} }")
    pres = [r.pre for d in live.deltas for r in d.select("pre").collect()]
    assert len(pres) == len(set(pres)) and q.count() == 4
    assert values(spark, "let $x := for $i in 1 to 4 return element a { element b { $i } } return sum($x/b)") == ["10"]


def test_html_shredding_rules():
    html = '<!DOCTYPE html><html lang="en"><head><meta charset="x"><script>var t="</p>";</script></head><body><p>a &amp; <b>b<br>c<p>d</p></x><!-- k --></body>'
    rows = encode.Shredder().tree(html)
    kinds = [(k, p) for _, _, k, p, _ in rows]
    assert ("attr", "lang=en") in kinds and ("comment", " k ") in kinds and ("text", 'var t="</p>";') in kinds
    assert sum(1 for k, p in kinds if (k, p) == ("elem", "p")) == 2 and rows[0][0] == len(rows) - 1
    for i, (size, level, _, _, _) in enumerate(rows):
        assert all(rows[j][1] > level for j in range(i + 1, i + 1 + size))


def test_serialiser_escapes_and_writes_attributes(spark):
    pages = spark.createDataFrame([(1, '<a href="x&amp;y">1 &lt; 2<br><i></i></a>')], "page_id long, html string")
    nodes = encode.html(pages, "page_id", "html")
    q, live = run(spark, "doc('p')", Live(nodes))
    assert serialize.to_text(q, live).first()["xml"] == '<a href="x&amp;y">1 &lt; 2<br/><i/></a>'
    assert listed(fn.atomise(run(spark, "doc('p')/@href", Live(nodes))[0], Live(nodes))) == ["x&y"]


def test_comparisons_and_truth(spark):
    assert values(spark, "(1 = '1.0', (1, 2) != (1, 2), () = (), 'a' < 'b', 10 > 9, '10' > '9')") == ["true", "true", "false", "true", "true", "true"]
    loop = spark.range(3).select(F.col("id").alias("iter"))
    q = spark.createDataFrame([(0, 1, None, "x"), (2, 1, None, "x")], "iter long, pos long, pre long, val string")
    assert sorted((r.iter, r.val) for r in sequences.truth_items(loop, sequences.present(q)).collect()) == [(0, "true"), (1, "false"), (2, "true")]


def test_parser_reads_sugar_and_refuses_nonsense():
    assert parse("a//b[1]").args[1][1].axis == "descendant-or-self"
    assert parse("a//b[c = 1]").args[1][1].axis == "descendant"
    assert parse("for $x in (1,2) where $x = 1 return $x").args[2].form == "if"
    assert parse("1 + 2 * 3").args[2] == E("arith", ("*", E("const", ("2",)), E("const", ("3",))))
    for bad in ("for $x in", "(1,", "$", "a/", "if (1) then 2", "upward::a", "1 1"):
        with pytest.raises(SyntaxError):
            parse(bad)


def test_places_of_one_user_in_any_order(spark, tmp_path):
    """30,000 events of one user, unsorted, in several files and chunks."""
    from treeseq import streaming

    rng = random.Random(5)
    ids = list(range(30_000))
    rng.shuffle(ids)
    rows = [(i, 7 * i % 30_011, 1) for i in ids]
    df = spark.createDataFrame(rows, "event_id long, ts long, user_id long").selectExpr("event_id", "timestamp_seconds(ts) AS ts", "user_id")
    df.repartition(4).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(df.schema).parquet(str(tmp_path / "in"))
    q = streaming.positions(stream).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r.event_id: r.pos for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    want = {e: p for p, (_, e) in enumerate(sorted((ts, e) for e, ts, _ in rows), 1)}
    assert got == want


def test_keys_that_are_null_or_too_large(spark):
    pages = spark.createDataFrame([(None, "<p>a"), (1, None), (2, "<p>b")], "page_id long, html string")
    assert {r.frag for r in encode.html(pages, "page_id", "html").collect()} == {2}
    big = spark.createDataFrame([(1 << 40, "<p>b")], "page_id long, html string")
    with pytest.raises(Exception, match="out of the range"):
        encode.html(big, "page_id", "html").collect()
    with pytest.raises(Exception, match="too large"):
        spark.range(1).select(encode.room(F.lit(1 << 24))).collect()
