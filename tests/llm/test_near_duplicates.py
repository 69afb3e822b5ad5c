"""N-gram Jaccard join and components against brute force."""

import random
from collections import Counter

import numpy as np
import pytest

from treeseq.llm import components, shingle_join


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "en", "src0", len(t or "")) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")


def shingle_set(text):
    w = (text or "").encode().lower().split()
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def brute(texts):
    """Smallest index reachable, by counting common shingles."""
    sets = [shingle_set(t) for t in texts]
    where = {}
    for i, s in enumerate(sets):
        for x in s:
            where.setdefault(x, []).append(i)
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for i, s in enumerate(sets):
        both = Counter(j for x in s for j in where[x] if j < i)
        for j, n in both.items():
            if 100 * n >= 75 * (len(s) + len(sets[j]) - n):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return [find(i) for i in range(len(texts))], [len(s) for s in sets]


def compare(spark, texts, **kw):
    got = {r.doc_id: (r.component_id, r.n_shingles) for r in shingle_join.join(frame(spark, texts), **kw).collect()}
    comp, sizes = brute(texts)
    assert len(got) == len(texts)
    assert [got[i] for i in range(len(texts))] == list(zip(comp, sizes, strict=True))


def made_up(seed, n=350):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(400)]
    say = lambda k: [rng.choice(vocabulary) for _ in range(k)]
    passage, out = say(60), []
    bases = [say(rng.randint(1, 90)) for _ in range(12)]
    for _ in range(n):
        kind = rng.random()
        if kind < 0.5:
            t = list(rng.choice(bases))
            for _ in range(rng.randint(0, 3)):
                t[rng.randrange(len(t))] = rng.choice(vocabulary)
        elif kind < 0.7:
            t = passage + say(rng.randint(0, 30))
        else:
            t = say(rng.randint(0, 12))
        out.append("  ".join(t).title() if rng.random() < 0.2 else " ".join(t))
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_join_matches_brute_force(spark, seed):
    compare(spark, made_up(seed) + [None, "", " \n", "one", "one", "One two three four", "x" * 50_000, "é É é É é É", "É é É é É é"])


def test_full_sketch_and_small_groups_lose_nothing(spark, monkeypatch):
    monkeypatch.setattr(shingle_join, "GROUP", 3)
    monkeypatch.setattr(shingle_join, "HOT", 1)
    monkeypatch.setattr(shingle_join.candidates, "__defaults__", (2, *shingle_join.candidates.__defaults__[1:]))
    compare(spark, made_up(3, 250), bits=4)


def test_given_tables(spark):
    texts = [r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").orderBy("doc_id").collect()]
    compare(spark, texts)


def test_keep_one_and_empty_table(spark):
    df = frame(spark, ["a b c d e f g"] * 4 + ["", None, "other words here"])
    assert sorted(r.doc_id for r in shingle_join.keep_one(df).collect()) == [0, 4, 5, 6]
    assert shingle_join.keep_one(df).columns == df.columns
    assert shingle_join.join(df.limit(0)).count() == 0


def test_keep_one_judges_rows_without_id_and_drops_repeated_rows(spark):
    copy, alone, other = "a b c d e f g", "one of its own kind", "nobody has said this"
    rows = [(7, copy), (7, copy), (None, copy), (9, copy), (None, alone), (None, alone), (None, other), (3, "p q r s t u"), (3, "v w x y z"), (5, ""), (5, ""), (None, None), (None, None)]
    df = spark.createDataFrame([(i, t, "en", "src0", n) for n, (i, t) in enumerate(rows)], "doc_id long, text string, lang string, source string, own long").repartition(3)
    got = shingle_join.keep_one(df)
    key = lambda r: (str(r[0]), str(r[1]))
    assert sorted(((r.doc_id, r.text) for r in got.collect()), key=key) == sorted([(7, copy), (None, alone), (None, other), (3, "p q r s t u"), (3, "v w x y z"), (5, ""), (None, None)], key=key)
    assert got.columns == df.columns and got.dtypes == df.dtypes


def test_components_of_a_long_chain(spark):
    n = 120
    order = np.random.default_rng(5).permutation(n)
    links = spark.createDataFrame([(int(order[i]), int(order[i + 1])) for i in range(n - 1)] + [(500, 501)], "a long, b long")
    got = {r.node: r.label for r in components.label_components(links).collect()}
    assert got == {**dict.fromkeys(range(n), 0), 500: 500, 501: 500}


def test_components_after_more_links(spark):
    """Links between labels, between nodes that are none, from new nodes, to new nodes below every label, and within a component."""
    pairs = lambda rows: spark.createDataFrame(rows, "a long, b long")
    first, more = [(5, 6), (6, 7), (10, 11), (20, 21), (30, 31)], [(7, 11), (11, 40), (50, 51), (3, 21), (30, 31)]
    labels = components.label_components(pairs(first))
    got = {r.node: r.label for r in components.merge_components(labels, pairs(more)).collect()}
    assert got == {r.node: r.label for r in components.label_components(pairs(first + more)).collect()}
    assert components.merge_components(labels, pairs(more)).count() == len(got) == 13
    assert sorted(components.merge_components(labels, pairs([])).collect()) == sorted(labels.collect())


def test_rows_without_a_doc_id_are_linked_like_others(spark):
    one, two = ("one two three four five six seven eight nine ten", "alpha beta gamma delta epsilon zeta eta theta iota")
    rows = [(7, one), (None, one), (None, two), (None, two), (3, "z y x w v u"), (None, ""), (None, None), (-5, "z y x w v u")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = sorted((tuple(r) for r in shingle_join.join(df).collect()), key=str)
    want = [(7, 6, 7), (None, 6, 7), (None, 5, None), (None, 5, None), (3, 2, -5), (-5, 2, -5), (None, 0, None), (None, 0, None)]
    assert got == sorted(want, key=str)
    none = spark.createDataFrame([(None, one), (None, one)], "doc_id long, text string")
    assert [tuple(r) for r in shingle_join.join(none).collect()] == [(None, 6, None)] * 2


def test_hashing_many_texts_takes_no_more_memory_than_a_few(monkeypatch):
    import tracemalloc

    texts = [f"{i} {'some words of a long text ' * 2000}".encode() for i in range(200)]
    tracemalloc.start()
    got = shingle_join.shingles(texts)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 6 * sum(map(len, texts))
    monkeypatch.setattr(shingle_join, "AT_ONCE", 10**9)
    assert all((a == b).all() for a, b in zip(got, shingle_join.shingles(texts), strict=True))
