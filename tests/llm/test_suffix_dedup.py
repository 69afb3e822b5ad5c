"""Suffix-array dedup against counting every window."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from treeseq.llm import suffix_dedup


def brute(texts, span):
    raws = [(t or "").encode() for t in texts]
    times = Counter(hash(r[i : i + span]) for r in raws for i in range(len(r) - span + 1))
    out = []
    for r in raws:
        gone = np.zeros(len(r), bool)
        for i in range(len(r) - span + 1):
            if times[hash(r[i : i + span])] > 1:
                gone[i : i + span] = True
        kept = bytes(b for b, g in zip(r, gone, strict=True) if not g)
        out.append((len(r), int(gone.sum()), int((np.diff(np.r_[0, gone.astype(int)]) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return out


def compare(spark, texts, span):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("key", F.lit(1)).withColumn("found", F.lit("clash"))
    got = {r.doc_id: tuple(r)[1:] for r in suffix_dedup.remove_repeats(df, span).collect()}
    want = brute(texts, span)
    assert [got[i] for i in range(len(texts))] == want
    return want


def made_up(seed, n=160):
    rng = random.Random(seed)
    say = lambda k: "".join(rng.choice("abcdeé \n") for _ in range(k))
    passages = [say(rng.randint(30, 140)) for _ in range(6)]
    out = [say(rng.randint(0, 60)) + "".join(rng.choice(passages) + say(rng.randint(0, 40)) for _ in range(rng.randint(0, 3))) for _ in range(n)]
    return out + [out[5], out[5], None, "", "x" * 47, "x" * 48, "ab" * 150, "z" * 5000, "q" * 49 + "r" * 90]


@pytest.mark.parametrize("seed", [1, 2])
def test_removal_matches_counting(spark, seed):
    assert sum(x[1] for x in compare(spark, made_up(seed), 48)) > 1000


def test_split_shards_lose_nothing(spark, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "SHARD", 2)
    monkeypatch.setattr(suffix_dedup, "SORTED", 500)
    compare(spark, made_up(3), 48)


def test_given_tables(spark):
    texts = [r.text for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").orderBy("doc_id").collect()]
    compare(spark, texts, suffix_dedup.SPAN)


def test_suffix_array_and_prefixes_are_exact():
    rng = np.random.default_rng(2)
    segs = [bytes(rng.integers(97, 99, int(n), dtype=np.uint8)) for n in rng.integers(40, 120, 12)]
    for flags, s in zip(suffix_dedup.repeated_windows(segs, 16), segs, strict=True):
        times = Counter(x[i : i + 16] for x in segs for i in range(len(x) - 15))
        assert flags.tolist() == [times[s[i : i + 16]] > 1 for i in range(len(s) - 15)]
    a, b = suffix_dedup.window_hashes(segs[0] + segs[1], 40), suffix_dedup.window_hashes(segs[1], 40)
    assert (a[len(segs[0]) :] == b).all() and len(np.unique(a)) == len(a)


def test_repeated_rows_and_empty_table(spark):
    text = "".join(random.Random(9).choice("abcdefgh") for _ in range(500))
    df = spark.createDataFrame([(1, text), (1, text), (2, "short")], "doc_id long, text string")
    assert sorted((r.doc_id, r.n_removed) for r in suffix_dedup.remove_repeats(df).collect()) == [(1, 500), (1, 500), (2, 0)]
    assert suffix_dedup.remove_repeats(df.limit(0)).count() == 0
    assert {bytes(r.kept) for r in suffix_dedup.remove_repeats(df, keep_text=True).collect()} == {b"", b"short"}


def test_long_repetitive_texts(spark):
    """One letter and a short period, a million bytes each: lanes are bounded, so these take seconds; everything goes but nothing else."""
    rng = random.Random(9)
    clean = "".join(rng.choice("abcdefgh ") for _ in range(5000))
    df = spark.createDataFrame([(0, "z" * 1_000_000), (1, "abc" * 300_000), (2, clean)], "doc_id long, text string")
    got = {r.doc_id: r for r in suffix_dedup.remove_repeats(df).collect()}
    assert [(got[i].n_removed, got[i].n_spans) for i in range(3)] == [(1_000_000, 1), (900_000, 1), (0, 0)]
