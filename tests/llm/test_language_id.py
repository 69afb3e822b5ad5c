"""Kneser-Ney models: proper probabilities, held-out accuracy, rejection, defined results."""

import zlib

import numpy as np
from pyspark.sql import functions as F

from treeseq.llm import language_id

SMALL = {"x": ["abab abba baab", "abab baba"], "y": ["cdcd dccd", "cdc ddc cab"]}


def test_probabilities_sum_to_one_in_every_context():
    m = language_id.fit(SMALL, order=3)
    for ctx in ([0, 0], [0, 1], [1, 2], [3, 4], [4, 4], [2, 3]):
        codes = np.array([(ctx[0] * m.base + ctx[1]) * m.base + c for c in range(m.base)], np.uint64)
        p = np.exp(language_id.lower(m.seen, m.backoff, codes, 3, m.base, m.floor))
        assert np.allclose(p.sum(axis=0), 1, atol=1e-4)


def test_hash_search_equals_direct_table():
    codes = np.unique(np.random.default_rng(1).integers(0, 5000, 900).astype(np.uint64))
    values = np.arange(len(codes), dtype=np.float32)[:, None]
    ask = np.arange(5000, dtype=np.uint64)
    a, b = language_id.Grams(codes, values, 5000), language_id.Grams(codes, values, 1 << 60)
    assert (a.find(ask) == b.find(ask)).all() and (a.find(ask) >= 0).sum() == len(codes)


def test_parts_of_long_texts_score_like_the_whole(monkeypatch):
    m = language_id.fit(SMALL)
    texts = ["abab abba " * 40, None, "123", "cdc", "ab"]
    whole = language_id.entropies(m, texts)
    monkeypatch.setattr(language_id, "WINDOW", 17)
    parts = language_id.entropies(m, texts)
    assert np.allclose(whole[0], parts[0], atol=1e-5) and (whole[1] == parts[1]).all()


def test_held_out_accuracy_and_defined_results(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    odd = spark.createDataFrame([(10**6, None), (10**6 + 1, ""), (10**6 + 2, "123 !?"), (10**6 + 3, "漢字漢字漢字漢字")], "doc_id long, text string")
    mixed = docs.unionByName(odd, allowMissingColumns=True).withColumn("score", F.lit("clash"))
    got = {r.doc_id: r for r in language_id.contract(mixed).collect()}
    rows = docs.select("doc_id", "lang").collect()
    test = [r for r in rows if zlib.crc32(str(r.doc_id).encode()) % 3 == 1]
    assert len(got) == len(rows) + 4 and all(got[r.doc_id].held_out for r in test)
    assert np.mean([got[r.doc_id].lang_pred == r.lang for r in test]) > 0.98
    assert all(got[10**6 + i].lang_pred == "und" and got[10**6 + i].score == 0 for i in range(3))
    assert got[10**6 + 3].rejected and got[10**6 + 3].lang_pred != "und"
    assert all(0 <= r.score <= 1 for r in got.values())
    assert sum(got[r.doc_id].rejected for r in rows) == 0


def test_nothing_to_learn_from(spark):
    docs = spark.createDataFrame([(1, "some text", None)], "doc_id long, text string, lang string")
    r = language_id.contract(docs).collect()[0]
    assert (r.lang_pred, r.rejected) == ("und", True)
    assert language_id.keep_identified(docs.limit(0)).count() == 0


def test_a_long_text_shuts_out_no_other(spark):
    assert language_id.share([3, 50, 4], 27) == 20 and language_id.share([3, 4], 27) == 4 and language_id.share([90], 27) == 27
    rows = [(1, "x", "abab abba " * 30), *((i, "y", "cdcd dccd " * (40 if i == 5 else 1)) for i in range(2, 9))]
    docs = spark.createDataFrame(rows, "doc_id long, lang string, text string")
    m = language_id.learn(docs, F.lit(True), sample_chars=120)
    assert m.langs == ["x", "y"]
    assert language_id.predict(m, ["abba abab", "dccd cdcd"])[0] == ["x", "y"]


def test_letters_of_any_code_point_are_told_apart():
    m = language_id.fit({"p": ["漢字漢字 仮名仮名"], "q": ["한글 말글 한말"], "r": ["\U00020000\U00020001" * 4], "s": ["中文 文中 中中"]})
    assert m.base == 2 + len(set("漢字仮名한글말\U00020000\U00020001中文"))
    assert language_id.predict(m, ["漢字", "한글", "\U00020000\U00020001", "中文"])[0] == ["p", "q", "r", "s"]
    many = "".join(chr(0x4E00 + i) for i in range(600))
    assert language_id.fit({"p": [many], "q": [many[::-1]]}).base == 602
