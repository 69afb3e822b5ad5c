"""Decontamination, licences, media and the pipeline against brute force."""

import math
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from treeseq.llm import components, decontaminate, language_id, license_scan, media_match, secret_scan
from treeseq.llm.queries import QUERIES

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "en", "src0", len(t or "")) for i, t in enumerate(texts)], SCHEMA)


def best_edits(item, text):
    """Least edits of item against any substring of text, cell by cell."""
    row = [0] * (len(text) + 1)
    for i, a in enumerate(item):
        new = [i + 1]
        for j, b in enumerate(text):
            new.append(min(row[j] + (a != b), row[j + 1] + 1, new[j] + 1))
        row = new
    return min(row)


def edited(rng, text, times):
    chars = list(text)
    for _ in range(times):
        i = rng.randrange(len(chars))
        chars[i : i + 1] = rng.choice([[], [rng.choice("abc")], [chars[i], rng.choice("abc")]])
    return "".join(chars)


def test_matches_are_those_of_full_alignment(spark):
    rng = random.Random(4)
    say = lambda k: "".join(rng.choice("abcdefgh ") for _ in range(k))
    items = [say(rng.randint(5, 160)) for _ in range(12)] + ["", None, "short"]
    docs = [say(rng.randint(0, 150)) + edited(rng, rng.choice(items[:12]), rng.randint(0, 12)).upper() + say(rng.randint(0, 150)) for _ in range(60)]
    docs += [None, "", "  ", docs[0], items[3], "a short one", "shorts", "x" * 30_000]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    got = {(r.doc_id, r.item_id): r.edits for r in decontaminate.find_matches(frame(spark, docs), bench).collect()}
    index, want = decontaminate.Index([(i, t) for i, t in enumerate(items) if t]), {}
    budget = dict(zip(index.ids.tolist(), index.k.tolist(), strict=True))
    for d, text in enumerate(docs):
        for i, item in enumerate(items):
            p, t = decontaminate.normal(item), decontaminate.normal(text)
            if not p or not t or len(t) > 5000:
                continue
            if i in budget:
                if (e := best_edits(p, t)) <= budget[i]:
                    want[d, i] = e
            elif f" {p} " in f" {t} ":
                want[d, i] = 0
    assert got == want and len(want) > 15
    kept = sorted(r.doc_id for r in decontaminate.drop_matching(frame(spark, docs), bench).collect())
    assert kept == sorted(set(range(len(docs))) - {d for d, _ in want})


def test_blocks_of_items_change_nothing(spark, monkeypatch):
    docs, bench = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "benchmark"))
    whole = sorted(map(tuple, decontaminate.find_matches(docs, bench).collect()))
    monkeypatch.setattr(decontaminate, "BLOCK", 3000)
    assert sorted(map(tuple, decontaminate.find_matches(docs, bench).collect())) == whole
    texts, items = ({r[0]: decontaminate.normal(r[1]) for r in t.select(k, "text").collect()} for t, k in ((docs, "doc_id"), (bench, "item_id")))
    assert {(d, i) for d, i, *_ in whole} >= {(d, i) for d, t in texts.items() for i, p in items.items() if p in t}
    assert decontaminate.find_matches(docs, bench.limit(0)).count() == 0


def brute_licence(text, is_file, templates, threshold):
    words = lambda t: [w for w in re.findall(license_scan.WORD, t.lower()) if w not in license_scan.STOP]
    counts = {k: Counter(words(t)) for k, t in license_scan.variants(templates).items()}
    idf = {w: math.log((1 + len(counts)) / (1 + sum(w in c for c in counts.values()))) + 1 for c in counts.values() for w in c}
    weigh = lambda c: {w: n * idf.get(w, math.log(1 + len(counts)) + 1) for w, n in c.items()}
    norm = lambda v: math.sqrt(sum(x * x for x in v.values()))
    best = []
    for unit in [text] * is_file + re.split(license_scan.UNIT_END, text):
        v = weigh(Counter(words(unit)))
        for name, c in counts.items():
            t = weigh(c)
            if v and (s := round(sum(x * t.get(w, 0) for w, x in v.items()) / norm(v) / norm(t), 9)) >= threshold:
                best.append((-s, name.split("/")[0]))
    return (min(best)[1], round(-min(best)[0], 6)) if best else (None, None)


def test_licences_and_inheritance(spark):
    t = license_scan.TEMPLATES
    files = [(1, "a/LICENSE", t["MIT"]), (2, "a/b/c/x.py", "code only"), (3, "a/b/y.py", f"# {t['GPL-3.0']}\ncode"), (4, "a/b/LICENSE.txt", t["Apache-2.0"]), (5, "q/z.py", "nothing"), (6, None, None), (7, "a/b/c/d/e.py", ""), (8, "w.py", "Licensed under CC BY-NC 4.0. more"), (9, "a/b/LICENSE", "no licence words"), (9, "a/b/LICENSE", "no licence words")]
    df = spark.createDataFrame(files, "file_no long, path string, text string").withColumn("dir", F.lit("clash"))
    got = {r.file_no: (r.licence, r.origin, r.licence_dir) for r in license_scan.scan(df).collect()}
    assert got == {1: ("MIT", "file", None), 2: ("Apache-2.0", "inherited", "a/b"), 3: ("GPL-3.0", "header", None), 4: ("Apache-2.0", "file", None), 5: (None, "none", None), 6: (None, "none", None), 7: ("Apache-2.0", "inherited", "a/b"), 8: ("CC-BY-NC-4.0", "header", None), 9: ("Apache-2.0", "inherited", "a/b")}
    assert license_scan.scan(df).count() == len(files) and license_scan.scan(df.limit(0)).count() == 0


def test_licences_of_the_given_tables(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = {r.doc_id: r for r in license_scan.contract(docs).collect()}
    for r in docs.collect():
        is_file = rows[r.doc_id].path.endswith("LICENSE")
        want = brute_licence(r.text, is_file, license_scan.TEMPLATES, license_scan.THRESHOLD)
        got = rows[r.doc_id]
        assert (got.licence if got.origin in ("header", "file") else None, got.score) == want
    assert sum(r.origin == "header" for r in rows.values()) > 3


def test_licence_files_speak_by_their_lines_and_are_inherited(spark):
    prose = "A long preface that says nothing of rights.\n" * 40
    files = [(1, "a/LICENSE", f"{prose}Released under the MIT License.\n{prose}"), (2, "a/b/c.py", "code"), (3, "a/d.py", "// SPDX-License-Identifier: Apache-2.0\ncode"), (4, "e/COPYING", "SPDX-License-Identifier: GPL-3.0"), (5, "e/f/g.c", "int x;"), (6, "h.c", "SPDX-License-Identifier: Unheard-1.0")]
    df = spark.createDataFrame(files, "file_no long, path string, text string")
    got = {r.file_no: (r.licence, r.origin) for r in license_scan.scan(df).collect()}
    assert got == {1: ("MIT", "file"), 2: ("MIT", "inherited"), 3: ("Apache-2.0", "header"), 4: ("GPL-3.0", "file"), 5: ("GPL-3.0", "inherited"), 6: (None, "none")}


def linked_by_brute_force(rasters, side, zoom):
    """Every pair of images, every pair of keypoints: components by the definition of a link, without tables."""
    m = media_match
    a = m.stretched(np.array(rasters, np.float32).reshape(-1, side, side))
    n, x, y, angle, level, words, far, rim = m.keypoints(m.resize(a, side * zoom, side * zoom))
    small = np.rint(255 * (a if side <= m.THUMB else m.resize(a, m.THUMB, m.THUMB))).astype(np.uint8).astype(np.float32)
    place, parent = m.pack_place(x, y, angle, level), list(range(len(a)))
    bits = lambda v: np.bitwise_count(v.view(np.uint64))

    def top(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in np.flatnonzero(level == 0):
        met = (words == words[i]).any(1) & (bits(far ^ far[i]).astype(int) + bits(rim ^ rim[i]) <= m.FAR_BITS) & (n != n[i])
        for j in np.flatnonzero(met):
            one, two = (i, j) if level[j] or n[i] < n[j] else (j, i)
            if m.agrees(small[n[one]][None], small[n[two]][None], place[[one]], place[[two]])[0]:
                u, v = sorted((top(n[i]), top(n[j])))
                parent[v] = u
    return [top(i) for i in range(len(a))]


def pictures(spark, data):
    return spark.createDataFrame([(i, None if a is None else [float(v) for v in np.asarray(a).ravel()]) for i, a in data], "image_id long, pixels array<double>").withColumn("place", F.lit(1))


@pytest.mark.parametrize("few", [2, 10**6])
def test_media_components_equal_brute_force(spark, few):
    """few=2 sends nearly all copies through the way for common words, the other none."""
    rng = np.random.default_rng(8)
    base = [rng.normal(size=64) for _ in range(40)]
    data = base + [base[i % 12] + rng.normal(size=64) * (0.05 + 0.02 * (i % 9)) for i in range(120)] + [np.rot90(base[3].reshape(8, 8)).ravel(), base[5] * 3 - 1]
    want = linked_by_brute_force(np.array(data, np.float32).tolist(), 8, 4)
    got = {r.image_id: r.component_id for r in media_match.match(pictures(spark, enumerate(data)), 8, few=few).collect()}
    assert [got[i] for i in range(len(data))] == want and len(set(want)) < 45


def test_meetings_of_near_copies_grow_in_proportion(spark, monkeypatch):
    """Rows of a word meet one of them, not one another: twice the near copies meet about twice as often, and stay one component."""
    rng, met, consensus = np.random.default_rng(3), [], media_match.consensus
    base = rng.normal(size=64)
    copies = [base + rng.normal(size=64) * 0.01 for _ in range(24)]
    monkeypatch.setattr(media_match, "consensus", lambda m, thumbs: met.append(m.count()) or consensus(m, thumbs))
    times = []
    for n in (12, 24):
        met.clear()
        got = {r.component_id for r in media_match.match(pictures(spark, enumerate(copies[:n])), 8).collect()}
        assert got == {0}
        times.append(sum(met))
    assert times[1] < 3 * times[0], times


def test_a_link_is_followed_by_one_labelling(spark, monkeypatch):
    """Later labellings get the links found since, not those before again; twice the near copies have about twice the links."""
    rng, found, followed = np.random.default_rng(3), [], []
    consensus, label = media_match.consensus, components.label_components
    base = rng.normal(size=64)
    copies = [base + rng.normal(size=64) * 0.01 for _ in range(48)]

    def counted(links):
        followed.append(links.count())
        return label(links)

    monkeypatch.setattr(media_match, "consensus", lambda m, thumbs: found.append(consensus(m, thumbs).count()) or consensus(m, thumbs))
    for module in (media_match, components):
        monkeypatch.setattr(module, "label_components", counted)
    links = []
    for n in (24, 48):
        found.clear(), followed.clear()
        assert {r.component_id for r in media_match.match(pictures(spark, enumerate(copies[:n])), 8).collect()} == {0}
        assert sum(followed) == sum(found) > 0, (followed, found)
        links.append(sum(found))
    assert links[1] < 3 * links[0], links


def test_edited_copies_are_found_and_others_are_not(spark):
    """300 rasters as the registered query sees them: what share of each kind of edit is linked, and nothing else."""
    rng = np.random.default_rng(6)
    base = rng.normal(size=(300, 8, 8))
    large = media_match.resize(base, 64, 64)
    kinds = {"equal": base, "brighter": 0.6 * base + 2, "noise": base + rng.normal(size=base.shape) * 0.1, "turned": np.rot90(base, 1, (1, 2)), "upside down": np.rot90(base, 2, (1, 2)), "cropped 3": media_match.resize(large[:, 3:61, 3:61], 8, 8), "cropped 4": media_match.resize(large[:, 4:60, 4:60], 8, 8)}
    data = list(enumerate(base)) + [(1000 * k + i, a) for k, edits in enumerate(kinds.values(), 1) for i, a in enumerate(edits)]
    got = {r.image_id: r.component_id for r in media_match.match(pictures(spark, data), 8).collect()}
    assert all(c % 1000 == i % 1000 for i, c in got.items())
    share = {kind: sum(got[1000 * k + i] == i for i in range(300)) / 300 for k, kind in enumerate(kinds, 1)}
    assert all(share[k] >= 0.99 for k in ("equal", "brighter", "noise", "turned", "upside down")), share
    assert share["cropped 3"] >= 0.9 and share["cropped 4"] >= 0.7, share


def test_cropped_pictures_of_more_pixels(spark):
    """More pixels hold more: crops of rasters of 24 by 24."""
    rng = np.random.default_rng(7)
    base = media_match.resize(rng.normal(size=(100, 12, 12)), 24, 24)
    large = media_match.resize(base, 96, 96)
    crops = media_match.resize(large[:, 6:90, 6:90], 24, 24)
    got = {r.image_id: r.component_id for r in media_match.match(pictures(spark, [*enumerate(base), *((1000 + i, a) for i, a in enumerate(crops))]), 24, 2).collect()}
    assert sum(got[1000 + i] == i for i in range(100)) >= 90 and all(c % 1000 == i % 1000 for i, c in got.items())


def test_odd_pictures(spark):
    flat = [1.0] * 64
    data = [(1, None), (2, []), (3, flat), (3, flat), (4, flat), (5, [1.0, None]), (None, flat), (None, None)]
    df = spark.createDataFrame(data, "image_id long, pixels array<double>").withColumn("word", F.lit("clash"))
    got = Counter((r.image_id, r.component_id, r.n_images) for r in media_match.match(df, 8).collect())
    assert got == Counter({(1, 1, 2): 1, (2, 2, 1): 1, (3, 3, 4): 2, (4, 3, 4): 1, (5, 5, 1): 1, (None, 3, 4): 1, (None, 1, 2): 1})
    assert media_match.match(df.limit(0), 8).count() == 0


@pytest.fixture(scope="module")
def stages(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = frame(spark, [None, "", "123 456", "\U0001f600"]).withColumn("doc_id", F.col("doc_id") + 10**6)
    out = [docs.unionByName(odd)]
    for name, stage in corpus_pipeline.STAGES:
        out.append(stage(spark, out[-1], sf).persist())
        if name != "best_fit_packing":
            assert out[-1].columns == docs.columns and out[-1].dtypes == docs.dtypes
    return out


def test_each_stage_takes_effect_on_its_own_input(spark, stages):
    from tests_support import components_of

    ids = [{r.doc_id: r for r in s.collect()} for s in stages]
    assert set(ids[0]) - set(ids[1]) == {10**6 + i for i in range(4)}
    comp = components_of({k: r.text for k, r in ids[1].items()})
    assert set(ids[2]) == {k for k in ids[1] if comp[k] == k}
    bench = spark.read.parquet("/root/testdata/sf0.01/benchmark.parquet")
    hit = {r.doc_id for r in decontaminate.find_matches(stages[2], bench).collect()}
    assert set(ids[3]) == set(ids[2]) - hit and hit
    assert set(ids[4]) == set(ids[3])
    for k, r in ids[4].items():
        assert not secret_scan.scan(r.text) and r.n_chars == len(r.text)
    assert {r.doc_id for r in stages[5].collect()} == set(ids[4])


def test_registered_pipeline_equals_its_stages(spark, stages):
    rows = corpus_pipeline.run(spark, "/root/testdata/sf0.01")
    assert rows.count() == stages[5].count()


def test_every_operator_is_registered():
    assert sorted(int(re.match(r"op(\d+)_", n)[1]) for n in QUERIES) == list(range(1, 11))
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "ngram_jaccard_join", "benchmark_decontamination", "secret_scans", "best_fit_packing"]
    assert language_id.ORDER == 4
