"""Benchmark decontamination: q-gram lemma filtering in diagonal bands, verified by banded alignment.

Texts and items are compared as lower-case letters and digits with single spaces. An item of m characters occurs in a text if
some substring is within k = floor(rate m) edits. Then m + 1 - q - k q of its q-grams (at least) lie unharmed in the text, on
diagonals (text place minus item place) that differ by k at most. So: look up every q-gram of a text among the items'
(a bitmap first, then a sorted array of hashes), count hits by item and diagonal cell of width 2^z > k, add up neighbouring
cells into overlapping bands of double width, and keep bands with enough hits. Each kept band is aligned with its item, free at
both ends, in a strip of diagonals around the band; all candidates of a slice go through the rows together.

The benchmark is the stated query set: it goes to all tasks in blocks of BLOCK characters, each with a bounded index; documents
are read once a block and never shuffled. rate q < 1 keeps the bound positive; an item too short for its budget gets the
greatest budget that does. Items under q characters must occur as whole words.

Defined results: null or empty texts and items match nothing; repeated rows match each; equal items match each; an empty
benchmark or table gives no matches; other columns are ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import common

Q, RATE = 11, 0.08
#: Characters of items in a block, characters of texts looked at together, candidates aligned together.
BLOCK, SLICE, ALIGNED = 2_000_000, 600_000, 4096
NOT_WORD = re.compile(r"[\W_]+")
BITMAP = 24
BASE = np.uint64(0x9E3779B97F4A7C15)


def normal(text: str | None) -> str:
    return NOT_WORD.sub(" ", text.lower()).strip() if text else ""


def points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def gram_hashes(p: np.ndarray, q: int) -> np.ndarray:
    """Hash of the q-gram at every place, put together from grams of doubling length."""
    n = len(p) - q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h, have, out, done, power = p.astype(np.uint64), 1, None, 0, BASE
    while True:
        if q & have:
            part = h[done : done + n]
            out = part.copy() if out is None else out * power + part
            done += have
        if done == q:
            return out * BASE
        h = h[:-have] * power + h[have:]
        with np.errstate(over="ignore"):  # scalars warn where arrays wrap in silence
            power = power * power
        have *= 2


class Index:
    """The q-grams of a block of items."""

    def __init__(self, items: list[tuple[int, str]], q: int = Q, rate: float = RATE):
        self.q = q
        texts = [(i, normal(t)) for i, t in items]
        self.short = [(i, f" {t} ") for i, t in texts if 0 < len(t) < q]
        texts = [(i, t) for i, t in texts if len(t) >= q]
        self.ids = np.array([i for i, _ in texts], np.int64)
        self.patterns = [points(t) for _, t in texts]
        self.m = np.array([len(p) for p in self.patterns], np.int64)
        self.k = np.minimum((rate * self.m).astype(np.int64), np.maximum(0, self.m // q - 1))
        self.need = self.m + 1 - q - self.k * q
        self.z = np.array([int(k).bit_length() for k in self.k], np.int64)
        hashes = [gram_hashes(p, q) for p in self.patterns]
        owner = np.repeat(np.arange(len(hashes)), [len(h) for h in hashes])
        place = np.concatenate([np.arange(len(h)) for h in hashes]) if hashes else np.zeros(0, np.int64)
        flat = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
        order = np.argsort(flat, kind="stable")
        self.keys, self.first = np.unique(flat[order], return_index=True)
        self.last = np.append(self.first[1:], len(flat))
        self.owner, self.place = owner[order], place[order]
        self.bitmap = np.zeros(1 << BITMAP, bool)
        self.bitmap[self.keys >> np.uint64(64 - BITMAP)] = True


def align(region: np.ndarray, rows: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Least edits, and the diagonal where they end, of each item against its strip.

    region: text by candidate, so that diagonal d meets item row r at column r + d; -1 outside the text. rows: the items, padded.
    Row by row over all diagonals at once; insertions along a row are a running minimum.
    """
    n, width = len(rows), region.shape[1] - rows.shape[1]
    d = np.arange(width, dtype=np.int32)
    cost = np.zeros((n, width), np.int32)
    best, where = np.full(n, np.iinfo(np.int32).max), np.zeros(n, np.int64)
    for r in range(rows.shape[1]):
        differ = (region[:, r : r + width] != rows[:, r : r + 1]).astype(np.int32)
        now = cost + differ
        now[:, :-1] = np.minimum(now[:, :-1], cost[:, 1:] + 1)  # a character of the item is missing in the text
        cost = np.minimum.accumulate(now - d, axis=1) + d  # more characters in the text
        if (done := m == r + 1).any():
            best[done], where[done] = cost[done].min(axis=1), cost[done].argmin(axis=1)
    return best, where


def search(index: Index, texts: list[str]) -> list[tuple[int, int, int, int]]:
    """(number of the text, number of the item, edits, end in the normal text), one for each text and item that match."""
    q, found = index.q, {}
    if len(index.keys) and texts:
        pts = [points(t) for t in texts]
        gap = int(index.m.max()) + 2 * int(1 << index.z.max()) + 2
        size = np.array([len(p) for p in pts], np.int64)
        start = gap + np.cumsum(size + gap) - (size + gap)
        flat = np.full(int(start[-1] + size[-1]) + gap, -1, np.int64)
        for s, p in zip(start, pts, strict=True):
            flat[s : s + len(p)] = p
        h = gram_hashes(flat.view(np.uint64), q)
        at = np.flatnonzero(index.bitmap[h >> np.uint64(64 - BITMAP)])
        h = h[at]
        i = np.minimum(np.searchsorted(index.keys, h), len(index.keys) - 1)
        same = index.keys[i] == h
        at, i = at[same], i[same]
        times = index.last[i] - index.first[i]
        hit = np.arange(int(times.sum())) - np.repeat(np.cumsum(times) - times, times) + np.repeat(index.first[i], times)
        item = index.owner[hit]
        diagonal = np.repeat(at, times) - index.place[hit]
        cells, count = np.unique(item << 40 | diagonal >> index.z[item], return_counts=True)
        follows = np.append(cells[1:] == cells[:-1] + 1, False)
        after = np.where(follows, np.append(count[1:], 0), 0)
        lone = ~np.append(False, follows[:-1])  # a cell that nothing precedes is also the upper half of a band
        item = cells >> 40
        enough = count + after >= index.need[item]
        upper = lone & (count >= index.need[item]) & ~enough
        keep = np.flatnonzero(enough | upper)
        for lo in range(0, len(keep), ALIGNED):
            part = keep[lo : lo + ALIGNED]
            it = item[part]
            k, m = index.k[it], index.m[it]
            base = ((cells[part] & ((1 << 40) - 1)) << index.z[it]) - k  # lowest diagonal of the strip
            strip = int((2 * (1 << index.z[it]) + 2 * k + 1).max())
            rows = np.full((len(part), int(m.max())), -2, np.int64)
            for j, x in enumerate(it):
                rows[j, : m[j]] = index.patterns[x]
            columns = np.clip(base[:, None] + np.arange(rows.shape[1] + strip), 0, len(flat) - 1)
            edits, where = align(flat[columns], rows, m)
            for j in np.flatnonzero(edits <= k):
                end = int(base[j] + where[j] + m[j])
                text = int(np.searchsorted(start, end - 1, "right")) - 1
                key = (text, int(it[j]))
                if key not in found or (int(edits[j]), end) < found[key]:
                    found[key] = (int(edits[j]), end)
        found = {(t, i): (e, end - int(start[t])) for (t, i), (e, end) in found.items()}
    out = [(t, int(index.ids[i]), e, end) for (t, i), (e, end) in found.items()]
    for item, word in index.short:
        out += [(t, item, 0, p + len(word) - 2) for t, text in enumerate(texts) if (p := f" {text} ".find(word)) >= 0]
    return sorted(out)


def blocks(benchmark: DataFrame, q: int, rate: float):
    """Indexes of the items, BLOCK characters each; rows stream through the driver block by block."""
    items, size = [], 0
    for r in benchmark.where("text IS NOT NULL").select("item_id", "text").toLocalIterator():
        items.append((r[0], r[1]))
        size += len(r[1])
        if size >= BLOCK:
            yield Index(items, q, rate)
            items, size = [], 0
    if items:
        yield Index(items, q, rate)


MATCHES = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("edits", pa.int64()), ("end_at", pa.int64())])
MATCHES_DDL = "doc_id long, item_id long, edits long, end_at long"


def find_matches(docs: DataFrame, benchmark: DataFrame, q: int = Q, rate: float = RATE) -> DataFrame:
    """A row for each document and item that match: least edits, and where that match ends in the normal text."""
    if rate * q >= 1:
        raise ValueError("rate * q must stay under 1, or the lemma's bound is empty")
    spark = common.ship(docs.sparkSession)
    out = None
    for index in blocks(benchmark, q, rate):
        shared = spark.sparkContext.broadcast(index)

        def work(batches, shared=shared):
            ix = shared.value
            for b in batches:
                texts = b.column(1).to_pylist()
                for i, j in common.slices(texts, SLICE):
                    if hits := search(ix, [normal(t) for t in texts[i:j]]):
                        ids = b.column(0).slice(i, j - i).to_pylist()
                        yield common.batch(MATCHES, *zip(*((ids[t], item, e, end) for t, item, e, end in hits), strict=True))

        part = docs.select("doc_id", "text").mapInArrow(work, MATCHES_DDL)
        out = part if out is None else out.unionAll(part)
    return spark.createDataFrame([], MATCHES_DDL) if out is None else out


def drop_matching(docs: DataFrame, benchmark: DataFrame, q: int = Q, rate: float = RATE) -> DataFrame:
    """The documents that match no item, columns as they are; a pass a block."""
    spark, at = common.ship(docs.sparkSession), docs.columns.index("text")
    out = docs
    for index in blocks(benchmark, q, rate):
        shared = spark.sparkContext.broadcast(index)

        def work(batches, shared=shared):
            ix = shared.value
            for b in batches:
                texts = b.column(at).to_pylist()
                keep = np.ones(len(texts), bool)
                for i, j in common.slices(texts, SLICE):
                    for t, *_ in search(ix, [normal(t) for t in texts[i:j]]):
                        keep[i + t] = False
                yield b.filter(pa.array(keep))

        out = out.mapInArrow(work, docs.schema)
    return out
