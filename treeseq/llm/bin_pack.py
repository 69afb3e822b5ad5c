"""Best-fit packing: minimum bin slack over a histogram of lengths.

1. One pass tokenises the documents and writes a row a piece: length, start, checksum (no text, no ids), cut in the shared
   folder. Only documents longer than a sequence are cut, into full pieces and a rest.
2. Pieces by length: at most `capacity` rows whatever the input, so the histogram may go to the driver. There the packer
   fills bin after bin: the longest remaining length is fixed, a bitset subset-sum program over the remaining lengths finds
   the fullest feasible sum, the combination found is removed as often as the counts allow. Every pattern uses up a length
   it holds (or leaves less of it than one bin takes), so patterns follow the number of lengths, not of documents.
3. A piece's rank among those of its length names its slot. Ranks are counted inside (length, bucket of doc_id) and shifted by
   the buckets before, so no length, however common, meets in one task. Patterns go to the tasks as a table of runs of
   ranks, whose size has the same bound.

Defined results: null text is an empty one, that is one piece holding the end id only; repeated rows are packed each (equal
doc_id and piece by checksum, then arbitrarily); an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import re
import zlib
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

CAPACITY, END_ID = 4096, 1
#: Distinct words that a worker remembers, characters it looks at together.
REMEMBER, SLICE = 600_000, 4_000_000
#: A text without any of these (characters beyond Latin 1, contractions, the start of an added token) goes by its pieces: runs of
#: Latin letters, and runs of anything else but white space. Other texts go to the library whole.
FAR, CONTRACTION = re.compile(r"[^\t\n\r -~À-ÿ]"), re.compile(r"'[A-Za-zÀ-ÿ]")
PIECE = re.compile(r"[a-zß-öø-ÿ]+|[^\sa-zß-öø-ÿ]+")


def ordinary(text: str) -> bool:
    return (text.isascii() and text.isprintable() or not FAR.search(text)) and "<|" not in text and not ("'" in text and CONTRACTION.search(text))


class WordIds:
    """Ids, as little-endian 32-bit bytes, of texts, put together from those of their pieces.

    The tokenizer lower-cases, drops white space, and never joins a letter with anything else but in contractions; so the ids of
    an ordinary text are those of its pieces in a row. Runs of letters not met before go to the library many at a time, each
    as a word of its own, and what it says of each word is remembered, in a table of bounded size.
    """

    def __init__(self, path: str):
        from .token_count import tokenizer_as_is

        self.tok, self.known = tokenizer_as_is(path), {}

    def whole(self, text: str) -> bytes:
        return np.array(self.tok.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _learn(self, pieces: set[str]) -> None:
        if len(self.known) > REMEMBER:
            self.known.clear()
        words = []
        for p in pieces.difference(self.known):
            if p.isalpha():
                words.append(p)
            else:
                self.known[p] = self.whole(p)
        for at in range(0, len(words), 200):
            part = words[at : at + 200]
            found = self.tok.encode(" ".join(part), add_special_tokens=False)
            ids = np.array(found.ids, "<u4").tobytes()
            ends = (4 * np.searchsorted(np.array(found.word_ids), np.arange(1, len(part) + 1))).tolist()
            self.known.update((w, ids[a:b]) for w, a, b in zip(part, [0, *ends[:-1]], ends, strict=True))

    def __call__(self, texts: list[str | None]) -> list[bytes]:
        pieces = [PIECE.findall(t.lower()) if t and ordinary(t) else None for t in texts]
        self._learn(set(chain.from_iterable(p for p in pieces if p)))
        get = self.known.__getitem__
        return [(self.whole(t) if t else b"") if p is None else b"".join(map(get, p)) for t, p in zip(texts, pieces, strict=True)]


PIECES = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())])


def tokenise(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """A row a piece."""
    common.ship(docs.sparkSession)
    tail = np.array([end_id], "<u4").tobytes()

    def work(batches):
        encode = WordIds(path)
        for b in batches:
            docs_, texts = b.column(0).to_pylist(), b.column(1).to_pylist()
            for i, j in common.slices(texts, SLICE):
                rows = []
                for doc, ids in zip(docs_[i:j], encode(texts[i:j]), strict=True):
                    ids += tail
                    for no, at in enumerate(range(0, len(ids), 4 * capacity)):
                        part = ids[at : at + 4 * capacity]
                        rows.append((doc, no, at // 4, len(part) // 4, zlib.crc32(part)))
                yield common.batch(PIECES, *(zip(*rows, strict=True) if rows else [[]] * len(PIECES)))

    return docs.select("doc_id", "text").mapInArrow(work, "doc_id long, piece int, start long, length long, ids_crc32 long")


def fullest(counts: dict[int, int], room: int) -> list[tuple[int, int]]:
    """(length, times) of a subset of the available lengths with the greatest sum up to `room`.

    Bit s of `reach` says that sum s can be made. Lengths come longest first, each in blocks of doubling size, and the
    program stops as soon as `room` itself can be made; walking back over the layers yields the subset.
    """
    full, reach, layers = (1 << (room + 1)) - 1, 1, []
    for length in sorted(counts, reverse=True):
        left, block = min(counts[length], room // length if length <= room else 0), 1
        while left > 0:
            take = min(block, left)
            layers.append((length, take, reach))
            reach |= (reach << (length * take)) & full
            left, block = left - take, block * 2
        if reach >> room & 1:
            break
    at, used = reach.bit_length() - 1, {}
    for length, take, before in reversed(layers):
        if not before >> at & 1:
            at -= length * take
            used[length] = used.get(length, 0) + take
    return sorted(used.items(), reverse=True)


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, list[tuple[int, int]]]]:
    """(bins, [(length, times)]) until every length is used up; the longest remaining length opens a bin."""
    counts, out = {k: v for k, v in histogram.items() if v > 0}, []
    while counts:
        longest = max(counts)
        rest = dict(counts)
        rest[longest] -= 1
        used = dict(fullest({k: v for k, v in rest.items() if v}, capacity - longest))
        used[longest] = used.get(longest, 0) + 1
        bins = min(counts[k] // n for k, n in used.items())
        out.append((bins, sorted(used.items(), reverse=True)))
        for k, n in used.items():
            counts[k] -= bins * n
            if not counts[k]:
                del counts[k]
    return out


def slots(patterns) -> dict[str, np.ndarray]:
    """Runs of ranks: pieces of `length` with ranks from `first` on fill bins from `bin` on, `times` a bin, from `offset` on."""
    rows, taken, bin_ = [], {}, 0
    for bins, used in patterns:
        offset = 0
        for length, times in used:
            first = taken.get(length, 0)
            rows.append((length, first, bin_, times, offset))
            taken[length] = first + bins * times
            offset += length * times
        bin_ += bins
    rows.sort()
    return dict(zip(("length", "first", "bin", "times", "offset"), np.array(rows, np.int64).reshape(-1, 5).T, strict=True))


PLACED = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"


def pack(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    spark = docs.sparkSession
    pieces = common.cut(tokenise(docs, path, capacity, end_id))
    # as many buckets as keep a (length, bucket) group small for any share of one length; they follow the table's size
    n = pieces.count()
    buckets = max(1, n // 20_000)
    pieces = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)))
    counted = pieces.groupBy("length", "bucket").agg(F.count("*").alias("n"))
    histogram = {r[0]: r[1] for r in counted.groupBy("length").agg(F.sum("n")).collect()}  # capacity rows at most
    runs = slots(plan(histogram, capacity))
    shared = spark.sparkContext.broadcast(runs)
    before = counted.select("length", "bucket", (F.sum("n").over(Window.partitionBy("length").orderBy("bucket")) - F.col("n")).alias("before"))
    ranked = pieces.withColumn("rank", F.row_number().over(Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "ids_crc32")) - 1)
    ranked = ranked.join(before, ["length", "bucket"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("rank") + F.col("before")).alias("rank"))
    schema = pa.schema([*PIECES, pa.field("sequence_id", pa.int64()), pa.field("offset", pa.int64())])

    def place(batches):
        r = shared.value
        key = r["length"] * (1 << 48) + r["first"]
        for b in batches:
            length, rank = b.column(3).to_numpy(), b.column(5).to_numpy()
            i = np.searchsorted(key, length * (1 << 48) + rank, "right") - 1
            bins, inside = np.divmod(rank - r["first"][i], r["times"][i]) if len(i) else (rank, rank)
            yield common.batch(schema, *(b.column(k) for k in range(5)), r["bin"][i] + bins, r["offset"][i] + inside * length)

    return ranked.mapInArrow(place, PLACED)
