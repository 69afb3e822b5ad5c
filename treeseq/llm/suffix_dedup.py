"""Suffix-array dedup: remove every byte under a string of SPAN bytes that also starts elsewhere in the corpus.

Shards by content. Every window of SPAN bytes has a key, the least hash among its GRAM-byte strings; equal windows have equal
keys, so they meet in the shard of their key. Consecutive windows with one key are a *run*; its bytes run from the first
window's start to the last one's end. Runs tile the windows of a text, some 190 windows each.

1. `runs`: a pass over the texts; (key, fingerprint of the run's bytes, doc_id, place, windows, whether the least string occurs
   twice inside). A run whose (key, fingerprint) occurs twice repeats whole; a key with one run holds nothing else.
2. Only runs that share a key with *other* bytes (or may repeat inside) need a comparison. One copy of each fetches its bytes
   and goes to its shard; a shard of a common key is split by fingerprint, so it holds SHARD runs or so.
3. In a shard: suffix array by Larsson-Sadakane refinement (only unsorted groups are sorted again, by the rank h further on,
   h doubling), common prefixes by Kasai's recurrence, one lane a run. A window repeats if it shares SPAN bytes with its
   neighbour in the array.
4. Split shards are merged: each sends its distinct windows as sorted fingerprints, by ranges; a range's arrays are searched in
   each other by bisection, and what occurs in two shards repeats.
5. Runs take their verdicts back to the documents, which drop the covered bytes.

Defined results: null text is an empty one; texts shorter than SPAN lose nothing; repeated rows are documents of their own, so
their texts go from all of them; null doc_ids are documents too; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

SPAN, GRAM = 400, 24
#: Distinct runs in a shard before it is split; bytes sorted at once.
SHARD, SORTED = 1000, 700_000
#: Places that one lane of the common prefixes walks.
LANE = 256
#: Stands for a null doc_id in joins.
NO_ID = -(2**63)


def words(data: np.ndarray) -> np.ndarray:
    """The eight bytes from every place, zeros behind the end."""
    x = np.concatenate([data, np.zeros(8, np.uint8)]).astype(np.uint64)
    x = x[:-1] | x[1:] << np.uint64(8)
    x = x[:-2] | x[2:] << np.uint64(16)
    return (x[:-4] | x[4:] << np.uint64(32))[: len(data)]


def least_in_window(g: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every window, by running minima of blocks from both sides."""
    n = len(g)
    blocks = np.full(-(-n // width) * width, np.iinfo(np.uint64).max, np.uint64)
    blocks[:n] = g
    blocks = blocks.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - width + 1], ahead[width - 1 : n])


def runs_of(data: np.ndarray, span: int = SPAN, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(key, first window, number of windows, least string more than once) of each run."""
    n = len(data)
    if n < span:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool)
    w, m = words(data), n - gram + 1
    g = common.mix(w[:m])
    for at in range(8, gram, 8):
        at = min(at, gram - 8)
        g = common.mix(g + common.mix(w[at : at + m] + np.uint64(at)))
    width = span - gram + 1
    least = least_in_window(g, width)
    first = np.flatnonzero(np.r_[True, least[1:] != least[:-1]])
    count = np.diff(np.r_[first, len(least)])
    value = least[first]
    # places that are least in some window, and how many of a run's value lie under the run
    over = np.concatenate([np.zeros(width - 1, np.uint64), least, np.zeros(width - 1, np.uint64)])
    places = np.flatnonzero(~least_in_window(~over, width) == g)
    lo, hi = np.searchsorted(places, first), np.searchsorted(places, first + count - 1 + width)
    owner = np.repeat(np.arange(len(first)), hi - lo)
    inside = places[np.arange(len(owner)) - np.repeat(np.cumsum(hi - lo) - (hi - lo), hi - lo) + np.repeat(lo, hi - lo)]
    twice = np.bincount(owner[g[inside] == value[owner]], minlength=len(first)) > 1
    return value, first, count, twice


RUNS = pa.schema([("key", pa.int64()), ("fp", pa.int64()), ("doc_id", pa.int64()), ("row", pa.int64()), ("at", pa.int64()), ("windows", pa.int64()), ("inner", pa.bool_())])


def _bytes(text: str | None) -> bytes:
    return text.encode("utf-8", "surrogatepass") if text else b""


def run_table(docs: DataFrame, span: int) -> DataFrame:
    def work(batches):
        for b in batches:
            out, held = [], 0
            for doc, row, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                raw = _bytes(text)
                key, at, n, inner = runs_of(np.frombuffer(raw, np.uint8), span)
                if len(key):
                    view = memoryview(raw)
                    fp = [xxhash.xxh3_64_intdigest(view[a:z]) for a, z in zip(at.tolist(), (at + n + span - 1).tolist(), strict=True)]
                    out.append((key.view(np.int64), np.array(fp, np.uint64).view(np.int64), np.full(len(key), doc, np.int64), np.full(len(key), row, np.int64), at, n, inner))
                    held += len(key)
                if held > 50_000:
                    yield common.batch(RUNS, *map(np.concatenate, zip(*out, strict=True)))
                    out, held = [], 0
            if out:
                yield common.batch(RUNS, *map(np.concatenate, zip(*out, strict=True)))

    return docs.select("doc_id", "row", "text").mapInArrow(work, "key long, fp long, doc_id long, row long, at long, windows long, inner boolean")


def suffix_array(w: np.ndarray, left: np.ndarray) -> np.ndarray:
    """Places in the order of the bytes up to their run's end, by refinement of the groups that are not sorted yet.

    left: bytes from a place to its run's end; what lies behind an end ranks lowest. Equal suffixes stay in the order of
    their places, which the recurrence below needs.
    """
    n, h = len(w), 5
    masked = w & np.uint64((1 << 40) - 1)
    short = np.flatnonzero(left < h)
    masked[short] &= (np.uint64(1) << (left[short].astype(np.uint64) * np.uint64(8))) - np.uint64(1)
    sa = order_of((masked.byteswap() >> np.uint64(24)).astype(np.int64), 40)  # swapped, so that the first byte weighs most
    head = np.r_[True, masked[sa][1:] != masked[sa][:-1]]
    start = np.flatnonzero(head)
    rank = np.empty(n, np.int64)
    rank[sa] = np.repeat(start, np.diff(np.r_[start, n]))
    size = np.diff(np.r_[start, n])
    slots = np.flatnonzero(np.repeat(size > 1, size))
    while len(slots):
        at = sa[slots]
        ahead = at + h
        follow = np.where(left[at] > h, rank[np.minimum(ahead, n - 1)] + 1, 0)
        order = order_of(rank[at] * (n + 1) + follow, 2 * int(n + 1).bit_length())
        at, follow = at[order], follow[order]
        own = rank[at]
        new = np.r_[True, (own[1:] != own[:-1]) | (follow[1:] != follow[:-1])]
        start = np.flatnonzero(new)
        size = np.diff(np.r_[start, len(at)])
        sa[slots] = at
        rank[at] = np.repeat(slots[start], size)
        deep = np.maximum.reduceat(left[at], start) > 2 * h
        slots = slots[np.repeat((size > 1) & deep, size)]
        h *= 2
    return sa


def order_of(key: np.ndarray, bits: int) -> np.ndarray:
    """Stable order of keys under 2^bits: places ride in the low bits of one plain sort, where there is room."""
    room = max(1, int(len(key) - 1).bit_length()) if len(key) else 1
    if bits + room > 63:
        return np.argsort(key, kind="stable")
    return np.sort(key << room | np.arange(len(key))) & ((1 << room) - 1)


def common_prefixes(sa: np.ndarray, w: np.ndarray, left: np.ndarray, starts: np.ndarray, windows: np.ndarray, span: int) -> np.ndarray:
    """Kasai: bytes, up to span, that each window start shares with its predecessor in the array; -1 elsewhere.

    From one place to the next the length falls by one at most. Lanes of LANE places at most take a step together, so a long run
    costs as many steps as a short one; a lane's first place is compared from its first byte.
    """
    pieces = -(-windows // LANE)
    piece = np.arange(int(pieces.sum())) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    starts, windows = np.repeat(starts, pieces) + piece * LANE, np.minimum(np.repeat(windows, pieces) - piece * LANE, LANE)
    n = len(sa)
    inverse = np.empty(n, np.int64)
    inverse[sa] = np.arange(n)
    before = np.where(inverse > 0, sa[inverse - 1], -1)
    out = np.full(n, -1, np.int64)
    lanes = np.argsort(-windows, kind="stable")
    starts, windows = starts[lanes], windows[lanes]
    h = np.zeros(len(starts), np.int64)
    for t in range(int(windows[0]) if len(windows) else 0):
        live = int(np.searchsorted(-windows, -t, "left"))
        i = starts[:live] + t
        j = before[i]
        now = np.maximum(h[:live] - 1, 0)
        most = np.where(j < 0, 0, np.minimum(np.minimum(left[i], left[np.maximum(j, 0)]), span))
        now = np.minimum(now, most)
        todo = np.flatnonzero(now < most)
        while len(todo):
            x = w[i[todo] + now[todo]] ^ w[j[todo] + now[todo]]
            same = np.full(len(todo), 8, np.int64)
            off = x != 0
            low = x[off] & (~x[off] + np.uint64(1))
            same[off] = np.log2(low.astype(np.float64)).astype(np.int64) // 8
            now[todo] = np.minimum(now[todo] + same, most[todo])
            todo = todo[(same == 8) & (now[todo] < most[todo])]
        h[:live] = now
        out[i] = now
    return out


def repeated_windows(segments: list[bytes], span: int = SPAN) -> list[np.ndarray]:
    """For each segment, which of its windows start elsewhere in these segments too."""
    size = np.array([len(s) for s in segments], np.int64)
    starts = np.cumsum(size) - size
    data = np.frombuffer(b"".join(segments), np.uint8)
    w = words(data)
    left = np.repeat(starts + size, size) - np.arange(len(data))
    sa = suffix_array(w, left)
    windows = size - span + 1
    lcp = common_prefixes(sa, w, left, starts, windows, span)
    inverse = np.empty(len(sa), np.int64)
    inverse[sa] = np.arange(len(sa))
    hit = lcp >= span
    after = np.append(hit[sa[1:]], False)
    twice = hit | after[inverse]
    return [twice[a : a + n] for a, n in zip(starts, windows, strict=True)]


def window_hashes(segment: bytes, span: int = SPAN) -> np.ndarray:
    """Fingerprints of a segment's windows, by doubling."""
    h, have, out, done = common.mix(words(np.frombuffer(segment, np.uint8))), 8, None, 0
    n = len(segment) - span + 1
    while True:
        if (span // 8) & (have // 8):
            part = h[done : done + n]
            out = part if out is None else common.mix(out + part * np.uint64(0x9E3779B97F4A7C15))
            done += have
        if done == span:
            return out
        h = common.mix(np.append(h[:-have], np.zeros(have, np.uint64)) + np.append(h[have:], np.zeros(have, np.uint64)) * np.uint64(0xC2B2AE3D27D4EB4F)) if len(h) > have else h
        have *= 2


def stretches(flags: np.ndarray) -> np.ndarray:
    """First and last places of the runs of True, flat."""
    edge = np.diff(np.r_[0, flags.astype(np.int8), 0])
    return np.stack([np.flatnonzero(edge == 1), np.flatnonzero(edge == -1) - 1], 1).ravel().astype("<i4")


VERDICT = pa.schema([("key", pa.int64()), ("fp", pa.int64()), ("ranges", pa.binary()), ("part", pa.int64()), ("sent", pa.binary())])
VERDICT_DDL = "key long, fp long, ranges binary, part long, sent binary"
#: A window on its way to the merge: fingerprint, run, place in it.
SENT = np.dtype([("hash", "<u8"), ("fp", "<i8"), ("at", "<i4")])


def shard_verdicts(segments: DataFrame, span: int) -> DataFrame:
    """Verdict rows (key, fp, ranges of repeated windows) and, for split shards, rows of distinct windows by range (part, sent)."""

    def work(batches):
        # rows come in the order of their shards, so no more than SORTED bytes and one shard are held
        shards: dict[tuple[int, int], list] = {}
        last, held = None, 0
        for b in batches:
            for key, fp, splits, data in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                shard = (key, fp % splits)
                if shard != last and held > SORTED:
                    yield from settle(list(shards.items()))
                    shards, held = {}, 0
                shards.setdefault(shard, []).append((fp, splits, data))
                last, held = shard, held + len(data)
        yield from settle(list(shards.items()))

    def settle(shards):
        rows = [(key, *x) for (key, _), members in shards for x in members]
        if not rows:
            return
        flags = repeated_windows([r[3] for r in rows], span)
        out, send = [], {}
        for (key, fp, splits, data), f in zip(rows, flags, strict=True):
            if f.any():
                out.append((key, fp, stretches(f).tobytes(), None, None))
            if splits > 1:
                x = np.empty(len(f), SENT)
                x["hash"], x["fp"], x["at"] = window_hashes(data, span), fp, np.arange(len(f))
                send.setdefault((key, fp % splits, splits), []).append(x)
        for (key, _, splits), parts in send.items():
            x = np.concatenate(parts)
            part = (x["hash"] >> np.uint64(40)) % np.uint64(splits)
            x = x[np.lexsort((x["hash"], part))]
            part = np.sort(part)
            for p in np.unique(part):
                y = x[np.searchsorted(part, p) : np.searchsorted(part, p, "right")]
                # of windows that repeat here one is enough to find them elsewhere; the verdict on them stands
                y = y[np.r_[True, y["hash"][1:] != y["hash"][:-1]]]
                out.append((key, None, None, int(p), y.tobytes()))
        if out:
            yield common.batch(VERDICT, *zip(*out, strict=True))

    shard = F.col("key"), F.expr("pmod(fp, splits)")
    return segments.repartition(*shard).sortWithinPartitions(*shard).mapInArrow(work, VERDICT_DDL)


def merged_verdicts(sent: DataFrame) -> DataFrame:
    """Windows that two shards of one key hold, by bisection of each shard's sorted fingerprints in the others'."""
    schema = pa.schema([("key", pa.int64()), ("fp", pa.int64()), ("ranges", pa.binary())])

    def work(batches):
        arrays: dict[tuple[int, int], list[np.ndarray]] = {}
        for b in batches:
            for key, part, data in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                arrays.setdefault((key, part), []).append(np.frombuffer(data, SENT))
        for (key, _), shards in arrays.items():
            merged = np.sort(np.concatenate([s["hash"] for s in shards]), kind="stable")
            found: dict[int, list[int]] = {}
            for s in shards:
                times = np.searchsorted(merged, s["hash"], "right") - np.searchsorted(merged, s["hash"])
                for x in s[times > 1]:
                    found.setdefault(int(x["fp"]), []).append(int(x["at"]))
            if found:
                yield common.batch(schema, [key] * len(found), list(found), [np.repeat(np.sort(v), 2).astype("<i4").tobytes() for v in found.values()])

    return sent.repartition("key", "part").mapInArrow(work, "key long, fp long, ranges binary")


DEDUPED = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string()), ("kept", pa.binary())])


def covered(n: int, found: list[dict], span: int) -> np.ndarray:
    """Which of n bytes go."""
    edge = np.zeros(n + 1, np.int64)
    for x in found:
        if x["ranges"] is None:
            lo, hi = np.array([x["at"]]), np.array([x["at"] + x["windows"] - 1])
        else:
            r = np.frombuffer(x["ranges"], "<i4").reshape(-1, 2).astype(np.int64) + x["at"]
            lo, hi = r[:, 0], r[:, 1]
        np.add.at(edge, lo, 1)
        np.add.at(edge, hi + span, -1)
    return np.cumsum(edge[:-1]) > 0


def remove_repeats(docs: DataFrame, span: int = SPAN, keep_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256; with keep_text also the bytes that stay."""
    common.ship(docs.sparkSession)
    # equal doc_ids are rows of their own: a row is named by its doc_id, and repeated ones also by a hash of the text
    docs = docs.select(F.coalesce("doc_id", F.lit(NO_ID)).alias("doc_id"), F.xxhash64("text").alias("row"), "text")
    runs = common.cut(run_table(docs, span))
    kinds = runs.groupBy("key", "fp").agg(F.count("*").alias("c"), F.min(F.struct("doc_id", "row", "at", "windows")).alias("one"), F.max("inner").alias("inner"))
    kinds = common.cut(kinds)
    keys = kinds.groupBy("key").agg(F.count("*").alias("k"), F.min("c").alias("least"), F.max("inner").alias("inner")).where("(k > 1 AND least = 1) OR inner")
    asked = kinds.select("key", "fp", "c", "one").join(keys.select("key", F.ceil(F.col("k") / SHARD).alias("splits")), "key")
    asked = asked.groupBy(F.col("one.doc_id").alias("doc_id"), F.col("one.row").alias("row")).agg(F.collect_list(F.struct("key", "fp", "splits", F.col("one.at").alias("at"), F.col("one.windows").alias("windows"))).alias("asked"))
    fetched = pa.schema([("key", pa.int64()), ("fp", pa.int64()), ("splits", pa.int64()), ("data", pa.binary())])

    def fetch(batches):
        for b in batches:
            out, held = [], 0
            for text, asked_ in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                raw = _bytes(text)
                out += [(x["key"], x["fp"], x["splits"], raw[x["at"] : x["at"] + x["windows"] + span - 1]) for x in asked_]
                held += len(raw)
                if held > 4_000_000:
                    yield common.batch(fetched, *zip(*out, strict=True))
                    out, held = [], 0
            if out:
                yield common.batch(fetched, *zip(*out, strict=True))

    segments = docs.join(asked, ["doc_id", "row"])
    segments = segments.select("text", "asked").mapInArrow(fetch, "key long, fp long, splits long, data binary")
    verdicts = common.cut(shard_verdicts(segments, span))
    merged = merged_verdicts(verdicts.where("part IS NOT NULL").select("key", "part", "sent"))
    partly = verdicts.where("ranges IS NOT NULL").select("key", "fp", "ranges").unionAll(merged)
    whole = kinds.where("c > 1").select("key", "fp", F.lit(None).cast("binary").alias("ranges"))
    partly = partly.join(whole.select("key", "fp"), ["key", "fp"], "left_anti")
    found = runs.join(whole.unionAll(partly), ["key", "fp"]).groupBy("doc_id", "row").agg(F.collect_list(F.struct("at", "windows", "ranges")).alias("found"))
    schema = DEDUPED if keep_text else pa.schema(list(DEDUPED)[:-1])

    def apply(batches):
        for b in batches:
            rows = []
            for doc, text, found_ in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                raw = _bytes(text)
                gone = covered(len(raw), found_ or [], span)
                kept = np.frombuffer(raw, np.uint8)[~gone].tobytes()
                rows.append((None if doc == NO_ID else doc, len(raw), int(gone.sum()), int((np.diff(np.r_[0, gone.astype(np.int8)]) == 1).sum()), hashlib.sha256(kept).hexdigest(), kept)[: len(schema)])
            yield common.batch(schema, *(zip(*rows, strict=True) if rows else [[]] * len(schema)))

    ddl = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * keep_text
    return docs.join(found, ["doc_id", "row"], "left").select("doc_id", "text", "found").mapInArrow(apply, ddl)
