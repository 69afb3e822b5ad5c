"""N-gram Jaccard join: a token-group matrix over word shingles, exact.

1. `hash`: a pass over the texts; a document's set of shingle hashes, its fingerprint and least hash. Words go on compressed;
   copies inside a batch send them once. The same pass counts shingles in a sketch of fixed size (a cell never counts too few).
2. `group`: documents with one least hash meet (hot ones salted by fingerprint). Equal sets become one; a set joins the
   first leader that it links with, up to GROUP sets a group. Leaders of chained or salted groups meet again by their least
   hash and by a second one. Every joining is a checked link, so groups and chains are parts of components.
3. `matrix`: a row for each shingle and group. Order all shingles by (sketch count, hash): two linked sets share one among the
   first n - ceil(t n) + 1 of each, so only these are stored, the union over a group's members. Common passages come last in
   that order and hardly enter.
4. `open`: groups of different parts that share a cell are candidates; along a long cell first neighbours, then, between the
   parts that are left, all. A member is looked at only if its overlap with the
   other group's token union reaches t times its size (two linked sets overlap that much); members that pass on both sides are
   compared, until a link is found. One link joins two parts, more change nothing.
5. Components by smallest label over the links between groups.

The order only decides what is compared, never what is linked, so a full sketch costs time, not links.

Defined results: null or empty text (or none with a word): empty set, component is the document itself; repeated rows and
equal texts are one component; a row without doc_id is a document as well, whose component_id is the smallest doc_id that it
reaches, null if it reaches none; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .components import label_components

WORDS, THRESHOLD = 5, (75, 100)
#: Distinct sets a group, leaders a set is held against when it looks for a group, copies of a hash in a batch that make it hot.
GROUP, LEADERS, HOT = 64, 24, 24
#: Cells of the sketch (one byte each, logarithm of the count).
SKETCH_BITS = 24
#: Groups that share a cell, beyond which they are first joined along it.
LONG = 24
#: Bytes of text hashed at once (some fifty bytes of memory each), and hashes of opened groups kept at hand.
AT_ONCE, AT_HAND = 500_000, 2_000_000
P = np.uint64(0x9E3779B97F4A7C15)


#: A random word for each byte, powers for its place in a word (longer words go on with the same ones, times a step).
_rng = np.random.default_rng(11)
BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64) | np.uint64(1)
with np.errstate(over="ignore"):
    POWER = np.cumprod(np.full(4096, P, np.uint64))
BLANK = np.isin(np.arange(256), [32, *range(9, 14)])


def lowered(text: str | None) -> bytes:
    """bytes.lower() changes A-Z only, as the contract has it."""
    return text.encode("utf-8", "surrogatepass").lower() if text else b""


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of all texts, and where each text's words begin (and the last one's end)."""
    flat = np.frombuffer(b" ".join([b"", *texts, b""]), np.uint8)
    blank = BLANK[flat]
    starts = np.flatnonzero(blank[:-1] & ~blank[1:]) + 1
    size = np.array([len(t) + 1 for t in texts], np.int64)
    bounds = np.searchsorted(starts, np.cumsum(np.r_[1, size])) if len(texts) else np.zeros(1, np.int64)
    if not len(starts):
        return np.zeros(0, np.uint64), bounds
    place = np.arange(len(flat)) - np.repeat(np.r_[0, starts], np.diff(np.r_[0, starts, len(flat)]))
    value = BYTE[flat] * (POWER[place & 4095] + (place >> 12).astype(np.uint64))
    value[blank] = 0
    return common.mix(np.add.reduceat(value, starts)), bounds


def shingles(texts: list[bytes], size: int = WORDS) -> list[np.ndarray]:
    """Sorted distinct hashes of each text's shingles; a few texts at a time, however many there are."""
    return [s for i, j in common.slices(texts, AT_ONCE) for s in _shingles(texts[i:j], size)]


def _shingles(texts: list[bytes], size: int) -> list[np.ndarray]:
    w, bounds = word_hashes(texts)
    n, out = len(w), []
    if n >= size:
        full = w[: n - size + 1].copy()
        for j in range(1, size):
            full *= P
            full += w[j : n - size + 1 + j]
        full = common.mix(full + np.uint64(size))
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if b - a >= size:
            s = np.sort(full[a : b - size + 1])
            out.append(s[np.r_[True, s[1:] != s[:-1]]])
        elif b > a:
            h = w[a : a + 1].copy()
            for j in range(a + 1, b):
                h *= P
                h += w[j]
            out.append(common.mix(h + np.uint64(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two sorted sets."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return 0
    at = np.searchsorted(b, a)
    at[at == len(b)] = len(b) - 1
    return int((b[at] == a).sum())


def linked(a: np.ndarray, b: np.ndarray, t=THRESHOLD) -> bool:
    small, large = sorted((len(a), len(b)))
    if not small or t[1] * small < t[0] * large:
        return False
    both = overlap(a, b)
    return t[1] * both >= t[0] * (len(a) + len(b) - both)


def least_overlap(n: int, t=THRESHOLD) -> int:
    """Shingles that a set of n shares with any set it links with."""
    return -(-t[0] * n // t[1])


def signed(x) -> int:
    return int(np.uint64(x).astype(np.int64))


def pack_texts(texts: list[bytes]) -> bytes:
    """Lengths, then the texts."""
    head = np.array([len(texts), *map(len, texts)], "<u4").tobytes()
    return zstandard.ZstdCompressor(level=1).compress(head + b"".join(texts))


def unpack_texts(data: bytes) -> list[bytes]:
    raw = zstandard.ZstdDecompressor().decompress(data)
    n = int(np.frombuffer(raw, "<u4", 1)[0])
    ends = 4 * (n + 1) + np.cumsum(np.frombuffer(raw, "<u4", n, 4).astype(np.int64))
    return [raw[a:b] for a, b in zip([4 * (n + 1), *ends[:-1].tolist()], ends.tolist(), strict=True)]


HASHED = pa.schema([("key", pa.int64()), ("doc_id", pa.int64()), ("n", pa.int64()), ("fp", pa.binary()), ("words", pa.binary()), ("cell", pa.int32()), ("sketch", pa.binary())])
HASHED_DDL = "key long, doc_id long, n long, fp binary, words binary, cell int, sketch binary"
#: Cells of the sketch in a row.
STRIP = 1 << 16


def sparse(cells: np.ndarray, counts: np.ndarray) -> bytes:
    """Sorted cells of one strip, as gaps in two planes of bytes, and their counts."""
    gaps = np.diff(np.r_[0, cells.astype(np.int64) & (STRIP - 1)]).astype("<u2").view(np.uint8)
    return zstandard.ZstdCompressor(level=1).compress(gaps[::2].tobytes() + gaps[1::2].tobytes() + counts.astype("<u4").tobytes())


def dense(data: bytes) -> np.ndarray:
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(data), np.uint8)
    n = len(raw) // 6
    out = np.zeros(STRIP, np.uint64)
    out[np.cumsum(raw[:n].astype(np.int64) | raw[n : 2 * n].astype(np.int64) << 8)] = raw[2 * n :].view("<u4")
    return out


def hashed(docs: DataFrame, size: int, bits: int, carried: tuple[str, ...] = ()) -> DataFrame:
    """A row a document, and rows of a partition's part of the sketch (doc_id null); carried: long columns that go along."""
    schema = pa.schema([*HASHED, *((c, pa.int64()) for c in carried)])

    def work(batches):
        pending, held, z = [], 0, zstandard.ZstdCompressor(level=1)
        for b in batches:
            texts, ids = b.column(1).to_pylist(), b.column(0).to_pylist()
            for i, j in common.slices(texts, 2_000_000):
                rows, seen, times = [], {}, {}
                low = [lowered(t) for t in texts[i:j]]
                for doc, text, s in zip(ids[i:j], low, shingles(low, size), strict=True):
                    if not len(s):
                        rows.append((0, doc, 0, b"", None, None, None))
                        continue
                    fp = xxhash.xxh3_128_digest(s)
                    if fp not in seen:
                        least = int(s[0])
                        times[least] = times.get(least, 0) + 1
                        # a hash that is hot here is dealt to many buckets, by fingerprint
                        salt = int.from_bytes(fp[:4], "big") % 64 if times[least] > HOT else 0
                        seen[fp] = signed(least ^ (salt * int(P) & (2**64 - 1)))
                        rows.append((seen[fp], doc, len(s), fp, z.compress(text), None, None))
                        pending.append((s >> np.uint64(64 - bits)).astype(np.uint32))
                        held += len(s)
                    else:
                        rows.append((seen[fp], doc, len(s), fp, None, None, None))
                yield common.batch(schema, *(zip(*rows, strict=True) if rows else [[]] * len(HASHED)), *(b.column(2 + k).slice(i, j - i) for k in range(len(carried))))
                if held >= 6_000_000:
                    yield strips(pending)
                    pending, held = [], 0
        if pending:
            yield strips(pending)

    def strips(pending):
        cells = np.sort(np.concatenate(pending))
        first = np.flatnonzero(np.r_[True, cells[1:] != cells[:-1]])
        cells, counts = cells[first], np.diff(np.r_[first, len(cells)])
        cuts = np.searchsorted(cells >> np.uint32(16), np.arange((1 << max(0, bits - 16)) + 1))
        rows = [(k, sparse(cells[a:b], counts[a:b])) for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if b > a]
        none = [None] * len(rows)
        return common.batch(schema, none, none, none, none, none, *zip(*rows, strict=True), *[none] * len(carried))

    return docs.select("doc_id", "text", *carried).mapInArrow(work, ", ".join([HASHED_DDL, *(f"{c} long" for c in carried)]))


def sketch_of(table: DataFrame, bits: int) -> np.ndarray:
    """Logarithms of the summed counts: 1 << bits bytes, whatever the input."""
    width = min(STRIP, 1 << bits)

    def add(batches):
        totals: dict[int, np.ndarray] = {}
        for b in batches:
            for cell, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                part = dense(data) if b.num_columns == 2 else np.frombuffer(zstandard.ZstdDecompressor().decompress(data), "<u8")
                totals[cell] = totals[cell] + part if cell in totals else part
        for cell, total in totals.items():
            data = zstandard.ZstdCompressor(level=1).compress(total.astype("<u8").tobytes())
            logs = np.minimum(255, np.ceil(8 * np.log2(np.maximum(total, 1)))).astype(np.uint8).tobytes()
            yield pa.RecordBatch.from_arrays([pa.array([cell], pa.int32()), pa.array([data], pa.binary()), pa.array([logs], pa.binary())], ["cell", "sketch", "logs"])

    ddl = "cell int, sketch binary, logs binary"
    rows = table.where(F.col("cell").isNotNull()).select("cell", "sketch")
    # two rounds, so that no task adds up the parts of all map tasks, however many
    some = rows.repartition(F.col("cell"), F.floor(F.spark_partition_id() / 128)).mapInArrow(add, ddl)
    out = np.zeros(1 << bits, np.uint8)
    for r in some.repartition("cell").mapInArrow(add, ddl).select("cell", "logs").toLocalIterator():
        out[r.cell * width : (r.cell + 1) * width] = np.frombuffer(r.logs, np.uint8)[:width]
    return out


GROUPED = pa.schema([("gid", pa.int64()), ("part", pa.int64()), ("doc_id", pa.int64()), ("n", pa.int64()), ("sets", pa.binary()), ("least", pa.int64()), ("second", pa.int64()), ("a", pa.int64()), ("b", pa.int64())])
GROUPED_DDL = "gid long, part long, doc_id long, n long, sets binary, least long, second long, a long, b long"


def second_least(s: np.ndarray) -> int:
    return signed(common.mix(s ^ np.uint64(0xD1B54A32D192ED03)).min())


def cluster(sets: list[np.ndarray], capacity: int) -> tuple[list[list[int]], list[tuple[int, int]]]:
    """Groups of places (the leader first), and links between groups."""
    groups: list[list[int]] = []
    links = []
    for i, s in enumerate(sets):
        for g in range(len(groups) - 1, max(-1, len(groups) - 1 - LEADERS), -1):
            if linked(s, sets[groups[g][0]]):
                if len(groups[g]) < capacity:
                    groups[g].append(i)
                else:
                    links.append((g, len(groups)))
                    groups.append([i])
                break
        else:
            groups.append([i])
    return groups, links


def grouped(table: DataFrame, size: int) -> DataFrame:
    """Membership rows (gid, doc_id, n), group rows (gid, part, sets, least, second), link rows (a, b) between groups."""

    def work(batches):
        docs: dict[bytes, list[int]] = {}
        first: dict[int, dict[bytes, tuple[int, bytes]]] = {}
        rows: list[tuple] = []
        d = zstandard.ZstdDecompressor()
        for b in batches:
            for key, doc, n, fp, words in zip(*(b.column(i).to_pylist() for i in range(5)), strict=True):
                if n == 0:
                    rows.append((doc, doc, doc, 0, None, None, None, None, None))
                else:
                    docs.setdefault(fp + key.to_bytes(8, "big", signed=True), []).append(doc)
                    if words is not None:
                        first.setdefault(key, {}).setdefault(fp, (n, words))
        for key in sorted(first):
            fps = sorted(first[key], key=lambda fp: (first[key][fp][0], fp))
            texts = [d.decompress(first[key][fp][1]) for fp in fps]
            sets = shingles(texts, size)
            owners = [sorted(docs[fp + key.to_bytes(8, "big", signed=True)]) for fp in fps]
            groups, links = cluster(sets, GROUP)
            gids = [min(owners[i][0] for i in g) for g in groups]
            part = list(range(len(groups)))
            for a, b in links:  # a chain has the part of its first group
                part[b] = part[a]
            for g, members in enumerate(groups):
                rows += [(gids[g], None, doc, len(sets[i]), None, None, None, None, None) for i in members for doc in owners[i]]
                lead = sets[members[0]]
                rows.append((gids[g], gids[part[g]], None, None, pack_texts([texts[i] for i in members]), signed(lead[0]), second_least(lead), None, None))
            rows += [(None, None, None, None, None, None, None, gids[a], gids[b]) for a, b in links]
            if len(rows) > 5000:
                yield common.batch(GROUPED, *zip(*rows, strict=True))
                rows = []
        yield common.batch(GROUPED, *(zip(*rows, strict=True) if rows else [[]] * len(GROUPED)))

    rows = table.where(F.col("doc_id").isNotNull()).select("key", "doc_id", "n", "fp", "words")
    return rows.repartition(F.when(F.col("n") == 0, F.col("doc_id")).otherwise(F.col("key"))).mapInArrow(work, GROUPED_DDL)


def leader_links(groups: DataFrame, key: str, size: int) -> DataFrame:
    """Links between leaders that have a least hash in common."""
    many = groups.groupBy(key).agg(F.count("*").alias("c")).where("c > 1").select(key)
    leaders = groups.join(many, key).select(F.col(key).alias("key"), "gid", "sets")
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def work(batches):
        by_key: dict[int, list] = {}
        for b in batches:
            for key, gid, data in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                by_key.setdefault(key, []).append((gid, data))
        for members in by_key.values():
            members.sort()
            sets = shingles([unpack_texts(d)[0] for _, d in members], size)
            groups_, links = cluster(sets, len(sets))
            pairs = [(g[0], i) for g in groups_ for i in g[1:]] + [(groups_[a][0], groups_[b][0]) for a, b in links]
            if pairs:
                yield common.batch(schema, [members[a][0] for a, _ in pairs], [members[b][0] for _, b in pairs])

    return leaders.repartition("key").mapInArrow(work, "a long, b long")


def prefix(s: np.ndarray, logs: np.ndarray, bits: int) -> np.ndarray:
    """The first shingles of a set in the common order (count, then hash), as many as a linked set must meet."""
    return s[np.argsort(logs[(s >> np.uint64(64 - bits)).astype(np.int64)], kind="stable")[: len(s) - least_overlap(len(s)) + 1]]


def matrix(groups: DataFrame, logs, bits: int, size: int) -> DataFrame:
    """(token, gid, part, least and greatest size, rest): the cells that can matter.

    rest: the most shingles that a member has from this one on, in the common order.
    """
    schema = pa.schema([("token", pa.int64()), ("gid", pa.int64()), ("part", pa.int64()), ("lo", pa.int32()), ("hi", pa.int32()), ("rest", pa.int32())])

    def work(batches):
        table = logs.value
        for b in batches:
            out, count = [], 0
            for gid, part, data in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                sets = shingles(unpack_texts(data), size)
                heads = [prefix(s, table, bits) for s in sets]
                tokens = np.concatenate(heads)
                rest = np.concatenate([len(s) - np.arange(len(h), dtype=np.int32) for s, h in zip(sets, heads, strict=True)]).astype(np.int32)
                if len(sets) > 1:
                    order = np.argsort(tokens, kind="stable")
                    tokens, rest = tokens[order], rest[order]
                    first = np.flatnonzero(np.r_[True, tokens[1:] != tokens[:-1]])
                    tokens, rest = tokens[first], np.maximum.reduceat(rest, first)
                sizes = [len(s) for s in sets]
                out.append((tokens.view(np.int64), gid, part, min(sizes), max(sizes), rest))
                count += len(tokens)
                if count > 200_000:
                    yield flat(out)
                    out, count = [], 0
            if out:
                yield flat(out)

    def flat(out):
        n = [len(x[0]) for x in out]
        return common.batch(schema, np.concatenate([x[0] for x in out]), *(np.repeat(np.array([x[i] for x in out], t), n) for i, t in ((1, np.int64), (2, np.int64), (3, np.int32), (4, np.int32))), np.concatenate([x[5] for x in out]))

    return groups.select("gid", "part", "sets").mapInArrow(work, "token long, gid long, part long, lo int, hi int, rest int")


PAIRS = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("token", pa.int64()), ("lo", pa.int32()), ("hi", pa.int32()), ("rest", pa.int32())])


def candidates(cells: DataFrame, long: int | None = LONG, t=THRESHOLD) -> DataFrame:
    """Pairs of groups of different parts that share a cell, have fitting sizes, and enough left from that cell on.

    Two linked sets pass the last test at the first shingle they share: all their common ones lie behind it. A cell that more
    than `long` groups share gives each one's pairs with the first and the next, and the groups themselves as rows (b null): when
    the links among those pairs are known, few parts are left, and only between these all pairs are looked at.
    """

    def work(batches):
        cols = [[] for _ in range(6)]
        for b in batches:
            for i in range(6):
                cols[i].append(b.column(i).to_numpy())
        if not cols[0]:
            return
        token, gid, part, lo, hi, rest = (np.concatenate(c) for c in cols)
        lo, hi, rest = (x.astype(np.int64) for x in (lo, hi, rest))
        order = np.lexsort((gid, token))
        token = token[order]
        first = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
        last = np.r_[first[1:], len(token)]
        shared = last - first > 1
        seen, held, kept = [], 0, []

        def fitting(u, y):
            return (part[y] != part[u]) & (t[1] * hi[u] >= t[0] * lo[y]) & (t[1] * hi[y] >= t[0] * lo[u]) & ((t[0] + t[1]) * np.minimum(rest[y], rest[u]) >= t[0] * (lo[y] + lo[u]))

        def put(u, y):
            nonlocal held
            fit = fitting(u, y)
            if fit.any():
                g, h = np.broadcast_to(gid[u], y.shape)[fit], gid[y][fit]
                seen.append(np.stack([np.minimum(g, h), np.maximum(g, h)], 1))
                held += len(g)

        for i, j in zip(first[shared], last[shared], strict=True):
            at = order[i:j]
            if (part[at] == part[at[0]]).all():
                continue
            if long is not None and len(at) > long:
                put(at[0], at[1:])
                put(at[:-1], at[1:])
                kept.append(at)
            else:
                for x in range(len(at) - 1):
                    put(at[x], at[x + 1 :])
            if held > 500_000:
                seen = [np.unique(np.concatenate(seen), axis=0)]
                held = 0
        if seen:
            pairs = np.unique(np.concatenate(seen), axis=0)
            none = [None] * len(pairs)
            yield common.batch(PAIRS, pairs[:, 0], pairs[:, 1], none, none, none, none)
        if kept:
            at = np.concatenate(kept)
            token_of = np.empty_like(token)
            token_of[order] = token
            yield common.batch(PAIRS, gid[at], [None] * len(at), token_of[at], *(x[at].astype(np.int32) for x in (lo, hi, rest)))

    return cells.repartition("token").mapInArrow(work, "a long, b long, token long, lo int, hi int, rest int")


def opened(pairs: DataFrame, groups: DataFrame, size: int) -> DataFrame:
    """The pairs of groups that have a link."""
    sets = groups.select("gid", "sets")
    both = pairs.join(sets.withColumnsRenamed({"gid": "a", "sets": "sa"}), "a").join(sets.withColumnsRenamed({"gid": "b", "sets": "sb"}), "b")
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def qualify(members, union):
        return [s for s in members if overlap(s, union) >= least_overlap(len(s))]

    def work(batches):
        recent: dict = {}
        held = 0

        def load(gid, data):
            nonlocal held
            if gid not in recent:
                members = shingles(unpack_texts(data), size)
                recent[gid] = members, np.unique(np.concatenate(members)) if len(members) > 1 else members[0]
                held += sum(map(len, members))
                while len(recent) > 1 and (held > AT_HAND or len(recent) > 65):
                    held -= sum(map(len, recent.pop(next(iter(recent)))[0]))
            return recent[gid]

        for batch in batches:
            found = []
            for a, b, sa, sb in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                (ma, ua), (mb, ub) = load(a, sa), load(b, sb)
                if (qa := qualify(ma, ub)) and (qb := qualify(mb, ua)) and any(linked(x, y) for x in qa for y in qb):
                    found.append((a, b))
            if found:
                yield common.batch(schema, *zip(*found, strict=True))

    return both.select("a", "b", "sa", "sb").mapInArrow(work, "a long, b long")


def join(docs: DataFrame, size: int = WORDS, bits: int = SKETCH_BITS) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest linked doc_id)."""
    common.ship(docs.sparkSession)
    table = common.cut(hashed(docs, size, bits))
    nameless = F.col("doc_id").isNull() & F.col("cell").isNull()
    found = table.agg(F.max("doc_id").alias("top"), F.count_if(nameless).alias("n")).first()
    if not found.n:
        return components_of(table, size, bits)
    # rows without a doc_id go under numbers above all that are there, so that a true doc_id is always the smaller one
    top = -1 if found.top is None else found.top
    named = table.withColumn("doc_id", F.when(nameless, F.lit(top + 1) + F.monotonically_increasing_id()).otherwise(F.col("doc_id")))
    own = lambda c: F.when(F.col(c) <= top, F.col(c)).alias(c)
    return components_of(common.same_place(named, table), size, bits).select(own("doc_id"), "n_shingles", own("component_id"))


def components_of(table: DataFrame, size: int, bits: int) -> DataFrame:
    """Steps 2 to 5 on the rows of step 1, a table that is removed. What a step has written goes when it is read for the last time, so that the disk holds one
    step's texts and cells, not all."""
    spark = table.sparkSession
    logs = spark.sparkContext.broadcast(sketch_of(table, bits))
    made = common.cut(grouped(table, size))
    common.forget(table)
    groups = made.where(F.col("sets").isNotNull()).select("gid", "part", "sets", "least", "second")
    heads = groups.where("gid = part")
    joined = common.cut(made.where(F.col("a").isNotNull()).select("a", "b").unionAll(leader_links(heads, "least", size)).unionAll(leader_links(heads, "second", size)))
    parts = label_components(joined)
    named = groups.withColumn("part", F.col("gid")).join(parts.withColumnRenamed("node", "gid"), "gid", "left").withColumn("part", F.coalesce("label", "gid")).drop("label")
    shared = common.cut(candidates(matrix(named, logs, bits, size)))
    logs.destroy()  # what it was for is written; driver and executors need not hold the sketch any longer
    common.forget(parts)
    pairs = shared.where("b IS NOT NULL").select("a", "b").distinct()
    # first one or two candidates of each group: in a family of near copies they join most, and the rest fall away unseen
    few = common.cut(pairs.groupBy("a").agg(F.min("b").alias("b")).unionAll(pairs.groupBy("b").agg(F.min("a").alias("a")).select("a", "b")).distinct())
    links = common.cut(joined.unionAll(opened(few, groups, size)))
    common.forget(joined)
    labels = label_components(links)
    name = lambda c: labels.withColumnsRenamed({"node": c, "label": f"{c}_part"})
    long = shared.where("b IS NULL").join(name("a"), "a", "left").select("token", F.col("a").alias("gid"), F.coalesce("a_part", "a").alias("part"), "lo", "hi", "rest")
    pairs = pairs.unionAll(candidates(long, None).select("a", "b")).distinct()
    left = pairs.join(name("a"), "a", "left").join(name("b"), "b", "left").where("coalesce(a_part, a) <> coalesce(b_part, b)").select("a", "b")
    left = common.cut(left.join(few, ["a", "b"], "left_anti"))
    common.forget(shared, few, labels)
    every = common.cut(links.unionAll(opened(left, groups, size)))
    common.forget(left, links)
    labels = label_components(every)
    member = common.cut(made.where(F.col("doc_id").isNotNull()).select("doc_id", "n", "gid"))
    common.forget(every, made)
    return member.join(labels.withColumnRenamed("node", "gid"), "gid", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("label", "gid").alias("component_id"))


def keep_one(docs: DataFrame) -> DataFrame:
    """One document of each component: the one with the smallest doc_id (no doc_id comes last), then the least hash of its text.

    Each row is a document of its own while components are made, so rows without a doc_id are judged like all others; empty
    ones are linked with nothing and stay. Of rows with one doc_id and one text any one stays.
    """
    common.ship(docs.sparkSession)
    hashes = {"h1": F.xxhash64(docs["text"]), "h2": F.xxhash64(F.lit(7), docs["text"])}
    rows = docs.select(F.monotonically_increasing_id().alias("doc_id"), "text", docs["doc_id"].cast("long").alias("own"), *(h.alias(c) for c, h in hashes.items()))
    # written with the hashes: from here on a row's number hangs on no second reading of the documents
    table = common.cut(hashed(rows, WORDS, SKETCH_BITS, ("own", "h1", "h2")))
    names = common.cut(table.where(F.col("doc_id").isNotNull()).select("doc_id", "own", "h1", "h2"))
    equal = components_of(table, WORDS, SKETCH_BITS).join(names, "doc_id").groupBy("component_id", "own", "h1", "h2").agg(F.count("*").alias("n"))
    first = equal.groupBy("component_id").agg(F.min(F.struct(F.col("own").isNull().alias("last"), "own", "h1", "h2", "n")).alias("k"))
    kept = common.cut(first.groupBy("k.own", "k.h1", "k.h2").agg(F.sum("k.n").alias("n")))

    def those(keys: DataFrame) -> DataFrame:
        same = docs["doc_id"].eqNullSafe(keys["own"]) & (hashes["h1"] == keys["h1"]) & (hashes["h2"] == keys["h2"])
        return docs.join(keys, same, "left_semi").select(*docs.columns)

    return those(kept.where("n = 1")).unionAll(those(kept.where("n > 1")).dropDuplicates(["doc_id", "text"]))
