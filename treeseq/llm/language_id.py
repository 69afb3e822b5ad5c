"""Language ID: interpolated Kneser-Ney character models in sorted hash arrays.

Learning takes for each language the documents with the smallest hash of doc_id, up to SAMPLE_DOCS documents and
SAMPLE_CHARS characters (both documented parameters; the sample is chosen from two narrow columns, texts are read only for
it). Where they hold more characters, the longest give their beginnings only, all of them equally many, so that no text
shuts out another and every labelled language is learnt. A model of order N holds, for every n-gram that any language has seen, the interpolated probability in *all* languages,
and for every context its back-off weight: prediction looks a gram up once, in the longest order that has it. The grams of
an order are a sorted array of 64-bit hashes; a table over the leading bits gives the place where a search starts.

A text is its runs of letters, lower-cased; what is not a letter is one boundary symbol. Score of a language: cross-entropy
in nats a symbol. The smallest wins (ties: the language first in order). Calibration: a held-back part of the sample gives
mean and spread of the winner's cross-entropy, as a function of length; a text far outside is rejected.

One pass, no shuffle. Defined results: null text or none with a letter is `und`, score 0, rejected; repeated rows stay; an
empty learning sample makes every text `und`; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common

ORDER, SAMPLE_DOCS, SAMPLE_CHARS = 4, 500, 1_200_000
#: Characters scored at once; longer texts go in parts that overlap by the context.
WINDOW = 400_000
#: Codes up to which an order keeps a table by code.
DIRECT = 1 << 23
#: Rejection: spreads above the mean, and nats that are always allowed for.
SPREADS, SLACK = 8.0, 1.4
UNKNOWN = "und"


class Grams:
    """Sorted hashes, their values, and a table from leading bits to places; where there are few codes, a table from codes to places."""

    def __init__(self, codes: np.ndarray, values: np.ndarray, space: int):
        h = common.mix(codes)
        order = np.argsort(h)
        self.keys, self.values = h[order], np.ascontiguousarray(values[order])
        self.bits = max(1, int(len(h)).bit_length())
        self.starts = np.searchsorted(self.keys, np.arange((1 << self.bits) + 1, dtype=np.uint64) << np.uint64(64 - self.bits)).astype(np.int64)
        self.starts[-1] = len(self.keys)
        self.longest = int(np.diff(self.starts).max(initial=0))
        self.direct = None
        if space <= DIRECT:
            self.direct = np.full(space, -1, np.int32)
            self.direct[codes[order].astype(np.int64)] = np.arange(len(codes), dtype=np.int32)

    def find(self, codes: np.ndarray) -> np.ndarray:
        """Place of each code, -1 where there is none."""
        if self.direct is not None:
            return self.direct[codes.astype(np.int64)]
        h = common.mix(codes)
        lead = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        at, out = self.starts[lead], np.full(len(h), -1, np.int64)
        if not len(self.keys):
            return out
        todo = None
        for step in range(self.longest):
            if todo is None:
                i = np.minimum(at, len(self.keys) - 1)
                hit = self.keys[i] == h
                out[hit] = i[hit]
                todo = np.flatnonzero(~hit)
            else:
                i = np.minimum(at[todo] + step, len(self.keys) - 1)
                hit = self.keys[i] == h[todo]
                out[todo[hit]] = i[hit]
                todo = todo[~hit]
            if not len(todo):
                break
        return out


class Model:
    """Symbols of a text, and the cross-entropies of every language."""

    def __init__(self, langs: list[str], alphabet: np.ndarray, base: int, seen: list[Grams], backoff: list[Grams], floor: np.ndarray):
        self.langs, self.alphabet, self.base, self.seen, self.backoff, self.floor = langs, alphabet, base, seen, backoff, floor
        self.mean, self.spread = 0.0, 0.0

    def symbols(self, text: str) -> np.ndarray:
        return symbols(text, self.alphabet, self.base)

    def totals(self, s: np.ndarray, bounds: np.ndarray, silent: np.ndarray) -> np.ndarray:
        """Sums of log probabilities between bounds; silent places are context only."""
        order = len(self.seen)
        codes = gram_codes(s.astype(np.uint64), order, self.base)
        at = self.seen[order - 1].find(codes)
        logs = self.seen[order - 1].values[at]  # place -1 gives a row that is written over below
        todo = np.flatnonzero(at < 0)
        logs[todo] = lower(self.seen, self.backoff, codes[todo], order, self.base, self.floor)
        logs[silent] = 0
        return np.add.reduceat(logs, bounds, axis=0, dtype=np.float64)


def symbols(text: str, alphabet: np.ndarray, base: int) -> np.ndarray:
    """0 for a run of other characters (and in front), 1..base-2 for known letters, base-1 for other letters."""
    points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    s = alphabet[np.minimum(points, len(alphabet) - 1)] if len(points) else np.zeros(0, np.int16)
    far = np.flatnonzero(s < 0)  # beyond the table, or not yet told
    if len(far):
        s = s.copy()
        s[far] = [base - 1 if chr(p).isalpha() else 0 for p in points[far]]
    keep = np.ones(len(s), bool)
    keep[1:] = (s[1:] != 0) | (s[:-1] != 0)
    return np.concatenate([np.zeros(1, s.dtype), s[keep][1 if len(s) and s[0] == 0 else 0 :], np.zeros(1 if len(s) and s[-1] != 0 else 0, s.dtype)])


def gram_codes(x: np.ndarray, k: int, base: int) -> np.ndarray:
    """Code of the gram of length k that ends at each place; places before the start count as boundaries."""
    out = x.copy()
    for j in range(1, k):
        out[j:] += x[:-j] * np.uint64(base**j) if j < len(x) else 0
    return out


def fit(samples: dict[str, list[str]], order: int = ORDER) -> Model:
    """Interpolated Kneser-Ney: counts in the longest order, numbers of left neighbours below, one discount an order."""
    langs = sorted(samples)
    if not langs:
        return Model([], np.full(1, -1, np.int16), 2, [], [], np.zeros(0, np.float32))
    letters = sorted({c for texts in samples.values() for t in texts for c in set(t.lower()) if c.isalpha()})
    # letters beyond the commonest share the last symbol, so that codes of the order stay within 64 bits (and symbols within 15)
    most = min(1 << 64 // order, 1 << 15) - 2
    if len(letters) > most:
        tally: dict[str, int] = {}
        for texts in samples.values():
            for t in texts:
                for c in t.lower():
                    tally[c] = tally.get(c, 0) + 1
        letters = sorted(sorted(letters, key=lambda c: (-tally[c], c))[:most])
    base = len(letters) + 2
    alphabet = np.full(max(0x3000, ord(letters[-1]) + 2 if letters else 0), -1, np.int16)
    alphabet[:-1] = [0 if not chr(i).isalpha() else base - 1 for i in range(len(alphabet) - 1)]
    for i, c in enumerate(letters):
        alphabet[ord(c)] = i + 1
    counts: list[list[tuple[np.ndarray, np.ndarray]]] = [[] for _ in range(order)]
    for lang in langs:
        parts = [symbols(t, alphabet, base).astype(np.uint64) for t in samples[lang]] or [np.zeros(1, np.uint64)]
        full = np.concatenate([gram_codes(p, order, base)[1:] for p in parts])
        codes, n = np.unique(full, return_counts=True)
        counts[order - 1].append((codes, n))
        for k in range(order - 1, 0, -1):  # each kind of longer gram counts once for its ending
            codes, n = np.unique(codes % np.uint64(base**k), return_counts=True)
            counts[k - 1].append((codes, n))
    floor = np.full(len(langs), -np.log(base), np.float32)
    seen, backoff = [], []
    for k in range(1, order + 1):
        union = np.unique(np.concatenate([c for c, _ in counts[k - 1]]))
        values = np.zeros((len(union), len(langs)))
        contexts = np.unique(union // np.uint64(base))
        weights = np.zeros((len(contexts), len(langs)), np.float32)
        for j, (codes, n) in enumerate(counts[k - 1]):
            ones, twos = (n == 1).sum(), (n == 2).sum()
            discount = ones / (ones + 2 * twos) if ones and twos else 0.5
            own = codes // np.uint64(base)
            ctx, inverse = np.unique(own, return_inverse=True)
            total = np.bincount(inverse, n, len(ctx))
            kinds = np.bincount(inverse, minlength=len(ctx))
            lam = np.ones(len(contexts))
            lam[np.searchsorted(contexts, ctx)] = discount * kinds / total
            place = np.searchsorted(contexts, union // np.uint64(base))
            below = np.full(len(union), 1 / base) if k == 1 else np.exp(lower(seen, backoff, union % np.uint64(base ** (k - 1)), k - 1, base, floor)[:, j])
            p = lam[place] * below
            p[np.searchsorted(union, codes)] += (n - discount) / total[inverse]
            values[:, j] = np.log(p)
            weights[:, j] = np.log(lam)
            if k == 1:  # a symbol that nobody has seen still has the share of the uniform model
                floor[j] = np.log(lam[0] / base)
        seen.append(Grams(union, values.astype(np.float32), base**k))
        backoff.append(Grams(contexts, weights, base ** (k - 1)))
    return Model(langs, alphabet, base, seen, backoff, floor)


def lower(seen, backoff, codes, k, base, floor) -> np.ndarray:
    """Log probabilities of grams of length k: the longest order that has a gram, the back-off weights above it."""
    out, todo = np.zeros((len(codes), len(floor))), np.arange(len(codes))
    while True:
        at = seen[k - 1].find(codes)
        hit = at >= 0
        out[todo[hit]] += seen[k - 1].values[at[hit]]
        todo, codes = todo[~hit], codes[~hit]
        if not len(todo):
            return out
        if k == 1:
            out[todo] += floor
            return out
        ctx = backoff[k - 1].find(codes // np.uint64(base))
        hit = ctx >= 0
        out[todo[hit]] += backoff[k - 1].values[ctx[hit]]
        k -= 1
        codes = codes % np.uint64(base**k)


def entropies(model: Model, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Cross-entropy in nats a symbol by text and language, and the numbers of scored symbols; 0 symbols: no letter."""
    sums, sizes = np.zeros((len(texts), len(model.langs))), np.zeros(len(texts), np.int64)
    parts, owners, held = [], [], 0
    front = len(model.seen) - 1

    def flush():
        nonlocal parts, owners, held
        if parts:
            bounds = np.cumsum([0, *map(len, parts[:-1])])
            silent = (bounds[:, None] + np.arange(front + 1)).ravel()
            np.add.at(sums, owners, model.totals(np.concatenate(parts), bounds, silent))
        parts, owners, held = [], [], 0

    for i, t in enumerate(texts):
        s = model.symbols(t) if t else np.zeros(1, np.int16)
        if not (s > 0).any():
            continue
        sizes[i] = len(s) - 1
        # boundaries in front, or the end of the part before, are context only
        s = np.concatenate([np.zeros(front, s.dtype), s])
        for at in range(0, len(s) - front - 1, WINDOW):
            part = s[at : at + front + 1 + WINDOW]
            parts.append(part)
            owners.append(i)
            held += len(part)
            if held >= WINDOW:
                flush()
    flush()
    has = sizes > 0
    ce = np.zeros_like(sums)
    ce[has] = -sums[has] / sizes[has, None]
    return ce, sizes


def predict(model: Model, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
    """Language, score, best cross-entropy, rejection."""
    if not model.langs:
        return [UNKNOWN] * len(texts), np.zeros(len(texts)), np.zeros(len(texts)), np.ones(len(texts), bool)
    ce, sizes = entropies(model, texts)
    has = sizes > 0
    best = ce.argmin(axis=1)
    least = ce[np.arange(len(texts)), best]
    odds = np.exp(-(ce - least[:, None]) * np.minimum(sizes, 200)[:, None])
    over = np.maximum(0, least - model.mean - limit(model, sizes))
    score = np.where(has, np.exp(-over) / odds.sum(axis=1), 0.0)
    rejected = ~has | (over > 0)
    return [model.langs[b] if h else UNKNOWN for b, h in zip(best, has, strict=True)], score, np.where(has, least, 0.0), rejected


def limit(model: Model, sizes: np.ndarray) -> np.ndarray:
    """Nats above the mean that a text of this length may have: a spread that shrinks with the length, and a slack."""
    return SPREADS * model.spread / np.sqrt(np.maximum(sizes, 1)) + SLACK


def share(lengths: list[int], limit: int) -> int:
    """The most characters that each text may give, so that all together keep within the limit."""
    rest = limit
    for i, n in enumerate(sorted(lengths)):
        if n * (len(lengths) - i) > rest:
            return max(1, rest // (len(lengths) - i))
        rest -= n
    return max(lengths, default=0)


def learn(docs: DataFrame, usable: Column, order: int = ORDER, sample_docs: int = SAMPLE_DOCS, sample_chars: int = SAMPLE_CHARS) -> Model:
    """Fit and calibrate on the sample of the usable rows; bounded by languages x sample_chars on the driver."""
    labelled = docs.where(usable & F.col("lang").isNotNull() & F.col("text").isNotNull())
    keyed = labelled.select("doc_id", "lang", F.xxhash64("doc_id").alias("h"))
    first = keyed.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("h", "doc_id"))).where(F.col("r") <= sample_docs)
    ids = first.select("doc_id", "r").dropDuplicates(["doc_id"])
    place = F.row_number().over(Window.partitionBy("lang").orderBy("r", "doc_id", "text"))
    sample = common.cut(labelled.join(F.broadcast(ids), "doc_id").withColumn("r", place).where(F.col("r") <= sample_docs).select("lang", "r", "text"))
    lengths: dict[str, list[int]] = {}
    for row in sample.select("lang", F.length("text").alias("n")).toLocalIterator():
        lengths.setdefault(row.lang, []).append(row.n)
    if not lengths:
        return fit({}, order)
    shares = docs.sparkSession.createDataFrame([(k, share(v, sample_chars)) for k, v in lengths.items()], "lang string, most int")
    texts: dict[str, list[str]] = {}
    for row in sample.join(F.broadcast(shares), "lang").select("lang", "r", F.expr("substring(text, 1, most)").alias("text")).orderBy("lang", "r").toLocalIterator():
        texts.setdefault(row.lang, []).append(row.text)
    model = fit({k: [t for i, t in enumerate(v) if i % 5] or v for k, v in texts.items()}, order)
    held = [(k, t) for k, v in texts.items() for i, t in enumerate(v) if i % 5 == 0]
    if held:
        ce, sizes = entropies(model, [t for _, t in held])
        own = np.array([ce[i, model.langs.index(k)] for i, (k, _) in enumerate(held)])
        own, sizes = own[sizes > 0], sizes[sizes > 0]
        # medians: wrong labels in the sample must not widen the limit
        model.mean = float(np.median(own)) if len(own) else 0.0
        model.spread = float(np.median(np.abs(own - model.mean) * np.sqrt(sizes)) * 1.48) if len(own) else 0.0
    return model


FOUND = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64()), ("cross_entropy", pa.float64()), ("rejected", pa.bool_())])


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, lang_pred, score, cross_entropy, rejected."""
    shared = common.ship(docs.sparkSession).sparkContext.broadcast(model)

    def work(batches):
        m = shared.value
        for b in batches:
            texts = b.column(1).to_pylist()
            for i, j in common.slices(texts, WINDOW):
                yield common.batch(FOUND, b.column(0).slice(i, j - i), *predict(m, texts[i:j]))

    return docs.select("doc_id", "text").mapInArrow(work, "doc_id long, lang_pred string, score double, cross_entropy double, rejected boolean")


def held_out() -> Column:
    """The contract's test rows."""
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1


def contract(docs: DataFrame) -> DataFrame:
    found = identify(docs, learn(docs, ~held_out()))
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "cross_entropy", "rejected")


def keep_identified(docs: DataFrame) -> DataFrame:
    """The documents that are not rejected; a model learnt from their own labels. One pass, columns as they are."""
    shared = common.ship(docs.sparkSession).sparkContext.broadcast(learn(docs, F.lit(True)))
    at = docs.columns.index("text")

    def work(batches):
        m = shared.value
        for b in batches:
            texts = b.column(at).to_pylist()
            keep = np.concatenate([~predict(m, texts[i:j])[3] for i, j in common.slices(texts, WINDOW)]) if texts else np.zeros(0, bool)
            yield b.filter(pa.array(keep))

    return docs.mapInArrow(work, docs.schema)
