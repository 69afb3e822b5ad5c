"""Token counts: overlap resynchronisation over a byte-level BPE.

The tokenizer first cuts a text into pre-tokens and then merges inside each, so a cut between two pre-tokens is stable if
both sides would be cut there in any surroundings. A long text is encoded in overlapping chunks with offsets; the two
encodings of an overlap are spliced at a token boundary that both have and that is *proven* stable: it follows a
character other than white space and precedes one single space with a non-space behind it, or a line break between two
non-spaces. Where an overlap holds no such place, it is widened (and at last the rest is one chunk). Added tokens hold no
white space, so no stable place lies inside one.

Ordinary texts go the same way with chunks that end at *every* stable place: such chunks repeat (they are words), so each
distinct one is encoded once a worker and remembered, in a table of bounded size. Both ways give the library's own count.

No shuffle: one pass over the rows. Defined results: null or empty text has 0 bytes and 0 tokens; repeated rows stay;
other columns are ignored.
"""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import DataFrame

from . import common

#: Characters a chunk and an overlap, texts beyond CHUNK go by overlapping chunks; distinct words a worker remembers.
CHUNK, OVERLAP, REMEMBER = 65_536, 256, 600_000
#: A single space or line break between two non-spaces. `\S` and str.isspace() take the same characters here.
STABLE = re.compile(r"(?<=\S)[ \n](?=\S)")
ODD = re.compile(r"\s\s|[^\S \n]|\A\s|\s\Z|<\|")
TAIL = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)([.,])\Z")

_tokenizers: dict = {}


def tokenizer(path: str):
    if path not in _tokenizers:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers.processors import ByteLevel

        t = _tokenizers[path] = tokenizer_as_is(path)
        t.post_processor = ByteLevel(trim_offsets=False)  # offsets only: a space belongs to its word's token
    return _tokenizers[path]


def tokenizer_as_is(path: str):
    """The library's tokenizer without truncation or padding, offsets as it gives them."""
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.no_truncation()
    t.no_padding()
    return t


def splice_count(text: str, tok, chunk: int = CHUNK, overlap: int = OVERLAP) -> int:
    """Tokens of a text, by overlapping chunks; offsets are those of untrimmed tokens, so a word's token starts at its space."""
    total, start, n = 0, 0, len(text)
    while True:
        end, width = min(n, start + chunk), overlap
        while True:
            here = [a for a, _ in tok.encode(text[start:end], add_special_tokens=False).offsets]
            if end == n:
                return total + len(here)
            lo = max(start + 1, end - width)
            there = tok.encode(text[lo : end + width], add_special_tokens=False).offsets
            cuts = {lo + a for a, _ in there} & {start + a for a in here}
            if places := [m.start() for m in STABLE.finditer(text, lo + 1, end - 1) if m.start() in cuts]:
                break
            if lo == start + 1:  # the overlap is all of the chunk already: take more text
                end = min(n, end + chunk)
            width *= 4
        at = places[-1]
        total += sum(a < at - start for a in here)
        start = at


class WordCounts(dict):
    """Tokens of a chunk between stable places; `lead` is the white space that opens it."""

    def __init__(self, tok, lead: str):
        super().__init__()
        self.tok, self.lead, self.tails = tok, lead, {c: len(tok.encode(c, add_special_tokens=False).ids) for c in ".,"}

    def __missing__(self, word: str) -> int:
        if m := TAIL.match(word):  # letters, then one mark: two pre-tokens
            n = self[m[1]] + self.tails[m[2]]
        else:
            n = len(self.tok.encode(self.lead + word, add_special_tokens=False).ids)
        if len(self) < REMEMBER:
            self[word] = n
        return n


class Counter:
    def __init__(self, path: str, chunk: int = CHUNK, overlap: int = OVERLAP):
        self.tok, self.chunk, self.overlap = tokenizer(path), chunk, overlap
        self.first, self.rest = WordCounts(self.tok, ""), WordCounts(self.tok, " ")
        self.line = len(self.tok.encode("\n", add_special_tokens=False).ids)

    def __call__(self, text: str | None) -> int:
        if not text:
            return 0
        if len(text) > self.chunk:
            return splice_count(text, self.tok, self.chunk, self.overlap)
        if ODD.search(text):
            return len(self.tok.encode(text, add_special_tokens=False).ids)
        total = -self.line
        for line in text.split("\n"):
            words = line.split(" ")
            total += self.line + self.first[words[0]] + sum(map(self.rest.__getitem__, words[1:]))
        return total


COUNTS = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_tokens", pa.int64()), ("over_limit", pa.bool_())])


def count_tokens(docs: DataFrame, path: str, limit: int = 512, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    common.ship(docs.sparkSession)

    def work(batches):
        count = Counter(path, chunk, overlap)
        for b in batches:
            texts = b.column(1).to_pylist()
            n = [count(t) for t in texts]
            yield common.batch(COUNTS, b.column(0), [len(t.encode("utf-8", "surrogatepass")) if t else 0 for t in texts], n, [x > limit for x in n])

    return docs.select("doc_id", "text").mapInArrow(work, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
