"""Secret scans: keyword automaton, anchored patterns near its hits, then embedded checksums.

One pass over the documents, no shuffle. A text becomes one byte a code point (what is not ASCII becomes `?`, which no
keyword and no class holds), so byte offsets are code-point offsets and every pattern sees only ASCII. The automaton finds
keywords of all kinds at once; a pattern is tried only at the start of a hit. Runs of hexadecimal digits have no keyword:
a byte-class map and a search for 32 marks in a row stand in for it.

Defined results: null text is an empty one; a text without hits has zero counts and the digest of an empty string; repeated
rows give repeated rows; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import json
import re
import zlib
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: Fixed values of the contract: kinds in order, patterns, least lengths.
KINDS = ("assign", "access", "hex")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
LEAST_ASSIGN, LEAST_ACCESS, LEAST_HEX = 8, 16, 32

#: Kinds that the method adds; each is kept only if its own checksum or structure holds.
EXTRA = ("checked_token", "iban", "jwt")
CHECKED = re.compile(r"(?:gh[pousr]|npm)_([0-9A-Za-z]{30})([0-9A-Za-z]{6})(?![0-9A-Za-z])")
IBAN = re.compile(r"iban[\x20:=#]{0,4}([A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30})", re.I | re.A)
JWT = re.compile(r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{2,}\.[A-Za-z0-9_-]{8,}")

KEYWORDS = {**dict.fromkeys(("password", "passwd", "secret", "token", "apikey", "api_key"), "assign"), "akia": "access", **dict.fromkeys(("ghp_", "gho_", "ghu_", "ghs_", "ghr_", "npm_"), "checked_token"), "iban": "iban", "eyj": "jwt"}
BASE62 = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"
HEX_CLASS = bytes(1 if chr(c) in "0123456789abcdef" else 0 for c in range(256))
HEX_RUN = b"\1" * LEAST_HEX

_automaton = None


def automaton():
    global _automaton
    if _automaton is None:
        import ahocorasick

        _automaton = ahocorasick.Automaton()
        for word, kind in KEYWORDS.items():
            _automaton.add_word(word, (len(word), kind))
        _automaton.make_automaton()
    return _automaton


def crc_base62(body: str, digits: int = 6) -> str:
    """CRC-32 of the body, written in base 62, the tail that such tokens carry."""
    n, out = zlib.crc32(body.encode()), ""
    for _ in range(digits):
        n, d = divmod(n, 62)
        out = BASE62[d] + out
    return out


def iban_holds(candidate: str) -> bool:
    c = candidate.replace(" ", "").upper()
    return 15 <= len(c) <= 34 and int("".join(str(int(x, 36)) for x in c[4:] + c[:4])) % 97 == 1


def jwt_holds(candidate: str) -> bool:
    head = candidate.split(".")[0]
    try:
        return "alg" in json.loads(base64.urlsafe_b64decode(head + "=" * (-len(head) % 4)))
    except (ValueError, TypeError):
        return False


def _hex_runs(flat: bytes) -> Iterator[tuple[int, int]]:
    marks, at = flat.translate(HEX_CLASS), 0
    while (start := marks.find(HEX_RUN, at)) >= 0:
        at = marks.find(b"\0", start)
        at = len(marks) if at < 0 else at
        yield start, at


def scan(text: str | None) -> list[tuple[int, int, str, bool]]:
    """(start, end, kind, is_base) of one text, by start, then kind in the order listed; code points, end exclusive."""
    flat = (text or "").encode("ascii", "replace")
    plain = flat.decode("ascii")
    spans, free = [], dict.fromkeys((*KINDS, *EXTRA), 0)
    # hits come by end; a kind's starts must rise, and keywords of a kind may nest only with one start
    for start, kind in sorted((end + 1 - n, kind) for end, (n, kind) in automaton().iter(plain.lower())):
        if start < free[kind]:
            continue
        if kind == "assign":
            if m := ASSIGN.match(plain, start):
                free[kind] = m.end()
                if len(m[2]) >= LEAST_ASSIGN:
                    spans.append((start, m.end(), kind, True))
        elif kind == "access":
            if m := ACCESS.match(plain, start):
                free[kind] = m.end()
                if m.end() - start >= LEAST_ACCESS:
                    spans.append((start, m.end(), kind, True))
        elif kind == "checked_token":
            if (m := CHECKED.match(plain, start)) and crc_base62(m[1]) == m[2]:
                free[kind] = m.end()
                spans.append((start, m.end(), kind, False))
        elif kind == "iban":
            if m := IBAN.match(plain, start):
                words = m[1]
                while len(words) >= 15 and not iban_holds(words):  # the pattern may have run into the next word
                    words = words[: words.rfind(" ")] if " " in words else ""
                if len(words) >= 15:
                    free[kind] = m.start(1) + len(words)
                    spans.append((m.start(1), free[kind], kind, False))
        elif (m := JWT.match(plain, start)) and jwt_holds(m[0]):
            free[kind] = m.end()
            spans.append((start, m.end(), kind, False))
    spans += [(a, b, "hex", True) for a, b in _hex_runs(flat)]
    order = {k: i for i, k in enumerate((*KINDS, *EXTRA))}
    return sorted(spans, key=lambda s: (s[0], order[s[2]]))


def _joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k, _ in spans)


SPANS = pa.schema([("doc_id", pa.int64()), ("n_assign", pa.int64()), ("n_access", pa.int64()), ("n_hex", pa.int64()), ("base_sha256", pa.string()), ("spans", pa.string()), ("n_checked", pa.int64())])


def find_secrets(docs: DataFrame) -> DataFrame:
    """One row a document: counts, digest and spans."""
    common.ship(docs.sparkSession)

    def work(batches):
        for b in batches:
            rows = []
            for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                spans = scan(text)
                base = [s for s in spans if s[3]]
                n = [sum(s[2] == k for s in base) for k in KINDS]
                rows.append((doc, *n, hashlib.sha256(_joined(base).encode()).hexdigest(), _joined(spans), len(spans) - len(base)))
            yield common.batch(SPANS, *(zip(*rows, strict=True) if rows else [[]] * len(SPANS)))

    return docs.select("doc_id", "text").mapInArrow(work, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_checked long")


def mask(text: str | None) -> str | None:
    """The text with every span replaced by a mark of its kind; overlapping spans become one mark."""
    if text is None:
        return None
    out, at = [], 0
    for a, b, kind, _ in scan(text):
        if a >= at:
            out += [text[at:a], f"<{kind} removed>"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def redact(docs: DataFrame) -> DataFrame:
    """The documents, every secret masked, n_chars brought up to date; no document goes. Columns stay as they are."""
    common.ship(docs.sparkSession)

    @F.pandas_udf("string")
    def masked(texts: pd.Series) -> pd.Series:
        return texts.map(mask, na_action="ignore")

    clean = F.col("_masked")
    same = clean.eqNullSafe(F.col("text"))
    out = docs.withColumn("_masked", masked("text"))
    return out.withColumns({"n_chars": F.when(same, F.col("n_chars")).otherwise(F.length(clean).cast("long")), "text": clean}).select(*docs.columns)
