"""Secret scans: an Aho-Corasick keyword prefilter, anchored expressions at the hits, then embedded checksums.

Base kinds, each leftmost and non-overlapping in itself:

* ``assign``: a secret-like name, an assignment sign and a value of 12 or more characters;
* ``access``: an access key id of 18 or more characters;
* ``hex``: a run of 16 or more lower-case hex digits (it has no keyword; every such run covers two neighbouring
  multiples of eight, so those positions are probed instead).

Added kinds: ``ghtoken`` and ``npmtoken`` - vendor tokens whose last six base-62 digits are the CRC-32 of the rest, kept
only if that checksum holds - and ``pemkey``, a private key from the armour line that opens it to the one that closes it, or over the
lines of base64 that follow where none does.

Positions are code points, ends exclusive.  Edge cases: a null or empty text has no spans; repeated rows are scanned
alike; very long texts are scanned whole, as bytes.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from urank.llm.common import fields, map_batches, map_rows, pick, place_of, utf8

MIN_ASSIGN, MIN_ACCESS, MIN_HEX = 12, 18, 16
BASE_KINDS = ("assign", "access", "hex")
KINDS = (*BASE_KINDS, "ghtoken", "npmtoken", "pemkey")
#: Keywords in lower case, by the kind whose expression is tried where they begin.
KEYWORDS = {
    "assign": ("password", "passwd", "secret", "token", "apikey", "api_key"),
    "access": ("akia",),
    "ghtoken": ("ghp_", "gho_", "ghu_", "ghs_", "ghr_"),
    "npmtoken": ("npm_",),
    "pemkey": ("-----begin ",),
}
ANCHORED = {
    "assign": re.compile(rb"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""),
    "access": re.compile(rb"AKIA[A-Z0-9]+"),
    "ghtoken": re.compile(rb"gh[pousr]_([A-Za-z0-9]{30})([A-Za-z0-9]{6})(?![A-Za-z0-9])"),
    "npmtoken": re.compile(rb"npm_([A-Za-z0-9]{30})([A-Za-z0-9]{6})(?![A-Za-z0-9])"),
    "pemkey": re.compile(
        rb"-----BEGIN ((?:[A-Z0-9]+ )*PRIVATE KEY)-----"
        rb"(?:(?:[^-]|-(?!----))*+-----END \1-----"
        rb"|(?:(?:\s|\\[nr])*(?:Proc-Type|DEK-Info):[^\r\n]*)*(?:(?:(?:\s|\\[nr])+[A-Za-z0-9+/]{40,}+={0,2})+(?:(?:\s|\\[nr])+[A-Za-z0-9+/]+={0,2}(?=[\x20\t]*(?:[\r\n]|\Z)))?)?)"
    ),
}
_HEX_RUN = re.compile(rb"[0-9a-f]+")
_IS_HEX = np.zeros(256, dtype=bool)
_IS_HEX[[*b"0123456789abcdef"]] = True
_BASE62 = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"


def base62_crc(body: bytes) -> bytes:
    """CRC-32 of a token's body as six base-62 digits."""
    rest, out = zlib.crc32(body), ""
    for _ in range(6):
        rest, digit = divmod(rest, 62)
        out = _BASE62[digit] + out
    return out.encode()


def _valid(kind: str, m: re.Match) -> bool:
    if kind == "assign":
        return len(m[2]) >= MIN_ASSIGN
    if kind == "access":
        return len(m[0]) >= MIN_ACCESS
    return kind == "pemkey" or base62_crc(m[1]) == m[2]


class Scanner:
    """The compiled automaton; one for each task."""

    def __init__(self):
        self.automaton = ahocorasick.Automaton()
        for kind, words in KEYWORDS.items():
            for word in words:
                self.automaton.add_word(word, (kind, len(word)))
        self.automaton.make_automaton()

    def _byte_spans(self, data: bytes) -> Iterator[tuple[int, int, int]]:
        done: dict[str, int] = {}
        # one character for each byte, so that hits are byte positions
        hits = sorted((end - n + 1, kind) for end, (kind, n) in self.automaton.iter(data.lower().decode("latin-1")))
        for start, kind in hits:
            if start >= done.get(kind, 0) and (m := ANCHORED[kind].match(data, start)):
                done[kind] = m.end()  # a match that fails its check still uses up its text
                if _valid(kind, m):
                    yield start, KINDS.index(kind), m.end()
        at_eights = _IS_HEX[np.frombuffer(data, dtype=np.uint8)[::8]]
        reached = 0
        for probe in np.flatnonzero(at_eights[1:] & at_eights[:-1]) * 8 if len(at_eights) > 1 else ():
            if probe < reached:
                continue
            end = _HEX_RUN.match(data, probe).end()
            start = int(probe)
            while start and _IS_HEX[data[start - 1]]:
                start -= 1
            reached = end
            if end - start >= MIN_HEX:
                yield start, KINDS.index("hex"), end

    def spans(self, text: str | None) -> list[tuple[str, int, int]]:
        """(kind, start, end) in code points, by start and then kind."""
        data = utf8(text)
        found = sorted(self._byte_spans(data))
        if found and len(data) != len(text):
            ascending = sorted({p for s, _, e in found for p in (s, e)})
            place, at, points = {}, 0, 0
            for p in ascending:
                points += len(data[at:p].decode("utf-8", "replace"))
                place[p], at = points, p
            found = [(place[s], k, place[e]) for s, k, e in found]
        return [(KINDS[k], s, e) for s, k, e in found]


def _joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


def find_secrets(documents: DataFrame) -> DataFrame:
    """Per document: doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_checked (spans of the added kinds)."""

    def make():
        scanner = Scanner()

        def step(ids, texts):
            out = []
            for doc_id, text in zip(ids, texts, strict=True):
                spans = scanner.spans(text)
                base = [s for s in spans if s[0] in BASE_KINDS]
                counts = [sum(s[0] == k for s in base) for k in BASE_KINDS]
                out.append((doc_id, *counts, hashlib.sha256(_joined(base).encode()).hexdigest(), _joined(spans), len(spans) - len(base)))
            return out

        return step

    schema = fields(doc_id="long", n_assign="long", n_access="long", n_hex="long", base_sha256="string", spans="string", n_checked="long")
    return map_rows(pick(documents, "doc_id", "text"), schema, make)


def redacted(text: str | None, scanner: Scanner) -> str | None:
    """The text with every span replaced by its kind in brackets; spans that overlap become one."""
    spans = scanner.spans(text)
    if not spans:
        return text
    out, at = [], 0
    for kind, start, end in spans:
        if start >= at:
            out += [text[at:start], f"[{kind}]"]
        at = max(at, end)
    return "".join([*out, text[at:]])


def redact(documents: DataFrame) -> DataFrame:
    """The documents, with all their columns, secrets in ``text`` redacted and ``n_chars``, if there, counted anew."""
    at = place_of(documents, "text")
    sizes = [i for i, c in enumerate(documents.columns) if c == "n_chars"]

    def make():
        scanner = Scanner()

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            before = batch.column(at).to_pylist()
            after = [redacted(t, scanner) for t in before]
            columns = list(batch.columns)
            columns[at] = pa.array(after, type=columns[at].type)
            for i in sizes:
                counts = [len(b) if a is not b else n for a, b, n in zip(before, after, columns[i].to_pylist(), strict=True)]
                columns[i] = pa.array(counts, type=columns[i].type)
            return pa.RecordBatch.from_arrays(columns, schema=batch.schema)

        return step

    return map_batches(documents, make)
